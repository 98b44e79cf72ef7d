"""What keeps the runs over large tables short: one pass over the cases, cells made once, rows merged below a node."""

from __future__ import annotations

from fractions import Fraction

import numpy as np
import pytest
from pyspark.sql import functions as F

from actlift.functions.discretize import FeatureSpec
from actlift.operators import cells, mine, report
from actlift.operators.influence import InfluenceMatrix
from actlift.operators.items import catalogue, item_text
from actlift.operators.localsearch import Limits, Search
from actlift.operators.mine import MineConfig
from actlift.plans import registry
from actlift.plans import workloads as wl

SPECS = [FeatureSpec(f"f{k}", 0, 2) for k in (1, 2, 3)]
MATRIX = InfluenceMatrix.from_rows([("a", "f1", 0, 2), ("b", "f3", 2, 0)], SPECS)


@pytest.fixture(scope="module")
def cases(spark):
    return spark.range(400).select(F.col("id").alias("case_id"), *[F.pmod(F.xxhash64(F.lit(k), "id"), F.lit(3)).cast("int").alias(f"f{k}") for k in (1, 2, 3)], F.pmod(F.xxhash64("id"), F.lit(4)).cast("int").alias("u"))


def test_cells_come_from_one_pass_over_the_cases(spark, cases):
    seen = spark.sparkContext.accumulator(0)

    def counted(batches):
        for b in batches:
            seen.add(b.num_rows)
            yield b

    made = cells.compact(cases.mapInArrow(counted, cases.schema), ["f1", "f2", "f3"])
    assert made.agg(F.sum("w")).first()[0] == 400
    assert seen.value == 400


@pytest.mark.parametrize("ask", [
    lambda c, cfg: report.sweep(c, MATRIX, cfg, ("0.1", "0.5"), ("0", "off")), lambda c, cfg: report.sweep_k(c, MATRIX, cfg, (2, None)), lambda c, cfg: report.speed_up(c, MATRIX, cfg, ("0", "1")),
])
def test_many_runs_share_their_cells(cases, monkeypatch, ask):
    calls, real = [], mine.cell_ops.compact
    monkeypatch.setattr(mine.cell_ops, "compact", lambda *a: calls.append(1) or real(*a))
    assert ask(cases, MineConfig(sigma1="0.02", levels=4)).count()
    assert len(calls) == 1


def test_rows_that_agree_from_a_feature_on_become_one():
    r = np.random.default_rng(1)
    values, u, w = r.integers(-1, 3, (5000, 3)).astype(np.int8), r.integers(0, 4, 5000), r.integers(1, 5, 5000)
    items = catalogue(MATRIX)
    search = Search(values, u, w, items, [item_text(i, MATRIX) for i in items], str, Limits(int(w.sum()), 1, 1, 1, Fraction(0), 4))
    some = search.narrowed((0, search.codes, search.w), 0, 1, 3, 1)
    assert some[1].shape[1] <= 4 * 4 * 4
    assert some[2].sum() == w[values[:, 0] >= 0][values[values[:, 0] >= 0, 0] <= 1].sum()
    plain = np.zeros_like(search.counts(some))
    for row, level, weight in zip(values, u, w, strict=True):
        if 0 <= row[0] <= 1:
            for j in (1, 2):
                plain[search.row0[j] + row[j] + 1, level] += weight
    assert (search.counts(some) == plain).all()


def test_the_order_table_is_made_without_decimals_or_a_sort_of_the_lines(spark):
    plan = wl.order_lines(spark, "/root/testdata/sf0.001")._jdf.queryExecution().toString()
    assert "decimal" not in wl.orders14_cases(spark, "/root/testdata/sf0.001")._jdf.queryExecution().toString().lower()
    assert "SortMergeJoin" not in plan


def test_cents_and_ratios_round_as_stated(spark):
    xs = [0.29, 1.005, 0.005, -0.005, -2.675, 19.999, 0.004999, 123456789.12, None]
    got = [r[0] for r in spark.createDataFrame([(x,) for x in xs], "x double").select(wl.cents("x")).collect()]
    plain = [r[0] for r in spark.createDataFrame([(x,) for x in xs], "x double").select(F.round(F.col("x") * 100).cast("long")).collect()]
    assert got == plain
    ratios = spark.createDataFrame([(7, 2), (-7, 2), (0, 3), (None, 3)], "a long, b long").select(wl.whole(F.col("a"), F.col("b"))).collect()
    assert [r[0] for r in ratios] == [3, -4, 0, None]


OVER_CASES = "allowed_actions bounding_actions dest_range_set dest_range_single dest_space item_extensions items_bound items_canonical items_canonical_max items_canonical_narrow items_canonical_small items_literal".split()


@pytest.mark.parametrize("name", OVER_CASES)
def test_ranges_and_items_are_those_of_the_cases_of_a_table(spark, name):
    df = registry.queries()[name](spark, "/root/testdata/sf0.001")
    assert "lineitem.parquet" in df._jdf.queryExecution().toString()
    assert "cases" in df.columns
