"""Encoders, sources and sinks, SQL functions, streams and the joins around patterns."""

from __future__ import annotations

import datetime as dt

import pytest
from pyspark.sql import functions as F

from actlift.functions import discretize as d
from actlift.functions import sqlapi
from actlift.functions.discretize import FeatureSpec
from actlift.operators import cells, mine, patterns, report
from actlift.operators.influence import InfluenceMatrix
from actlift.operators.mine import MineConfig
from actlift.sources import tables
from actlift.streaming import cells as stream

SPECS = [FeatureSpec("f1", 0, 3), FeatureSpec("f2", 0, 3)]
MATRIX = InfluenceMatrix.from_rows([("a", "f1", 0, 3), ("b", "f2", 3, 0)], SPECS)


@pytest.fixture(scope="module")
def cases(spark):
    rows = [(k, k % 4, (k // 4) % 4, min(3, k % 4 // 2 + (k // 16) % 2)) for k in range(96)]
    return spark.createDataFrame(rows, "case_id long, f1 int, f2 int, u int")


def test_encoders_keep_nulls_and_clamp(spark):
    x = spark.createDataFrame([(-5.0, "b"), (0.0, "a"), (19.9, "zz"), (500.0, None), (None, "c")], "x double, s string")
    row = lambda c: [r[0] for r in x.select(c).collect()]
    assert row(d.band(F.col("x"), 10)) == [0, 0, 1, 6, None]
    assert row(d.clamp(F.col("x"), 1, 5)) == [1, 1, 5, 5, None]
    assert row(d.cuts(F.col("x"), [0, 20, 500])) == [0, 1, 1, 3, None]
    assert row(d.log_band(F.col("x"))) == [0, 0, 1, 2, None]
    assert row(d.categories(F.col("s"), ["a", "b", "c"])) == [1, 0, None, None, 2]
    n = spark.range(70).withColumn("v", F.col("id").cast("double"))
    assert {r["count"] for r in d.ntile_band(n, "v", "b").groupBy("b").count().collect()} == {10}
    assert d.quantile_band(n, "v", "b").select(F.max("b")).first()[0] == 6
    assert d.encode(n, "id", {"b": d.band(F.col("v"), 10)}, F.when(F.col("id") > 0, F.lit(1))).count() == 69


@pytest.mark.parametrize("kind", ["parquet", "orc", "csv", "json"])
def test_cases_and_matrices_from_files(spark, cases, tmp_path, kind):
    cases.write.format(kind).option("header", "true").save(f"{tmp_path}/{kind}")
    back = tables.read_cases(spark, f"{tmp_path}/{kind}", kind, ["f1", "u"])
    assert back.columns == ["f1", "u"]
    assert back.agg(F.sum("u")).first()[0] == cases.agg(F.sum("u")).first()[0]
    MATRIX.to_df(spark).drop("bit").write.format(kind).option("header", "true").save(f"{tmp_path}/m{kind}")
    got = tables.read_matrix(spark, f"{tmp_path}/m{kind}", SPECS, kind)
    assert sorted(map(str, got.entries)) == sorted(map(str, MATRIX.entries))
    with pytest.raises(ValueError):
        tables.read_cases(spark, "x", "xml")


def test_pattern_sinks(spark, cases, tmp_path):
    found = mine.mine_patterns(cases, MATRIX, MineConfig(sigma1="0.01", sigma2="0.1", levels=4)).patterns
    tables.write_patterns(found, f"{tmp_path}/p")
    tables.write_patterns(found, f"{tmp_path}/j", "json")
    assert spark.read.parquet(f"{tmp_path}/p").count() == spark.read.json(f"{tmp_path}/j").count() == found.count()
    tables.as_view(found, "found_patterns")
    assert spark.sql("SELECT count(*) FROM found_patterns WHERE u = 0").first()[0] == found.where("u = 0").count()


def test_sql_functions(spark):
    sqlapi.register_functions(spark)
    assert spark.sql("SELECT range_low(3, 4, 2), range_high(3, 1, 5), range_low(9, 4, 2), range_high(0, 1, 5)").first()[:] == (2, 5, 9, 0)
    assert spark.sql("SELECT top_mu_mean(array(0L, 1L, 1L, 1L, 2L), 3L)").first()[0] == pytest.approx(11 / 3)
    assert sqlapi.items_of(spark, MATRIX).count() == len({(i["name"], i["f"], i["l"], i["h"]) for i in sqlapi.items_of(spark, MATRIX).collect()})


def test_cells_and_interval_coding(spark, cases):
    always, never = cells.compact(cases, ["f1", "f2"], "always"), cells.compact(cases, ["f1", "f2"], "never")
    assert always.agg(F.sum("w")).first()[0] == never.count() == 96
    assert always.count() < 96
    merged = cells.merge_values(always, {"f1": [0, 2], "f2": [0]})
    assert {r["f1"] for r in merged.collect()} == {0, 2}
    assert merged.agg(F.sum("w")).first()[0] == 96
    plan = cells.covers([0b11, 0b101, 0b110, 0b1001, 0b1100], 3)
    assert sorted(x for parts in plan.values() for x in parts) == [0b11, 0b101, 0b110, 0b1001, 0b1100]
    assert all(p & ~c == 0 and c.bit_count() <= 3 for c, parts in plan.items() for p in parts)
    cube = {(r["subset"], r["f1"], r["f2"]): r["h0"] for r in cells.cuboids(always, ["f1", "f2"], [1, 3], 4).collect()}
    assert cube[1, 0, None] == cases.where("f1 = 0 and u = 0").count()


def test_rolled_up_cuboids_equal_direct_ones(spark, monkeypatch):
    rows = [(k, k % 3 if k % 7 else None, k % 2, (k // 3) % 4, k % 4, 1) for k in range(120)]
    table = spark.createDataFrame(rows, "id long, a int, b int, c int, u int, w long")
    sets = [1, 2, 3, 4, 5, 6, 7]
    direct = sorted(map(repr, cells.cuboids(table, ["a", "b", "c"], sets, 4).collect()))
    monkeypatch.setattr(cells, "DIRECT_SETS", 1)
    monkeypatch.setattr(cells, "COVER_WIDTH", 3)
    assert sorted(map(repr, cells.cuboids(table, ["a", "b", "c"], sets, 4).collect())) == direct


def test_triples_keys_and_views(spark, cases):
    found = mine.mine_patterns(cases, MATRIX, MineConfig(sigma1="0.01", sigma2="0.1", levels=4).report()).patterns
    one = found.orderBy(*mine.total_order()).first()
    u, items = patterns.parse(one["pattern_key"])
    assert u == one["u"]
    assert len(items) == one["length"]
    triple = patterns.to_triple(found.where(F.col("pattern_key") == one["pattern_key"]), ["f1", "f2"]).first()
    assert triple["base"].startswith(f"u={u}")
    assert 0 < report.nonredundant(found).count() <= found.count()


def test_as_of_takes_the_latest_not_after(spark):
    t = lambda h: dt.datetime(2024, 1, 1, h)
    left = spark.createDataFrame([(1, t(5), 10), (1, t(1), 11), (2, t(9), 12), (1, t(3), 13)], "key int, ts timestamp, id int")
    right = spark.createDataFrame([(1, t(3)), (1, t(4)), (3, t(1))], "key int, at timestamp")
    got = {r["id"]: r["at"] for r in patterns.as_of(left, right).collect()}
    assert got == {10: t(4), 11: None, 12: None, 13: t(3)}


def test_streams_windows_and_repeats(spark, tmp_path):
    from actlift.plans import workloads as wl

    rows = [(k % 30, dt.datetime(2024, 1, 1 + k % 3, k % 24, 5 * (k % 12)), k % 4, ["view", "error", "click"][k % 3], 1.25, "{}") for k in range(60)]
    events = spark.createDataFrame(rows, "event_id long, ts timestamp, user_id long, event_type string, value double, props string")
    events.dropDuplicates(["event_id"]).repartition(4).write.parquet(f"{tmp_path}/events.parquet")
    batch = wl.event_cases(spark, str(tmp_path)).groupBy("view", "error", "u").agg(F.count("*").alias("w"))
    live = stream.drained_cells(spark, str(tmp_path), ("view", "error"))
    assert sorted(map(tuple, live.collect())) == sorted(map(tuple, batch.collect()))
    source = lambda: stream.event_stream(spark, str(tmp_path))
    assert stream.drain(stream.sliding(source())).count() >= 0
    assert stream.drain(stream.sessions(source())).count() >= 0
    assert stream.drain(stream.daily_counts(source())).count() >= 0
    seen = []
    found = mine.mine_top_k(batch_cases := wl.event_cases(spark, str(tmp_path)), InfluenceMatrix.from_rows([("x", "view", 0, 6)], [FeatureSpec("view", 0, 6)]), 3, MineConfig(sigma1="0.01", sigma2="0.01")).patterns
    stream.rescore(found, ["view"], lambda t: seen.append(t.count()))(batch_cases, 0)
    assert seen == [found.count()]
