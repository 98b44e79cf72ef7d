"""The miner against exhaustive enumeration in plain Python; every switch and engine gives the same answers."""

from __future__ import annotations

import random
from itertools import combinations, product

import pytest
from pyspark.sql import functions as F

from actlift.functions import measures as ms
from actlift.functions.discretize import FeatureSpec
from actlift.operators import baselines, mine, report
from actlift.operators.influence import InfluenceMatrix
from actlift.operators.items import action_text, catalogue, item_text
from actlift.operators.mine import MineConfig

SPECS = [FeatureSpec("f1", 0, 3), FeatureSpec("f2", 0, 3), FeatureSpec("f3", 0, 2)]
MATRIX = InfluenceMatrix.from_rows([("a", "f1", 0, 3), ("b", "f1", 3, 1), ("b", "f2", 0, 2), ("c", "f3", 0, 2), ("c", "f2", 1, 3)], SPECS)
CFG = MineConfig(sigma1="0.02", sigma2="0.1", sigma3="0.25", levels=4)


def rows(seed=3, n=150):
    r = random.Random(seed)
    out = []
    for k in range(n):
        f = [r.choice([0, 1, 2, 3, None]) if r.random() < 0.1 else r.randint(0, 3), r.randint(0, 3), r.randint(0, 2)]
        u = min(3, max(0, (f[0] or 0) // 2 + f[2] // 2 + r.choice([-1, 0, 0, 1])))
        out.append((k, *f, u))
    return out


@pytest.fixture(scope="module")
def cases(spark):
    return spark.createDataFrame(rows(), "case_id long, f1 int, f2 int, f3 int, u int")


def brute(data, cfg, mode="canonical", matrix=MATRIX):
    items, n, out = catalogue(matrix, mode), len(data), {}
    c1, c2, s3 = ms.least_count(cfg.sigma1, n), ms.least_count(cfg.sigma2, n), ms.ratio(cfg.sigma3)
    by = [[i for i in items if i.feature == j] for j in range(3)]
    for k in range(4):
        for some in combinations(range(3), k):
            for chosen in product(*[by[j] for j in some]):
                joint = set().union(*[matrix.names(i.act) for i in chosen]) if chosen else set()
                if any(matrix.destination_range(joint, i.name, i.f) != (i.l, i.h) for i in chosen):
                    continue
                model = [r for r in data if all(r[1 + i.feature] is not None and i.l <= r[1 + i.feature] <= i.h for i in chosen)]
                for u in range(cfg.levels):
                    base = sum(r[4] == u and all(r[1 + i.feature] == i.f for i in chosen) for r in data)
                    total = sum(r[4] for r in model)
                    if base >= max(1, c1) and len(model) >= max(1, c2) and total - u * len(model) >= s3 * len(model):
                        key = f"{u}|" + ";".join(item_text(i, matrix) for i in chosen)
                        out[key] = (base, len(model), total, action_text(matrix, matrix.mask(joint)))
    return out


def got(result):
    return {r["pattern_key"]: (r["base_cnt"], r["model_cnt"], r["util_sum"], r["actionset"]) for r in result.patterns.collect()}


@pytest.mark.parametrize("more", [
    {}, {"counting": "cuboid"}, {"counting": "member"}, {"population": "partitioned"}, {"prune_gain": None}, {"prune_gain": "max"}, {"prune_gain": "base_aware"}, {"mu_mode": "tight"},
    {"prune_support": False}, {"counting": "cuboid", "enumerate": "itemsets"}, {"compaction": "always"}, {"counting": "cuboid", "prune_gain": "base_aware"}, {"item_mode": "literal"},
    {"counting": "scan"}, {"counting": "scan", "scan_nodes": 7}, {"counting": "cuboid", "max_block": 9}, {"counting": "member", "max_block": 9}, {"counting": "cuboid", "prune_subsets": True},
    {"u_order": (3, 0, 2, 1)}, {"counting": "cuboid", "u_order": (0, 1, 2, 3)}, {"interval_coding": True}, {"counting": "scan", "interval_coding": True, "prune_subsets": True},
])
def test_every_way_gives_the_brute_force_answers(cases, more):
    cfg = MineConfig(sigma1=CFG.sigma1, sigma2=CFG.sigma2, sigma3=CFG.sigma3, levels=4, **more)
    assert got(mine.mine_patterns(cases, MATRIX, cfg)) == brute(rows(), cfg, cfg.item_mode)


def test_prunings_cut_nodes_and_not_answers(cases):
    run = lambda **m: mine.mine_patterns(cases, MATRIX, MineConfig(sigma1="0.02", sigma2="0.1", sigma3="1", levels=4, **m))
    none, loose, mean, aware = run(prune_gain=None), run(prune_gain="max"), run(), run(prune_gain="base_aware")
    nodes = [x.total("generated") for x in (none, loose, mean, aware)]
    assert nodes == sorted(nodes, reverse=True)
    assert nodes[0] > nodes[2]
    assert got(none) == got(loose) == got(mean) == got(aware)
    assert run(counting="cuboid").total("generated") == mean.total("generated")
    assert baselines.itemsets_then_filter(cases, MATRIX, MineConfig(sigma1="0.02", sigma2="0.1", sigma3="1", levels=4)).total("generated") > mean.total("generated")


@pytest.mark.parametrize("k", [1, 7, 40, 10_000])
@pytest.mark.parametrize("counting", ["subtree", "cuboid"])
def test_top_k_is_the_head_of_all(cases, k, counting):
    cfg = MineConfig(sigma1="0.02", sigma2="0.1", sigma3="0", levels=4, counting=counting)
    head = [r["pattern_key"] for r in baselines.mine_then_limit(cases, MATRIX, k, cfg).collect()]
    top = mine.mine_top_k(cases, MATRIX, k, cfg)
    assert [r["pattern_key"] for r in top.patterns.orderBy(*mine.total_order()).collect()] == head
    if k == 1:
        assert top.total("generated") <= mine.mine_patterns(cases, MATRIX, cfg).total("generated")


@pytest.mark.parametrize("k", [3, 60])
@pytest.mark.parametrize("counting", ["subtree", "cuboid"])
def test_utilities_in_a_stated_order_give_the_same_head(cases, k, counting):
    cfg = MineConfig(sigma1="0.02", sigma2="0.1", sigma3="0", levels=4, counting=counting, u_order=(0, 1, 2, 3))
    head = [r["pattern_key"] for r in baselines.mine_then_limit(cases, MATRIX, k, CFG.__class__(sigma1="0.02", sigma2="0.1", sigma3="0", levels=4)).collect()]
    assert [r["pattern_key"] for r in mine.mine_top_k(cases, MATRIX, k, cfg).patterns.orderBy(*mine.total_order()).collect()] == head


def test_interval_coding_merges_values_and_keeps_answers(cases, monkeypatch):
    cfg = MineConfig(sigma1="0.15", sigma2="0.1", sigma3="-1", levels=4, interval_coding=True)
    seen, real = [], mine.cell_ops.merge_values

    def spy(cells, edges):
        out = real(cells, edges)
        seen.extend(tuple(c.agg(F.count("*"), F.sum("w")).first()) for c in (cells, out))
        return out

    monkeypatch.setattr(mine.cell_ops, "merge_values", spy)
    found = mine.mine_patterns(cases, MATRIX, cfg)
    assert got(found) == brute(rows(), cfg)
    assert got(found)
    (before, weight), (after, same) = seen
    assert after < before
    assert weight == same


def test_subset_check_cuts_candidates(cases):
    run = lambda **m: mine.mine_patterns(cases, MATRIX, MineConfig(sigma1="0.02", sigma2="0.3", sigma3="1", levels=4, counting="cuboid", **m)).total("generated")
    assert run(prune_subsets=True) < run()


def test_report_preset_and_lengths(cases):
    full = {k: v for k, v in brute(rows(), CFG).items() if v[3] != "-" and not k.endswith("|")}
    assert got(mine.mine_patterns(cases, MATRIX, CFG.report())) == full
    short = MineConfig(sigma1="0.02", sigma2="0.1", sigma3="0.25", levels=4, max_length=0)
    assert got(mine.mine_patterns(cases, MATRIX, short)) == {k: v for k, v in brute(rows(), CFG).items() if k.endswith("|")}


def test_sigma2_zero_empty_table_and_single_level(spark, cases):
    cfg = MineConfig(sigma1="0.02", sigma2="0", sigma3="0", levels=4)
    assert got(mine.mine_patterns(cases, MATRIX, cfg)) == brute(rows(), cfg)
    empty = cases.where("false")
    assert mine.mine_patterns(empty, MATRIX, cfg).patterns.count() == 0
    assert mine.mine_top_k(empty, MATRIX, 5, cfg).patterns.count() == 0
    flat = cases.withColumn("u", F.lit(0))
    found = mine.mine_patterns(flat, MATRIX, MineConfig(sigma1="0.1", sigma2="0.1", levels=1)).patterns
    assert found.where("u <> 0").count() == 0 < found.count()


def test_frequent_itemsets_are_a_special_case(spark, cases):
    from pyspark.ml.fpm import FPGrowth

    names = ["f1", "f2", "f3"]
    none = InfluenceMatrix.from_rows([], SPECS)
    cube = {tuple(r) for r in baselines.frequent_itemsets(cases, names, "0.05").collect()}
    assert {tuple(r) for r in baselines.frequent_as_patterns(cases, none, "0.05").collect()} == cube
    tokens = cases.select(F.filter(F.array(*[F.when(F.col(n).isNotNull(), F.concat(F.lit(f"{n}="), F.col(n).cast("string"))) for n in names]), lambda x: x.isNotNull()).alias("items"))
    grown = {(";".join(sorted(r["items"])), r["freq"]) for r in FPGrowth(minSupport=0.05).fit(tokens).freqItemsets.collect()}
    assert grown == cube


def test_raising_a_rate_has_a_gain(spark):
    data = [(k, rate, married, u) for k, (rate, married, u) in enumerate([(0, 0, 0)] * 8 + [(1, 0, 1)] * 7 + [(1, 0, 0)] + [(0, 1, 1)] * 4 + [(1, 1, 1)] * 4)]
    toy = spark.createDataFrame(data, "case_id long, rate int, married int, u int")
    m = InfluenceMatrix.from_rows([("raise", "rate", 0, 1)], [FeatureSpec("rate", 0, 1), FeatureSpec("married", 0, 1)])
    found = {r["pattern_key"]: r["ad"] for r in mine.mine_patterns(toy, m, MineConfig(sigma1="0.1", sigma2="0.1", levels=2).report()).patterns.collect()}
    assert found["0|rate:0:0-1:raise;married:0:0-0:-"] == pytest.approx(7 / 16)


def test_optimistic_mean(spark):
    h = spark.createDataFrame([(0, 1, 1, 1, 2)], "h0 long, h1 long, h2 long, h3 long, h4 long")
    top = h.select(ms.top_mu_sum([F.col(f"h{v}") for v in range(5)], 3).alias("s"), (ms.sum_of([F.col(f"h{v}") for v in range(5)]) / 5).alias("mean")).first()
    assert top["s"] == 11
    assert top["mean"] == pytest.approx(2.8)


def test_partitions_and_order_do_not_matter(cases):
    base = got(mine.mine_patterns(cases, MATRIX, CFG))
    assert got(mine.mine_patterns(cases.orderBy(F.rand(1)).repartition(7), MATRIX, CFG)) == base


def test_audit_and_explain(cases):
    assert {r["violations"] for r in report.prune_audit(cases, MATRIX, MineConfig(sigma1="0.02", sigma2="0.1", levels=4)).collect()} == {0}
    top = mine.mine_top_k(cases, MATRIX, 5, CFG.report()).patterns
    again = {r["pattern_key"]: (r["base_again"], r["model_again"]) for r in report.explain(cases, top, ["f1", "f2", "f3"]).collect()}
    assert again == {r["pattern_key"]: (r["base_cnt"], r["model_cnt"]) for r in top.collect()}
