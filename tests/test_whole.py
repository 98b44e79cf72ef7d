"""Runs over all features of a case table, against plain enumeration on a small fixture."""

from __future__ import annotations

import random

import pytest

import __spark_entry__ as entry
from actlift.functions import measures as ms
from actlift.operators import report
from actlift.operators.items import action_text, catalogue, item_text
from actlift.operators.mine import MineConfig, mine_patterns
from actlift.plans import registry
from actlift.plans import workloads as wl


def enumerate_all(data, names, matrix, cfg):
    """Every pattern with both supports and the gain. Children of a set without support are left out, nothing else; each
    pattern's ranges are those of the interval definition for its joint actions."""
    items, n, out = catalogue(matrix), len(data), {}
    by = {f: [i for i in items if i.name == f] for f in names}
    c1, c2, s3 = max(1, ms.least_count(cfg.sigma1, n)), max(1, ms.least_count(cfg.sigma2, n)), ms.ratio(cfg.sigma3)

    def grow(k, chosen, model, base):
        joint = set().union(*[matrix.names(i.act) for i in chosen]) if chosen else set()
        total, sound = sum(r["u"] for r in model), all(matrix.destination_range(joint, i.name, i.f) == (i.l, i.h) for i in chosen)
        if sound and len(chosen) >= cfg.min_length and (joint or not cfg.require_actions):
            for u in range(cfg.levels):
                have = sum(r["u"] == u for r in base)
                if have >= c1 and total - u * len(model) >= s3 * len(model):
                    out[f"{u}|" + ";".join(item_text(i, matrix) for i in chosen)] = (have, len(model), total, action_text(matrix, matrix.mask(joint)))
        for j in range(k, len(names)):
            for i in by[names[j]]:
                m = [r for r in model if r[i.name] is not None and i.l <= r[i.name] <= i.h]
                b = [r for r in base if r[i.name] == i.f]
                if len(m) >= c2 and len(b) >= c1:
                    grow(j + 1, [*chosen, i], m, b)

    grow(0, [], data, data)
    return out


def found(rows):
    return {r["pattern_key"]: (r["base_cnt"], r["model_cnt"], r["util_sum"], r["actionset"]) for r in rows}


def cases14(n=90, seed=5):
    r, out = random.Random(seed), []
    for k in range(n):
        row = {"case_id": k} | {f: r.randint(0, registry.M_ALL14.features[j].hi) for j, f in enumerate(registry.ALL14)}
        if k % 17 == 0:
            row["f3"] = row["f9"] = None
        out.append(row | {"u": min(6, max(0, 5 - 6 * (row["f9"] == 0) + row["f12"] // 4 - row["f14"] // 6 - r.choice([0, 0, 1])))})
    return out


@pytest.fixture(scope="module")
def fixture14(spark):
    return spark.createDataFrame(cases14(), ", ".join(["case_id long", *(f"{f} int" for f in registry.ALL14), "u int"]))


def test_the_whole_order_table_is_mined():
    assert [s.name for s in registry.M_ALL14.features] == [f"f{k}" for k in range(1, 15)]
    items = catalogue(registry.M_ALL14)
    assert {i.name for i in items} == set(registry.ALL14)
    used = set().union(*[registry.M_ALL14.names(i.act) for i in items])
    assert used == {e[0] for e in wl.ENTRIES["max"]}
    assert {(x, i.name) for i in items for x in registry.M_ALL14.names(i.act)} == {(a, f) for a, f, *_ in wl.ENTRIES["max"]}
    assert {"mine_all14", "mine_all14_gain3", "mine_all14_outlier", "mine_topk14", "mine_topk14_report", "sweep14_sigma", "scale_up14", "baseline_then_limit14"} <= set(entry.queries())


@pytest.mark.parametrize(("name", "sigma1", "sigma2", "sigma3", "k"), [
    ("mine_all14", "0.05", "0.01", "0", None), ("mine_all14_gain3", "0.03", "0.1", "3", None), ("mine_all14_outlier", "0.03", "0.5", "0", None), ("mine_topk14", "0.05", "0.01", "0", 100),
    ("mine_topk14_report", "0.05", "0.01", "0", 5),
])
def test_fourteen_features_equal_enumeration(spark, fixture14, monkeypatch, name, sigma1, sigma2, sigma3, k):
    """The registered query itself runs on the fixture; its base support is raised, as 90 cases have no 0.1 %."""
    monkeypatch.setattr(registry.wl, "orders14_cases", lambda *_: fixture14)
    real, seen = registry.mine.mine_patterns, []

    def raised(cases, matrix, cfg, top=None):
        assert (cfg.sigma1, cfg.sigma2, cfg.sigma3, top) == ("0.001", sigma2, sigma3, k)
        seen.append(registry.mine.replace(cfg, sigma1=sigma1))
        return real(cases, matrix, seen[0], top)

    monkeypatch.setattr(registry.mine, "mine_patterns", raised)
    got = found(entry.queries()[name](spark, "").collect())
    want = enumerate_all(cases14(), registry.ALL14, registry.M_ALL14, seen[0])
    if k:
        def rank(x):
            u, (base, n, total, _) = int(x[0].split("|")[0]), x[1]
            return (-(total - u * n) / n, -n, -base, x[0].split("|")[1].count(";") + bool(x[0].split("|")[1]), x[0])

        want = dict(sorted(want.items(), key=rank)[:k])
    assert want
    assert got == want


def test_the_sweep_of_the_whole_table_counts_nodes_everywhere(fixture14):
    cfg = MineConfig(sigma1="0.05")
    rows = report.sweep(fixture14, registry.M_ALL14, cfg, ("0.1", "0.5"), ("0", "3")).collect()
    for r in rows:
        assert r["answers"] == len(enumerate_all(cases14(), registry.ALL14, registry.M_ALL14, MineConfig(sigma1="0.05", sigma2=r["sigma2"], sigma3=r["sigma3"])))
        assert r["generated"] >= r["answers"]


def test_the_sweeps_cover_every_setting_and_count_nodes(spark, fixture14, monkeypatch):
    monkeypatch.setattr(registry.wl, "orders14_cases", lambda *_: fixture14)
    rows = entry.queries()["sweep_k_nodes"](spark, "").collect()
    assert {(r["k"], r["sigma3"]) for r in rows} == {(k, s) for k in (10, 50, 100, 500, None) for s in "0123"}
    by = {(r["k"], r["sigma3"]): r for r in rows}
    for (k, s), r in by.items():
        every = by[None, s]
        assert r["answers"] == (every["answers"] if k is None else min(k, every["answers"]))
        assert r["generated"] <= every["generated"]
        assert every["cut_topk"] == 0
    nodes = entry.queries()["sweep_nodes"](spark, "").collect()
    assert {(r["sigma2"], r["sigma3"]) for r in nodes} == {(a, b) for a in registry.SWEEP2 for b in (*registry.SWEEP3, "off")}
    assert all(r["generated"] >= r["answers"] for r in nodes)
    assert "sweep14_k" in entry.queries()


@pytest.mark.parametrize(("case", "levels", "joint"), [("docs", 2, ("strip_symbols", "symbols", "length")), ("customers", 7, ("bundle", "orders", "lines")), ("events", 7, ("offer", "purchase", "view"))])
def test_the_added_case_tables_are_mined_whole(spark, monkeypatch, case, levels, joint):
    r, names = random.Random(11), tuple(wl.SPECS[case])
    matrix = wl.matrix(case, case, names)
    rows = []
    for k in range(60):
        row = {f: r.randint(s.lo, s.hi) for f, s in wl.SPECS[case].items()}
        rows.append({"case_id": k, **row, "u": min(levels - 1, max(0, 6 - row[joint[1]] // 2 + r.choice([-1, 0, 0, 1])))})
    table = spark.createDataFrame(rows, ", ".join(["case_id long", *(f"{f} int" for f in names), "u int"]))
    monkeypatch.setitem(wl.CASES, case, lambda *_: table)
    got = found(entry.queries()[f"mine_{case}_all"](spark, "").collect())
    assert got == enumerate_all(rows, names, matrix, MineConfig(levels=levels).report())
    both = [k for k, v in got.items() if joint[0] in v[3] and all(f"{f}:" in k for f in joint[1:])]
    assert both
    for f in names:
        assert any(f"{f}:" in k for k in got), f
