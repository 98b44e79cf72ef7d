"""The search by feature sets: the answers and node counts of the depth-first search, from one table of counts a set."""

from __future__ import annotations

import random

import numpy as np
import pytest

from actlift.functions.discretize import FeatureSpec
from actlift.operators import mine, report, tablesearch
from actlift.operators.influence import InfluenceMatrix
from actlift.operators.items import action_text, catalogue, item_text
from actlift.operators.localsearch import Search
from actlift.operators.mine import MineConfig, limits_of, mine_patterns
from actlift.operators.tablesearch import Layout, TableSearch

M, R = 5, 4
SPECS = [FeatureSpec(f"f{k}", 0, 3) for k in range(M)]
MATRIX = InfluenceMatrix.from_rows([("a", "f0", 0, 3), ("b", "f0", 3, 1), ("b", "f1", 0, 2), ("c", "f3", 0, 3), ("c", "f1", 1, 3), ("d", "f4", 3, 0)], SPECS)
ITEMS = catalogue(MATRIX)
TEXTS = [item_text(i, MATRIX) for i in ITEMS]
NAMES = lambda m: action_text(MATRIX, m)


def table(n=900, seed=2):
    r = np.random.default_rng(seed)
    values = r.integers(-1, 4, (n, M))
    return values, np.clip(values[:, 0] // 2 + values[:, 3] // 2 + r.integers(0, 2, n), 0, R - 1), r.integers(1, 4, n)


def words(values, u, w, layout):
    word = u.astype(np.int64)
    for j, shift in enumerate(layout.shifts):
        word |= (values[:, j] + 1).astype(np.int64) << shift
    return word, w


def by_subtree(values, u, w, lim):
    search = Search(values.astype(np.int8), u, w, ITEMS, TEXTS, NAMES, lim)
    alive = search.judged_root(search.root_histogram())
    search.first_level(alive)
    for k in search.firsts:
        for j in range(ITEMS[k].feature + 1, M):
            search.run_unit(k, j, alive)
    return search


def by_tables(values, u, w, lim):
    layout = Layout.of(ITEMS, M, R)
    search = TableSearch(*words(values, u, w, layout), layout, ITEMS, TEXTS, NAMES, lim)
    alive = search.judged_root(np.bincount(u, weights=w, minlength=R).astype(np.int64))
    for unit in search.units():
        for _ in search.run(unit, alive):
            pass
    return search


@pytest.mark.parametrize("more", [{}, {"sigma3": "1"}, {"prune_gain": None}, {"prune_gain": "base_aware"}, {"prune_support": False}, {"max_length": 3}, {"min_length": 2, "require_actions": True}])
@pytest.mark.parametrize("limits", [(1 << 22, 1 << 23), (500, 64)])
def test_equal_patterns_and_node_counts(monkeypatch, more, limits):
    """Also where families are split for the size of their tables, and where rows become one."""
    monkeypatch.setattr(tablesearch, "TABLE", limits[0])
    monkeypatch.setattr(tablesearch, "MERGE", limits[1])
    values, u, w = table()
    lim = limits_of(MineConfig(sigma1="0.004", sigma2="0.02", levels=R, **more), int(w.sum()), None)
    one, two = by_subtree(values, u, w, lim), by_tables(values, u, w, lim)
    assert sorted(r for _, r in two.best.heap) == sorted(r for _, r in one.best.heap)
    assert len(two.best.heap) > 20
    plain = lambda s: {level: {k: v for k, v in row.items() if k != "expanded"} for level, row in s.stats.rows.items()}
    assert plain(one) == plain(two)


@pytest.mark.parametrize("k", [3, 40])
def test_equal_k_best(k):
    values, u, w = table(seed=7)
    lim = limits_of(MineConfig(sigma1="0.004", sigma2="0.02", levels=R), int(w.sum()), k)
    assert sorted(by_tables(values, u, w, lim).best.heap) == sorted(by_subtree(values, u, w, lim).best.heap)


def test_rows_are_passed_once_for_a_set_of_features(monkeypatch):
    seen, real = [], TableSearch.counted
    monkeypatch.setattr(TableSearch, "counted", lambda self, family, j: seen.append((*family.features, j)) or real(self, family, j))
    values, u, w = table()
    two = by_tables(values, u, w, limits_of(MineConfig(sigma1="0.004", sigma2="0.02", levels=R), int(w.sum()), None))
    assert len([x for x in seen if len(x) > 3]) == len({x for x in seen if len(x) > 3})
    assert two.stats.rows[4]["generated"] > 20 * len(seen)


def test_more_cells_than_a_subtree_task_takes_are_not_mined_level_by_level(spark):
    r = random.Random(4)
    rows = [(k, *[r.choice([0, 1, 2, 3, None]) for _ in range(M)], r.randint(0, R - 1)) for k in range(300)]
    cases = spark.createDataFrame(rows, ", ".join(["case_id long", *(f"f{k} int" for k in range(M)), "u int"]))
    cfg = MineConfig(sigma1="0.01", sigma2="0.05", levels=R, max_task_cells=50)
    found, plain = mine_patterns(cases, MATRIX, cfg), mine_patterns(cases, MATRIX, MineConfig(sigma1="0.01", sigma2="0.05", levels=R, counting="subtree"))
    assert found.counting == "tables"
    assert sorted(map(tuple, found.patterns.collect())) == sorted(map(tuple, plain.patterns.collect()))
    assert found.total("generated") == plain.total("generated")


def test_the_runs_of_a_sweep_send_their_cells_once(spark, monkeypatch):
    r = random.Random(4)
    rows = [(k, *[r.choice([0, 1, 2, 3, None]) for _ in range(M)], r.randint(0, R - 1)) for k in range(200)]
    cases = spark.createDataFrame(rows, ", ".join(["case_id long", *(f"f{k} int" for k in range(M)), "u int"]))
    sent, real = [], mine._words
    monkeypatch.setattr(mine, "_words", lambda *a: sent.append(1) or real(*a))
    assert report.sweep_k(cases, MATRIX, MineConfig(sigma1="0.02", sigma2="0.1", levels=R), (2, None)).count() == 2
    assert len(sent) == 1
