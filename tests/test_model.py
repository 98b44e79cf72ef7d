"""Worked examples and laws of ranges, items and bounds, against brute force."""

from __future__ import annotations

import random
from fractions import Fraction
from itertools import combinations, product

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from actlift.functions.discretize import FeatureSpec
from actlift.functions.measures import base_aware_sum, least_count, mu_of
from actlift.operators.influence import InfluenceMatrix
from actlift.operators.items import catalogue

F1, F2 = FeatureSpec("f1", 1, 5), FeatureSpec("f2", 1, 6)
SMALL = InfluenceMatrix.from_rows([("A1", "f1", 1, 5), ("A1", "f2", 1, 6), ("A2", "f1", 4, 2)], [F1, F2])


def items_of(matrix, mode="canonical"):
    return {(i.name, i.f, i.l, i.h, tuple(matrix.names(i.act))) for i in catalogue(matrix, mode)}


def test_small_matrix_items():
    got = sorted((f, lo, hi, acts) for name, f, lo, hi, acts in items_of(SMALL) if name == "f1")
    assert got == sorted([
        (1, 1, 1, ()), (1, 1, 5, ("A1",)), (2, 2, 2, ("A2",)), (2, 2, 5, ("A1", "A2")), (3, 3, 3, ()), (3, 3, 5, ("A1",)), (3, 2, 3, ("A2",)), (3, 2, 5, ("A1", "A2")),
        (4, 4, 4, ()), (4, 4, 5, ("A1",)), (4, 2, 4, ("A2",)), (4, 2, 5, ("A1", "A2")), (5, 5, 5, ("A1",)),
    ])
    assert len([x for x in items_of(SMALL) if x[0] == "f2"]) == 11


def test_destination_space_and_bounding():
    both = ["A1", "A2"]
    assert SMALL.destination_space(both, {"f1": 3, "f2": 3}) == {"f1": (2, 5), "f2": (3, 6)}
    assert SMALL.bounding(both, "f1", 3) == {"A1", "A2"}
    assert SMALL.bounding(both, "f2", 3) == {"A1"}
    assert SMALL.reduce_actions(["A2"], {"f2": 3}) == set()


def item(name, f, actions, mode="canonical"):
    return next(i for i in catalogue(SMALL, mode) if i.name == name and i.f == f and SMALL.names(i.act) == actions)


def agree(a, b):
    return not (a.act & b.forbid or b.act & a.forbid)


def test_accepted_and_rejected_pairs():
    assert not agree(item("f1", 3, ["A1"]), item("f2", 3, []))
    assert agree(item("f1", 3, ["A1"]), item("f2", 3, ["A1"]))
    assert agree(item("f1", 3, ["A1", "A2"]), item("f2", 3, ["A1"]))


def test_extensions_of_a_raised_value():
    first = item("f1", 3, ["A1"])
    assert SMALL.names(~first.forbid & 3) == ["A1"]
    later = [i for i in catalogue(SMALL) if i.name == "f2" and agree(first, i)]
    assert len(later) == 6
    assert all(i.act for i in later)


def random_matrix(seed, features=2, actions=3, top=4):
    r = random.Random(seed)
    specs = [FeatureSpec(f"f{k}", 0, top) for k in range(features)]
    rows = []
    for a in range(actions):
        for s in specs:
            if r.random() < 0.7:
                x, y = r.sample(range(top + 1), 2)
                rows.append((f"a{a}", s.name, x, y))
    return InfluenceMatrix.from_rows(rows, specs, [f"a{a}" for a in range(actions)])


@settings(max_examples=60, deadline=None)
@given(st.integers(0, 10**6), st.sampled_from(["canonical", "literal"]))
def test_masks_say_what_intervals_say(seed, mode):
    m = random_matrix(seed, 3)
    by = {s.name: [i for i in catalogue(m, mode) if i.name == s.name] for s in m.features}
    r = random.Random(seed)
    for _ in range(30):
        some = [r.choice(by[n]) for n in by]
        joint = set().union(*[m.names(i.act) for i in some])
        keeps = all(m.destination_range(joint, i.name, i.f) == (i.l, i.h) for i in some)
        act, forbid = 0, 0
        for i in some:
            act, forbid = act | i.act, forbid | i.forbid
        assert keeps == (act & forbid == 0) == all(agree(a, b) for a, b in combinations(some, 2))


@settings(max_examples=40, deadline=None)
@given(st.integers(0, 10**6))
def test_literal_items_cover_every_reachable_triple(seed):
    m = random_matrix(seed, 2)
    by = {s.name: [i for i in catalogue(m, "literal") if i.name == s.name] for s in m.features}
    found = {(a.f, a.l, a.h, b.f, b.l, b.h, a.act | b.act) for a, b in product(by["f0"], by["f1"]) if agree(a, b)}
    wanted = set()
    for k in range(4):
        for some in combinations(m.actions, k):
            for f, g in product(range(5), range(5)):
                mask = m.mask(m.bounding(some, "f0", f) | m.bounding(some, "f1", g))
                wanted.add((f, *m.destination_range(some, "f0", f), g, *m.destination_range(some, "f1", g), mask))
    assert found == wanted


def test_items_never_exceed_their_bound():
    for seed in range(30):
        m = random_matrix(seed, 2, 4, 6)
        for s in m.features:
            for f in range(7):
                assert len([i for i in catalogue(m) if i.name == s.name and i.f == f]) <= (len(m.actions) + 1) ** 2
        assert all(i.l <= i.f <= i.h for i in catalogue(m))


def test_thresholds_are_exact():
    assert least_count("0.001", 5895) == 6
    assert least_count("0.07", 100) == 7
    assert mu_of("0.001", "0.01", 5895) == 59
    assert mu_of("0.1", "0", 50) == 1
    assert mu_of("0.1", "0", 50, "tight") == 5
    assert least_count(Fraction(1, 3), 9) == 3


@pytest.mark.parametrize("rows", [[("a", "f1", 2, 2)], [("a", "f9", 1, 2)], [("a", "f1", 0, 9)], [("a", "f1", 1, 2), ("a", "f1", 2, 3)]])
def test_bad_matrices_are_refused(rows):
    with pytest.raises(ValueError):
        InfluenceMatrix.from_rows(rows, [F1, F2])


def test_no_actions_and_many_actions():
    none = InfluenceMatrix.from_rows([], [F1])
    assert items_of(none) == {("f1", f, f, f, ()) for f in range(1, 6)}
    wide = InfluenceMatrix.from_rows([(f"a{k:02d}", "f1", 1, 5) for k in range(63)], [F1])
    assert max(i.act for i in catalogue(wide)) == 2**63 - 1
    with pytest.raises(ValueError):
        InfluenceMatrix.from_rows([(f"a{k:02d}", "f1", 1, 5) for k in range(64)], [F1])


@settings(max_examples=150, deadline=None)
@given(st.lists(st.integers(0, 4), min_size=4, max_size=4), st.integers(0, 3), st.integers(1, 5), st.integers(1, 3))
def test_base_aware_bound_is_sound_and_tighter(hist, u, mu, s1):
    if hist[u] < s1 or sum(hist) < max(mu, s1):
        return
    bound, best = base_aware_sum(hist, u, mu, s1), -10.0
    for take in product(*[range(h + 1) for h in hist]):
        n = sum(take)
        if n >= max(mu, s1) and take[u] >= s1:
            best = max(best, sum(v * t for v, t in enumerate(take)) / n - u)
    assert bound >= best - 1e-9
    flat = sorted((v for v, h in enumerate(hist) for _ in range(h)), reverse=True)
    assert bound <= sum(flat[:mu]) / mu - u + 1e-9
