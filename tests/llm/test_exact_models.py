"""The fitted models against slow, plain forms of the same mathematics."""

from __future__ import annotations

import zlib
from math import exp, log, sqrt

import numpy as np
import pytest

from actlift.llm import quality, queries, toxicity

DIR = "/root/testdata/sf0.01"


@pytest.fixture(scope="module")
def tables(spark):
    docs, labels = queries.table(spark, DIR, "documents"), queries.table(spark, DIR, "labels")
    return docs, labels, {r["doc_id"]: r["text"] for r in docs.collect()}, labels.collect()


def learning(rows, column):
    return {r["doc_id"]: r[column] for r in rows if zlib.crc32(str(r["doc_id"]).encode()) % 5 != 0 and r[column] in (0, 1)}


# --- isotonic regression ---------------------------------------------------------------------------------------------


def slow_isotonic(total, good):
    """Least squares under order, by the largest of the smallest means; empty cells are filled in between."""
    at = np.flatnonzero(total)
    fitted = [max(min(good[at[a : b + 1]].sum() / total[at[a : b + 1]].sum() for b in range(k, len(at))) for a in range(k + 1)) for k in range(len(at))]
    return np.interp(np.arange(len(total)), at, fitted)


def test_calibration_is_isotonic_regression():
    rng = np.random.default_rng(7)
    for _ in range(60):
        n = int(rng.integers(1, 40))
        total = rng.integers(0, 6, n).astype(float)
        total[rng.integers(n)] += 1
        good = rng.binomial(total.astype(int), rng.random(n)).astype(float)
        rate = quality.isotonic(total, good)
        assert rate == pytest.approx(slow_isotonic(total, good))
        assert (rate * total).sum() == pytest.approx(good.sum())
    one = quality.isotonic(np.full(10, 10.0), np.array([1, 9, 8, 7, 6, 5, 4, 3, 2, 10.0]))
    assert one == pytest.approx([0.1, *[0.55] * 8, 1.0])
    assert (quality.isotonic(np.zeros(4), np.zeros(4)) == 0.5).all()


def test_quality_scores_follow_from_the_normal_equations(spark, tables):
    docs, labels, texts, rows = tables
    known = {k: y for k, y in learning(rows, "quality").items() if k in texts}
    stats = {k: quality.statistics(t) for k, t in texts.items()}
    x, y = np.array([stats[k] for k in known]), np.array(list(known.values()), float)
    centre = x.mean(axis=0)
    scale = np.sqrt(np.maximum((x**2).mean(axis=0) - centre**2, 1e-8))
    wide = quality.fourier(x, centre, scale)
    weights = np.linalg.lstsq(np.vstack([wide, sqrt(quality.RIDGE) * np.eye(wide.shape[1])]), np.r_[y, np.zeros(wide.shape[1])], rcond=None)[0]
    cell = quality.cell_of(wide @ weights)
    total, good = np.zeros(quality.GRID), np.zeros(quality.GRID)
    np.add.at(total, cell, 1)
    np.add.at(good, cell, y)
    rate = slow_isotonic(total, good)
    raw = quality.fourier(np.array(list(stats.values())), centre, scale) @ weights
    want = dict(zip(stats, rate[quality.cell_of(raw)], strict=True))
    sure = dict(zip(stats, np.abs((raw + 0.5) / 2.0 * quality.GRID % 1 - 0.5) < 0.499, strict=True))  # not on the edge of a cell
    got = {r["doc_id"]: r["score"] for r in quality.digest(docs, labels).collect()}
    assert got.keys() == want.keys()
    assert sum(sure.values()) > 0.95 * len(sure)
    assert all(got[k] == pytest.approx(want[k], abs=1e-6) for k in got if sure[k])


# --- FTRL-proximal ---------------------------------------------------------------------------------------------------


def slow_ftrl(rows, epochs):
    """Sparse, one coordinate at a time."""
    z, n = {}, {}

    def weight(s):
        if abs(z.get(s, 0.0)) <= toxicity.L1:
            return 0.0
        sign = 1 if z[s] > 0 else -1
        return -(z[s] - sign * toxicity.L1) / ((toxicity.BETA + sqrt(n[s])) / toxicity.RATE + toxicity.L2)

    for epoch in range(epochs):
        for k in np.random.default_rng(epoch).permutation(len(rows)):
            slots, values, label = rows[k]
            at = [*zip(slots.tolist(), values.tolist(), strict=True), (2**toxicity.BITS, 1.0)]
            w = {s: weight(s) for s, _ in at}
            seen = set()
            raw = sum(w[s] * x for s, x in at)
            error = 1 / (1 + exp(-min(max(raw, -35), 35))) - label
            for s, x in at:
                if (s, x) in seen:
                    continue
                seen.add((s, x))
                g = error * x
                before = n.get(s, 0.0)
                n[s] = before + g * g
                z[s] = z.get(s, 0.0) + g - (sqrt(n[s]) - sqrt(before)) / toxicity.RATE * w[s]
    return {s: weight(s) for s in z if weight(s)}


def test_learner_follows_the_update_rule():
    """Slots are distinct in every row here; where a word's slot meets a pair's, the two steps are not the rule's concern."""
    rng = np.random.default_rng(5)
    rows = []
    for k in range(120):
        slots = np.unique(rng.integers(0, 60, 8)) * 2 + np.array(k % 2)
        rows.append((slots, np.where(np.arange(len(slots)) % 2, 1.0, toxicity.PAIR_VALUE), float(k % 2 if k % 7 else 1 - k % 2)))
    model = toxicity.FtrlProximal()
    for epoch in range(4):
        for k in np.random.default_rng(epoch).permutation(len(rows)):
            model.learn(*rows[k])
    want, got = slow_ftrl(rows, 4), model.weights(slice(None))
    assert set(np.flatnonzero(got)) == set(want)
    assert all(got[s] == pytest.approx(w, rel=1e-9) for s, w in want.items())


def test_toxicity_scores_are_those_of_the_learner_over_the_sample(spark, tables):
    docs, labels, texts, rows = tables
    known = {k: y for k, y in learning(rows, "toxic").items() if k in texts}
    sizes = {y: sum(v == y for v in known.values()) for y in (0, 1)}
    assert max(sizes.values()) <= toxicity.ROWS_PER_CLASS  # so the sample is all of them
    place = {r[0]: r[1] for r in labels.selectExpr("doc_id", "pmod(xxhash64(doc_id), 1000003) / 1000003").collect()}
    memo = toxicity.WordHashes()
    made = {k: toxicity.features(t, memo) for k, t in texts.items()}
    order = sorted(known, key=lambda k: (place[k], known[k]))
    assert len({place[k] for k in order}) == len(order)
    model = toxicity.FtrlProximal()
    for epoch in range(toxicity.EPOCHS):
        for k in np.random.default_rng(epoch).permutation(len(order)):
            model.learn(*made[order[k]], known[order[k]])
    w = model.weights(slice(None))
    for r in toxicity.digest(docs, labels).collect():
        slots, values = made[r["doc_id"]]
        raw = (w[slots] * values).sum() + w[-1]
        assert log(r["score"] / (1 - r["score"])) == pytest.approx(min(max(raw, -35), 35), abs=1e-6)
        assert r["predicted"] == (r["score"] >= 0.5)
