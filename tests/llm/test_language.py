"""Language identification against a plain forward pass over whole documents, with runs of letters of any length."""

from __future__ import annotations

import numpy as np
import pytest

from actlift.llm import langid, queries

DIR = "/root/testdata/sf0.001"


def plain(lattice, probs, word):
    """Log of the sum over all cuts, position by position, nothing shared between words."""
    text, log = langid.MARK + word, np.log(probs)
    at = [np.zeros(probs.shape[1])] + [np.full(probs.shape[1], -np.inf) for _ in text]
    for i in range(len(text)):
        for j in range(i + 1, min(len(text), i + lattice.longest) + 1):
            piece = lattice.ids.get(text[i:j], lattice.size if j == i + 1 else None)
            if piece is not None:
                at[j] = np.logaddexp(at[j], at[i] + log[piece])
    return at[-1]


@pytest.fixture(scope="module")
def fitted(spark):
    return langid.fit(queries.table(spark, DIR, "documents"))


def test_long_runs_are_summed_whole(fitted):
    lattice = langid._lattice(fitted["path"])
    words = ["donaudampfschifffahrtsgesellschaft", "x" * 200, "the" * 400, "漢字仮名交じり文" * 40, "ßẞ", "z", "q" * 3000]
    got = lattice.log_likelihood(words, fitted["probs"])
    for k, word in enumerate(words):
        assert got[k] == pytest.approx(plain(lattice, fitted["probs"], word), rel=1e-12)
    assert lattice.log_likelihood([], fitted["probs"]).shape == (0, len(fitted["langs"]))


def test_shares_of_long_runs_cover_every_letter(fitted):
    lattice = langid._lattice(fitted["path"])
    words = ["q" * 900, "there", "漢" * 300]
    w, i, j, p, sizes = lattice.edges(words)
    used = langid.shares(w, i, j, np.log(fitted["probs"][p, 0]), sizes)
    assert np.bincount(w, weights=used * (j - i)) == pytest.approx(sizes)


def test_whole_documents_score_as_by_brute_force(spark, fitted):
    docs = queries.table(spark, DIR, "documents")
    texts = {r["doc_id"]: r["text"] for r in docs.collect()} | {-1: "Donaudampfschifffahrtsgesellschaftskapitän " * 3, -2: "漢字" * 500, -3: "² ³", -4: "a" * 700}
    odd = spark.createDataFrame([(k, t, 5) for k, t in texts.items()], "doc_id long, text string, lang_pred int")
    lattice, logs = langid._lattice(fitted["path"]), {}
    for r in langid.predict(odd, fitted).collect():
        words = langid.words_of(texts[r["doc_id"]])
        if not words:
            assert (r["lang_pred"], r["score"]) == ("und", 0.0)
            continue
        for w in set(words) - logs.keys():
            logs[w] = plain(lattice, fitted["probs"], w)
        total = sum(logs[w] for w in words) + fitted["prior"]
        odds = np.exp(total - total.max())
        assert r["lang_pred"] == fitted["langs"][int(odds.argmax())]
        assert r["score"] == pytest.approx(odds.max() / odds.sum(), abs=1e-9)


def test_the_model_does_not_depend_on_the_order_of_rows(spark, fitted):
    docs = queries.table(spark, DIR, "documents")
    again = langid.fit(docs.repartition(7, "text"))
    assert (again["probs"] == fitted["probs"]).all()
