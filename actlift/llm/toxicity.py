"""Toxicity: logistic regression by FTRL-proximal over hashed word n-grams and skip-grams.

Per-coordinate rates and L1 sparsity leave a few thousand weights, which are broadcast. It is fitted on a bounded
sample of labelled rows (``ROWS_PER_CLASS`` of each label, in expectation) in one task, in a fixed order; scoring
covers every text whole. Null and empty texts get the score of the intercept alone. Rows of the held-out fold,
and labels that are null, are never learnt from. Unless rows of both labels are met, nothing can be told apart: every
score is ``UNKNOWN``, below any sensible limit, so nothing is rejected. The learner holds at most ``SLOTS`` features,
and takes the sample's rows in a random fixed order until they are used up. Repeated rows are scored alike, extra
columns pass through, a column named as the output is replaced; an empty table gives an empty result.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .shared import WordHashes, crc_mod, mix64, trimmed, unused, word_hashes

ROWS_PER_CLASS = 4_000
#: Bound of the learner's memory: features of all rows together (4 bytes each), and one row more.
SLOTS = 64_000_000
#: Score where nothing was learnt.
UNKNOWN = 0.25
BITS = 20
RATE, BETA, L1, L2, EPOCHS = 3.0, 1.0, 3.0, 0.1, 6
#: Value of a pair's feature beside a word's 1.0: rare pairs otherwise memorise single documents.
PAIR_VALUE = 0.2
WORDS = re.compile(rb"[a-z0-9\x80-\xff]+")
_SALT = [np.uint64(x) for x in (0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9)]


def features(text: str | None, memo: WordHashes) -> tuple[np.ndarray, np.ndarray]:
    """Distinct slots, and their values, of words, word pairs and pairs with one word between."""
    words = WORDS.findall(text.lower().encode("utf-8", "surrogatepass")) if text else []
    if not words:
        return np.empty(0, np.int64), np.empty(0)
    h = word_hashes(words, memo)
    slot = lambda x: np.unique(x >> np.uint64(64 - BITS)).astype(np.int64)
    single = slot(mix64(h + _SALT[0]))
    pairs = slot(np.concatenate([mix64(h[:-gap] * np.uint64(3) + mix64(h[gap:] + _SALT[gap])) for gap in (1, 2) if len(h) > gap] or [np.empty(0, np.uint64)]))
    return np.concatenate([single, pairs]), np.repeat([1.0, PAIR_VALUE], [len(single), len(pairs)])


class FtrlProximal:
    """Online logistic regression; the weight of a slot follows from its z and n only when it is needed."""

    def __init__(self) -> None:
        self.z, self.n = np.zeros(2**BITS + 1), np.zeros(2**BITS + 1)

    def weights(self, at: np.ndarray | slice) -> np.ndarray:
        z, n = self.z[at], self.n[at]
        free = np.sign(z) * np.maximum(np.abs(z) - L1, 0.0)
        return -free / ((BETA + np.sqrt(n)) / RATE + L2)

    def learn(self, slots: np.ndarray, values: np.ndarray, label: float) -> None:
        at, x = np.append(slots, 2**BITS), np.append(values, 1.0)  # the last slot is the intercept
        w = self.weights(at)
        error = 1.0 / (1.0 + np.exp(-np.clip(w @ x, -35, 35))) - label
        step = error * x
        grown = self.n[at] + step * step
        self.z[at] += step - (np.sqrt(grown) - np.sqrt(self.n[at])) / RATE * w
        self.n[at] = grown


def labelled_sample(docs: DataFrame, labels: DataFrame, label: str, rows_per_class: int) -> tuple[DataFrame, float]:
    """(text, y, at) of the bounded sample outside the held-out fold, and the shift of the log odds that undoes the sampling.
    ``at`` runs from 0 to 1 within each label, so that its order mixes them whatever their shares."""
    known = labels.where((crc_mod("doc_id", 5) != 0) & F.col(label).isin(0, 1)).select("doc_id", F.col(label).cast("int").alias("y"))
    sizes = {r["y"]: r["n"] for r in known.groupBy("y").agg(F.count("*").alias("n")).collect()}
    share = {y: min(1.0, rows_per_class / n) for y, n in sizes.items()}
    place = F.when(F.col("y") == 1, F.lit(share.get(1, 1.0))).otherwise(F.lit(share.get(0, 1.0)))
    chosen = known.withColumn("at", F.pmod(F.xxhash64("doc_id"), F.lit(1_000_003)) / 1_000_003 / place).where("at <= 1")
    shift = float(np.log(share.get(0, 1.0) / share.get(1, 1.0)))
    sample = docs.select("doc_id", "text").join(F.broadcast(chosen), "doc_id").select("text", "y", "at")
    return sample, shift


def fit(docs: DataFrame, labels: DataFrame, label: str = "toxic", rows_per_class: int = ROWS_PER_CLASS) -> dict:
    """Sparse weights: slots, values, intercept. The order of learning comes from Spark's sort, which may spill."""
    sample, shift = labelled_sample(docs, labels, label, rows_per_class)

    def shred(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        memo = WordHashes()
        for batch in batches:
            got = [features(t.as_py(), memo) for t in batch.column(0)]
            singles = [int((v == 1.0).sum()) for _, v in got]
            yield pa.RecordBatch.from_arrays([batch.column(1), batch.column(2), pa.array(singles, pa.int32()), pa.array([x.astype(np.int32) for x, _ in got], pa.list_(pa.int32()))], ["y", "at", "singles", "slots"])

    def learn(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows, held = [], 0
        for b in batches:
            for y, singles, slots in zip(b.column(0).to_pylist(), b.column(2).to_pylist(), b.column(3), strict=True):
                if held < SLOTS:
                    rows.append((y, singles, slots.values.to_numpy().copy()))
                    held += len(rows[-1][2])
        if len({r[0] for r in rows}) < 2:
            return
        model = FtrlProximal()
        for epoch in range(EPOCHS):
            for k in np.random.default_rng(epoch).permutation(len(rows)):
                y, singles, slots = rows[k]
                model.learn(slots, np.repeat([1.0, PAIR_VALUE], [singles, len(slots) - singles]), y)
        w = model.weights(slice(None))
        at = np.r_[np.flatnonzero(w[:-1]), 2**BITS]  # the intercept always, so that no row means nothing learnt
        yield pa.RecordBatch.from_arrays([pa.array(at), pa.array(w[at])], ["slot", "weight"])

    ordered = sample.mapInArrow(trimmed(shred), "y int, at double, singles int, slots array<int>").repartition(1).sortWithinPartitions("at", "y", "singles", "slots")
    rows = ordered.mapInArrow(trimmed(learn), "slot long, weight double").toArrow()
    if not len(rows):
        return {"slots": np.empty(0, np.int32), "values": np.empty(0), "bias": float(np.log(UNKNOWN / (1 - UNKNOWN)))}
    slots, values = rows.column(0).to_numpy(), rows.column(1).to_numpy()
    bias = values[slots == 2**BITS].sum() + shift
    return {"slots": slots[slots < 2**BITS].astype(np.int32), "values": values[slots < 2**BITS], "bias": float(bias)}


def with_score(docs: DataFrame, model: dict, text: str = "text", out: str = "score") -> DataFrame:
    """Add ``out`` (0 to 1) to the table; every other column passes through."""
    shared = docs.sparkSession.sparkContext.broadcast(model)
    names = [n for n in docs.columns if n != out]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m, memo = shared.value, WordHashes()
        dense = np.zeros(2**BITS)
        dense[m["slots"]] = m["values"]
        for batch in batches:
            at = batch.schema.get_field_index(text)
            raw = np.array([dense[s] @ v for s, v in (features(t.as_py(), memo) for t in batch.column(at))]) + m["bias"]
            score = 1.0 / (1.0 + np.exp(-np.clip(raw, -35, 35)))
            yield pa.RecordBatch.from_arrays([batch.column(batch.schema.get_field_index(n)) for n in names] + [pa.array(score, pa.float64())], [*names, out])

    fields = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in docs.schema.fields if f.name != out)
    return docs.select(*names).mapInArrow(trimmed(run), f"{fields}, `{out}` double")


def digest(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """doc_id, held_out, score, predicted: one row per document."""
    slim = docs.select("doc_id", "text")
    scored = with_score(slim, fit(slim, labels)).drop("text")
    return scored.select("doc_id", (crc_mod("doc_id", 5) == 0).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))


def reject_toxic(docs: DataFrame, labels: DataFrame, limit: float = 0.5) -> DataFrame:
    """The rows whose text scores under ``limit``, same columns."""
    score = unused(docs, "toxicity_score")
    return with_score(docs, fit(docs, labels), out=score).where(F.col(score) < limit).select(*docs.columns)
