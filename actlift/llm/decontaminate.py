"""Benchmark decontamination by greedy string tiling.

Windows of ``MIN_RUN`` shared tokens (rolling hashes in the manner of Karp and Rabin) join a document with the items
it may hold. For each such pair the longest run of equal unmarked tokens is found by running hashes of one length
after the other and marked on both sides, again and again, until no run of ``MIN_RUN`` is left. Memory is linear in
the two texts, however often a token or a passage repeats. The share of an item's tokens under tiles is its coverage,
which does not depend on the passages' order. A document is contaminated when some item's coverage reaches
``COVERAGE``.

Benchmark blocks are of bounded size (``BLOCK_CHARS``, or one item that is longer). One block at a time is collected
and broadcast; all documents pass it, and where more blocks follow the result is written first. So a large benchmark
costs more passes and not more memory. Documents are never shuffled. Items shorter than ``MIN_RUN`` tokens match only
a document that is that item. Null or empty texts and items match nothing; repeated rows are treated alike, repeated
items count once; an empty benchmark leaves every document clean; extra columns pass through, one named as the
output is replaced.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .shared import WordHashes, materialise, release, rolling, trimmed, unused, word_hashes
from .toxicity import WORDS

MIN_RUN, COVERAGE = 5, 0.5
BLOCK_CHARS = 16_000_000
#: Stands between stretches of a document; equal to a word's hash with probability 2**-64.
APART = np.uint64(0xA5A5A5A55A5A5A5B)
HITS = "array<struct<item_id:bigint,coverage:double,tiles:bigint>>"


def tokens(text: str | None, memo: WordHashes) -> np.ndarray:
    """Hashes of the lower-cased alphanumeric words: punctuation and layout do not hide a passage."""
    return word_hashes(WORDS.findall(text.lower().encode("utf-8", "surrogatepass")), memo) if text else np.empty(0, np.uint64)


#: An odd number and its inverse modulo 2**64: the base of the running hashes.
_BASE = 0x9E3779B97F4A7C15
_BACK = pow(_BASE, -1, 2**64)


class Running:
    """Hashes of every window of any length over one text, from sums that are made once."""

    def __init__(self, toks: np.ndarray):
        self.toks, self.used = toks, np.zeros(len(toks), bool)
        up, down = (np.cumprod(np.r_[np.uint64(1), np.full(len(toks), b, np.uint64)], dtype=np.uint64) for b in (_BASE, _BACK))
        self.sums, self.down = np.r_[np.uint64(0), np.cumsum(toks * up[:-1], dtype=np.uint64)], down

    def mark(self, at: int, n: int) -> None:
        self.used[at : at + n] = True

    def free(self, n: int) -> np.ndarray:
        """Where a window of n unmarked tokens begins."""
        count = np.r_[0, np.cumsum(self.used)]
        return np.flatnonzero(count[n:] == count[: len(count) - n])

    def hashes(self, at: np.ndarray, n: int) -> np.ndarray:
        return (self.sums[at + n] - self.sums[at]) * self.down[at]


def tile(item: np.ndarray, doc: np.ndarray, least: int = 0) -> tuple[int, int]:
    """Covered tokens of the item, and tiles: the longest common run of unmarked tokens first, of equals the one that
    comes first in the item, then in the document."""
    least = least or MIN_RUN
    a, b, tiles = Running(item), Running(doc), 0
    most = min(len(item), len(doc))

    def common(n: int) -> bool:
        return bool(np.isin(a.hashes(a.free(n), n), b.hashes(b.free(n), n)).any())

    while most >= least and common(least):
        low, high = least, most
        while low < high:
            middle = (low + high + 1) // 2
            low, high = (middle, high) if common(middle) else (low, middle - 1)
        here, there = a.free(low), b.free(low)
        mine, theirs = a.hashes(here, low), b.hashes(there, low)
        met = np.isin(mine, theirs)
        order = np.argsort(theirs, kind="stable")
        theirs, there = theirs[order], there[order]
        heads: dict[int, int] = {}  # hash -> first place in the document that may still be free
        for i, key in zip(here[met].tolist(), mine[met].tolist(), strict=True):
            if a.used[i : i + low].any():
                continue
            k = heads.get(key)
            k = int(np.searchsorted(theirs, np.uint64(key))) if k is None else k
            while k < len(theirs) and int(theirs[k]) == key and (b.used[there[k] : there[k] + low].any() or not (item[i : i + low] == doc[there[k] : there[k] + low]).all()):
                k += 1
            heads[key] = k
            if k < len(theirs) and int(theirs[k]) == key:
                a.mark(i, low)
                b.mark(int(there[k]), low)
                tiles += 1
        most = low - 1
    return int(a.used.sum()), tiles


class Block:
    """Seeds of some items: sorted hashes of their windows, each with the items that hold it."""

    def __init__(self, rows: list[tuple[int, str]]):
        memo = WordHashes()
        self.items = [(i, tokens(t, memo)) for i, t in rows]
        self.short: dict[bytes, list[int]] = {}
        hashes, owner = [], []
        for k, (name, toks) in enumerate(self.items):
            if len(toks) >= MIN_RUN:
                hashes.append(np.unique(rolling(toks, MIN_RUN)))
                owner.append(np.full(len(hashes[-1]), k))
            elif len(toks):
                self.short.setdefault(toks.tobytes(), []).append(name)
        flat = np.concatenate(hashes) if hashes else np.empty(0, np.uint64)
        order = np.argsort(flat, kind="stable")
        self.hashes = flat[order]
        self.owner = np.concatenate(owner)[order] if hashes else np.empty(0, np.int64)

    def hits(self, toks: np.ndarray) -> list[tuple[int, float, int]]:
        """(item, coverage, tiles) of every item that shares a run with the document."""
        out = [(name, 1.0, 1) for name in self.short.get(toks.tobytes(), [])] if 0 < len(toks) < MIN_RUN else []
        seeds = rolling(toks, MIN_RUN)
        if not len(seeds) or not len(self.hashes):
            return out
        lo = np.searchsorted(self.hashes, seeds)
        place = np.flatnonzero(self.hashes[np.minimum(lo, len(self.hashes) - 1)] == seeds)
        if not len(place):
            return out
        met = seeds[place]
        first, last = (np.searchsorted(self.hashes, np.unique(met), side=side) for side in ("left", "right"))
        count = last - first
        entry = np.repeat(first - np.r_[0, np.cumsum(count)[:-1]], count) + np.arange(count.sum())
        for k in np.unique(self.owner[entry]):
            name, item = self.items[k]
            covered, tiles = tile(item, _near(toks, place[np.isin(met, rolling(item, MIN_RUN))]))
            out.append((name, covered / len(item), tiles))
        return out


def _near(toks: np.ndarray, place: np.ndarray) -> np.ndarray:
    """The tokens under the windows at ``place``, in order; stretches that do not touch are kept apart by a token of no word."""
    under = np.zeros(len(toks) + 1, bool)
    for k in range(MIN_RUN):
        under[place + k] = True
    kept = np.flatnonzero(under)
    breaks = np.flatnonzero(np.diff(kept) > 1) + 1
    return np.insert(toks[kept], breaks, APART)


def blocks(benchmark: DataFrame, limit: int = BLOCK_CHARS) -> Iterator[tuple[Block, bool]]:
    """(block, whether it is the last): items dealt by hash into blocks of ``limit`` characters, or of one item that is
    longer; only one block is held while it is made. Sizes are checked before anything is collected."""
    items = benchmark.where(F.col("text").isNotNull()).select(F.col("item_id").cast("long").alias("item_id"), "text").distinct()
    key, n = F.xxhash64("item_id", "text"), 1
    while True:
        sizes = items.groupBy(F.pmod(key, F.lit(n)).alias("block")).agg(F.sum(F.length("text")).alias("chars"), F.count("*").alias("items"))
        if sizes.where((F.col("chars") > limit) & (F.col("items") > 1)).isEmpty():
            break
        n *= 2
    filled = sorted(r["block"] for r in sizes.select("block").collect())
    for k in filled:
        yield Block([tuple(r) for r in items.where(F.pmod(key, F.lit(n)) == k).collect()]), k == filled[-1]


def with_hits(docs: DataFrame, benchmark: DataFrame, out: str = "hits", limit: int = BLOCK_CHARS) -> DataFrame:
    """Add ``out``: array of (item_id, coverage, tiles) for items with shared runs. Other columns pass through."""
    names = [n for n in docs.columns if n != out]
    fields = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in docs.schema.fields if f.name in names)
    done = docs.select(*names).withColumn(out, F.array().cast(HITS))
    for block, last in blocks(benchmark, limit):
        shared = docs.sparkSession.sparkContext.broadcast(block)

        def run(batches: Iterator[pa.RecordBatch], shared=shared) -> Iterator[pa.RecordBatch]:
            memo, kind = WordHashes(), pa.list_(pa.struct([("item_id", pa.int64()), ("coverage", pa.float64()), ("tiles", pa.int64())]))
            for batch in batches:
                old = batch.column(batch.schema.get_field_index(out)).to_pylist()
                new = []
                for have, text in zip(old, batch.column(batch.schema.get_field_index("text")), strict=True):
                    got = shared.value.hits(tokens(text.as_py(), memo))
                    new.append(have + [dict(zip(("item_id", "coverage", "tiles"), g, strict=True)) for g in got])
                yield pa.RecordBatch.from_arrays([batch.column(batch.schema.get_field_index(n)) for n in names] + [pa.array(new, kind)], [*names, out])

        passed = done.mapInArrow(trimmed(run), f"{fields}, `{out}` {HITS}")
        if not last:
            before, passed = done, materialise(passed, "hits")
            release(before)
        done = passed
    return done


def digest(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """Per document: contaminated, the items that reach the threshold, the best coverage and its tiles."""
    hit = with_hits(docs.select("doc_id", "text"), benchmark).drop("text")
    full = F.filter("hits", lambda x: x["coverage"] >= COVERAGE)
    best = F.array_max(F.transform("hits", lambda x: F.struct(x["coverage"].alias("coverage"), x["tiles"].alias("tiles"))))
    return hit.select("doc_id", (F.size(full) > 0).alias("contaminated"), F.array_join(F.array_sort(F.transform(full, lambda x: x["item_id"])).cast("array<string>"), ",").alias("item_ids"), F.round(F.coalesce(best["coverage"], F.lit(0.0)), 6).alias("coverage"), F.coalesce(best["tiles"], F.lit(0)).cast("long").alias("tiles"))


def drop_contaminated(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """The rows that hold no item of the benchmark, same columns."""
    hits = unused(docs, "benchmark_hits")
    return with_hits(docs, benchmark, hits).where(~F.exists(hits, lambda x: x["coverage"] >= COVERAGE)).select(*docs.columns)
