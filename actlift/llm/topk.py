"""Exact top-k by inner product over an impact-ordered, score-at-a-time index.

Vectors are quantised to floor(256 * x). The table is cut into index blocks; every row goes to one block, whatever its
id or content, and every stated query visits every block. A task gets its rows ordered by block, index rows before
queries, builds the block's index once and answers the queries as they stream by: memory is bounded by a block and a
batch. In an index block every dimension has posting segments by descending quantised impact. A query visits segments
by descending contribution and adds each segment's lower bound to its members; the difference between what the unseen
and coarse impacts could still add and what is certain bounds the error. It stops only when the k-th best lower
bound exceeds every possible score of the members left out; all members that could still belong are rescored exactly.

Vectors that are null, empty, or hold a null or non-finite component (also after multiplying by 256) take no part.
Vectors of different lengths have no inner product and are never compared. Where products might leave 64 bits a query
is scored in whole numbers of any size instead of the index; a score outside 64 bits counts as the nearest one
inside. Repeated ids are separate rows and a query skips candidates with its own id; equal query rows count once, and
queries of one id with different vectors have a ranking each. Ties go to the smaller id. Extra columns are not read;
an empty table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

INDEX_ROWS, LEVELS = 8_192, 16
#: Segments that are added together.
ROUND = 48
#: Largest sum of products that is left to 64-bit arithmetic.
SAFE = 2.0**61


class ImpactIndex:
    """Segments of one block, for either sign of a query component: rows by descending impact, cut into levels."""

    def __init__(self, vectors: np.ndarray):
        self.vectors = vectors.astype(np.int64)
        self.low, self.high = self.vectors.min(axis=0), self.vectors.max(axis=0)
        self.step = np.maximum(1, -(-(self.high - self.low + 1) // LEVELS))
        up = (self.vectors - self.low) // self.step  # level of an impact counted from the low end
        down = (self.high - self.vectors) // self.step
        self.dim, self.side, self.level, self.below, self.rows = self._segments(up, down)

    @staticmethod
    def _segments(*sides: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, list[np.ndarray]]:
        """Per segment its dimension, side, level, the next level that its dimension has below it (0 at the end), and its rows."""
        table, rows = [], []
        for side, level in enumerate(sides):
            for d in range(level.shape[1]):
                order = np.argsort(-level[:, d], kind="stable")
                values = level[order, d]
                cuts = np.r_[0, np.flatnonzero(np.diff(values)) + 1, len(values)]
                some = [(int(values[a]), order[a:b]) for a, b in zip(cuts[:-1], cuts[1:], strict=True) if values[a] > 0]
                table += [(d, side, v, some[k + 1][0] if k + 1 < len(some) else 0) for k, (v, _) in enumerate(some)]
                rows += [x for _, x in some]
        return *np.array(table, np.int64).reshape(-1, 4).T, rows

    def search(self, query: np.ndarray, k: int, banned: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Rows and exact scores of every member that can be among the k best (ties at the edge included). Segments are added
        ``ROUND`` at a time; whether the search may stop is asked between rounds."""
        n = len(self.vectors)
        q = query.astype(np.int64)
        weight = np.abs(q)
        gain = weight * self.step  # worth of one level
        slack = int((weight * (self.step - 1)).sum())  # what coarse levels may hide in total
        mine = np.flatnonzero((self.side == (q < 0)[self.dim]) & (weight[self.dim] > 0))
        mine = mine[np.argsort(-gain[self.dim[mine]] * self.level[mine], kind="stable")]
        worth = gain[self.dim[mine]] * self.level[mine]
        drops = gain[self.dim[mine]] * (self.level[mine] - self.below[mine])
        left = int(drops.sum())  # what unseen segments may still add
        exact = left < 2**52  # sums in doubles are whole numbers
        sure, open_rows = np.zeros(n, np.float64 if exact else np.int64), n - len(banned)
        for at in range(0, len(mine), ROUND):
            some = mine[at : at + ROUND]
            parts = [self.rows[s] for s in some.tolist()]
            if exact:
                sure += np.bincount(np.concatenate(parts), weights=np.repeat(worth[at : at + ROUND], [len(x) for x in parts]), minlength=n)
            else:
                for rows, w in zip(parts, worth[at : at + ROUND], strict=True):
                    sure[rows] += w
            left -= int(drops[at : at + ROUND].sum())
            # The k-th best is at most the best: while that does not exceed what is open, nothing needs to be ranked.
            if len(some) == ROUND and open_rows > k and left + slack < sure.max():
                sure[banned] = -1
                kth = np.partition(sure, n - k)[n - k]
                if left + slack < kth and (sure + left + slack >= kth).sum() <= max(4 * k, n // 32):
                    break
        sure[banned] = -1
        if open_rows > k:
            kth = np.partition(sure, n - k)[n - k]
            rows = np.flatnonzero(sure + left + slack >= kth)
            rows = rows[~np.isin(rows, banned)]
        else:
            rows = np.setdiff1d(np.arange(n), banned)
        return rows, self.vectors[rows] @ q


def whole(components: np.ndarray) -> np.ndarray:
    """floor(256 * x) of every component, as doubles (exact: a product with a power of two, and whole numbers)."""
    return np.floor(256.0 * components.astype(np.float64))


class Block:
    """The rows of one index block; the index over them is made when the first query needs it."""

    def __init__(self, ids: np.ndarray, x: np.ndarray):
        self.ids, self.x, self.index = ids, x, None
        self.most = float(np.abs(x).max(initial=0.0))

    def best(self, name: int, query: np.ndarray, k: int) -> tuple[np.ndarray, list[int]]:
        """Ids and exact scores of the k best rows of another id."""
        own = np.flatnonzero(self.ids == name)
        size = float(np.abs(query).max(initial=0.0))
        if max(self.most, 1.0) * max(size, 1.0) * len(query) < SAFE:
            self.index = self.index or ImpactIndex(self.x)
            rows, scores = self.index.search(query, k, own)
            first = np.lexsort((self.ids[rows], -scores))[:k]
            return self.ids[rows[first]], scores[first].tolist()
        q = [int(v) for v in query.tolist()]
        inside = lambda s: min(max(s, -(2**63)), 2**63 - 1)
        scored = ((inside(sum(int(v) * w for v, w in zip(self.x[r].tolist(), q, strict=True))), int(self.ids[r])) for r in np.setdiff1d(np.arange(len(self.ids)), own))
        first = sorted(scored, key=lambda x: (-x[0], x[1]))[:k]
        return np.array([i for _, i in first], np.int64), [s for s, _ in first]


def usable(vectors: DataFrame) -> DataFrame:
    """(vec_id, x) of the vectors that take part; x holds the components as they are, as floats or doubles."""
    kind = "array<float>" if vectors.schema["embedding"].dataType.simpleString() == "array<float>" else "array<double>"
    x = F.col("embedding").cast(kind)
    scaled = lambda v: v.cast("double") * 256
    fine = F.size(x) > 0, F.forall(x, lambda v: F.coalesce(~F.isnan(v) & (F.abs(scaled(v)) < F.lit(float("inf"))), F.lit(False)))
    return vectors.where(x.isNotNull() & fine[0] & fine[1] & F.col("vec_id").isNotNull()).select(F.col("vec_id").cast("long").alias("vec_id"), x.alias("x"))


def search(index: DataFrame, queries: DataFrame, k: int = 5) -> DataFrame:
    """Both tables (vec_id, x) of ``usable``. Returns query_id, rank, vec_id, score: the k best other rows of every query."""
    blocks = max(1, -(-index.count() // INDEX_ROWS))
    dims = F.size("x").alias("dims")
    place = F.pmod(F.xxhash64(F.monotonically_increasing_id()), F.lit(blocks)).cast("int").alias("block")
    rows = index.select(place, dims, F.lit(0).alias("side"), F.lit(0).cast("long").alias("asked"), "vec_id", "x")
    asking = queries.dropDuplicates(["vec_id", "x"]).select(F.explode(F.sequence(F.lit(0), F.lit(blocks - 1))).alias("block"), dims, F.lit(1).alias("side"), F.xxhash64("vec_id", "x").alias("asked"), "vec_id", "x")
    dealt = rows.unionByName(asking).repartitionById(blocks, "block").sortWithinPartitions("block", "dims", "side")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        at, parts, block = None, [], None
        for batch in batches:
            keys = np.stack([batch.column(c).to_numpy() for c in (0, 1, 2)])
            cuts = np.r_[0, np.flatnonzero((np.diff(keys) != 0).any(axis=0)) + 1, batch.num_rows] if batch.num_rows else [0]
            out: dict[str, list] = {"query_id": [], "asked": [], "vec_id": [], "score": []}
            for lo, hi in zip(cuts[:-1], cuts[1:], strict=True):
                key, side = tuple(keys[:2, lo]), keys[2, lo]
                ids = batch.column(4).slice(lo, hi - lo).to_numpy()
                x = whole(batch.column(5).slice(lo, hi - lo).flatten().to_numpy()).reshape(hi - lo, int(key[1]))
                if key != at:
                    at, parts, block = key, [], None
                if side == 0:
                    parts.append((ids, x))
                    continue
                if block is None and parts:
                    block, parts = Block(*(np.concatenate(p) for p in zip(*parts, strict=True))), []
                if block is None:
                    continue
                for name, asked, query in zip(ids.tolist(), batch.column(3).slice(lo, hi - lo).to_pylist(), x, strict=True):
                    found, scores = block.best(name, query, k)
                    out["query_id"] += [name] * len(found)
                    out["asked"] += [asked] * len(found)
                    out["vec_id"] += found.tolist()
                    out["score"] += scores
            yield pa.RecordBatch.from_pydict({c: pa.array(v, pa.int64()) for c, v in out.items()})

    found = dealt.mapInArrow(run, "query_id long, asked long, vec_id long, score long")
    # Each block sends at most k rows of a query; a group limit keeps k a task before the merge by query.
    order = Window.partitionBy("query_id", "asked").orderBy(F.col("score").desc(), "vec_id")
    return found.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k).select("query_id", F.col("rank").cast("int").alias("rank"), "vec_id", "score")


def digest(embeddings: DataFrame, k: int = 5) -> DataFrame:
    """The stated queries (ids divisible by 50) against all rows."""
    rows = usable(embeddings)
    return search(rows, rows.where(F.col("vec_id") % 50 == 0), k)
