"""Near-duplicates: one-permutation hashing with optimal densification, banded buckets, star-shaped candidates.

A document's set is its distinct ``WIDTH``-word shingles; two documents are linked when 100 * intersection >=
``PERCENT`` * union, confirmed on the full sets. Equal sets collapse first, by a 128-bit fingerprint, so that
thousands of copies count as one node. Then, per bucket:

* the node with the most neighbours in all its buckets is the hub and every other member is compared with it (a star,
  linear in the bucket; a central hub is what most of a group of variants resembles);
* after the components of the confirmed links are known, members of buckets that still hold several components go
  through an exact prefix-filter join on their shingles, across components only. Shingles that occur within one
  component cannot join two, so they come first in the common order and fill the prefixes; what is left to meet on is
  little, however large the bucket. So no link between two components of a bucket is lost, and no bucket, partner
  or candidate is capped.

Defined results: null or empty text has an empty set and no link, even beside another row of its id. Rows with a text
that share an id are one node of ``classes``, so what either is linked with is one component; each row tells its own
set size. A null id takes part in no link, has a null component and is kept. ``keep_one`` looks at texts and not at
ids: of every group of linked texts one row stays, so two different texts under one id both stay, and a null id's row
stays always. Extra columns are ignored by ``classes`` and kept by ``keep_one``. An empty table gives an empty result.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .graphs import components
from .shared import WordHashes, ascii_words, materialise, mix64, release, shingle_set, trimmed, unused

WIDTH, PERCENT = 5, 75
#: A pair at the threshold of 0.75 shares no bucket with probability (1 - 0.75**5)**48 = 2e-6.
BANDS, ROWS = 48, 5
BINS = BANDS * ROWS
#: Groups that the partners of a hub are dealt to.
PARTS = 1024
#: Shingles that a task gathers before it hands them on (and the document that passes it).
BATCH_SHINGLES = 200_000
#: Sizes within this ratio form a class of the prefix filter.
CLASS_WIDTH = 1.04


def _probes(count: int) -> np.ndarray:
    """probes[j, t]: the bin that empty bin j asks at its t-th try, the same for every document."""
    j, t = np.meshgrid(np.arange(BINS, dtype=np.uint64), np.arange(count, dtype=np.uint64), indexing="ij")
    return (mix64(j * np.uint64(1_000_003) + t + np.uint64(77)) % np.uint64(BINS)).astype(np.int32)


_PROBES = _probes(2048)
_LANES = mix64(np.arange(1, BINS + 1, dtype=np.uint64)).reshape(BANDS, ROWS)


def signature(hashes: np.ndarray) -> np.ndarray:
    """One minimum per bin of the (sorted, uniform) hashes; the high bits choose the bin, so the first of each
    run is its minimum. Empty bins copy the first non-empty bin that their own probe sequence meets."""
    bins = ((hashes >> np.uint64(32)) * np.uint64(BINS) >> np.uint64(32)).astype(np.int64)
    first = np.flatnonzero(np.diff(bins, prepend=-1))
    full = np.zeros(BINS, bool)
    full[bins[first]] = True
    out = np.zeros(BINS, np.uint64)
    out[bins[first]] = hashes[first]
    empty, lo, wide = np.flatnonzero(~full), 0, 16
    while len(empty):
        if lo >= _PROBES.shape[1]:
            out[empty] = hashes[0]  # in effect never: some non-empty bin is met within 2048 tries
            break
        ask = _PROBES[empty, lo : lo + wide]
        hit = full[ask]
        some = hit.any(axis=1)
        out[empty[some]] = out[ask[some, hit[some].argmax(axis=1)]]
        empty, lo, wide = empty[~some], lo + wide, wide * 4
    return out


def bands(hashes: np.ndarray) -> np.ndarray:
    """One 64-bit key per band; the band's number is part of the key."""
    return mix64((mix64(signature(hashes).reshape(BANDS, ROWS) ^ _LANES) * (_LANES | np.uint64(1))).sum(axis=1, dtype=np.uint64)).view(np.int64)


def sketches(docs: DataFrame) -> DataFrame:
    """(doc_id, n, fp, keys): size of the set, its fingerprint (null if empty), the band keys."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        memo = WordHashes()
        for batch in batches:
            for lo in range(0, batch.num_rows, 512):
                part = batch.slice(lo, 512)
                sizes, prints, keys = [], [], []
                for text in part.column(1):
                    got = shingle_set(ascii_words(text.as_py()), memo, WIDTH)
                    sizes.append(len(got))
                    prints.append(hashlib.blake2b(got.tobytes(), digest_size=16).digest() if len(got) else None)
                    if len(got):
                        keys.append(bands(got))
                at = np.zeros(len(sizes) + 1, np.int32)
                at[1:] = np.cumsum([BANDS if n else 0 for n in sizes])
                flat = np.concatenate(keys) if keys else np.empty(0, np.int64)
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(sizes, pa.int64()), pa.array(prints, pa.binary()), pa.ListArray.from_arrays(pa.array(at), pa.array(flat))], ["doc_id", "n", "fp", "keys"])

    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(trimmed(run), "doc_id long, n long, fp binary, keys array<long>")


def packed_texts(docs: DataFrame) -> DataFrame:
    """(node, pack): texts compressed before they move."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        press = zstandard.ZstdCompressor(level=1)
        for batch in batches:
            packs = [press.compress((t.as_py() or "").encode("utf-8", "surrogatepass")) for t in batch.column(1)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(packs, pa.binary())], ["node", "pack"])

    return docs.select(F.col("doc_id").cast("long").alias("node"), "text").where("node is not null").mapInArrow(trimmed(run), "node long, pack binary")


def confirmed(pairs: DataFrame, packs: DataFrame) -> DataFrame:
    """The pairs (a, b) whose full sets reach the threshold. A hub's partners are dealt to ``PARTS`` groups, and each group
    gets the hub's text once, ahead of its partners: a hub of many partners is spread over tasks, its set is built
    once a group, and no text travels with every pair."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        memo, open_, hub, mine = WordHashes(), zstandard.ZstdDecompressor(), None, []
        for batch in batches:
            good = []
            for a, part, b, pack in zip(*(batch.column(k).to_pylist() for k in (0, 1, 2)), batch.column(3), strict=True):
                got = shingle_set(open_.decompress(pack.as_py()).lower().split(), memo, WIDTH)
                if b is None:
                    at = (a, part)
                    hub, mine = at, [got] if hub != at else [*mine, got]  # an id of several texts has several sets
                    continue
                for one in mine if hub == (a, part) else ():
                    both = len(np.intersect1d(one, got, assume_unique=True))
                    if both and 100 * both >= PERCENT * (len(one) + len(got) - both):
                        good.append((a, b))
            yield pa.RecordBatch.from_arrays([pa.array([p[k] for p in good], pa.int64()) for k in (0, 1)], ["a", "b"])

    part = F.pmod(F.xxhash64("b"), F.lit(PARTS)).cast("int").alias("part")
    members = pairs.select("a", "b", part).join(packs.withColumnRenamed("node", "b"), "b").select("a", "part", "b", "pack")
    hubs = pairs.select("a", part).distinct().join(packs.withColumnRenamed("node", "a"), "a").select("a", "part", F.lit(None).cast("long").alias("b"), "pack")
    dealt = hubs.unionByName(members).repartition("a", "part").sortWithinPartitions("a", "part", F.col("b").asc_nulls_first())
    return dealt.mapInArrow(trimmed(run), "a long, b long").distinct()


def _open_nodes(shared: DataFrame, labels: DataFrame) -> DataFrame:
    """(node, comp) of the members of buckets whose members lie in more than one component."""
    known = shared.join(labels, "node", "left").select("bucket", "node", F.coalesce("comp", "node").alias("comp"))
    mixed = known.groupBy("bucket").agg(F.min("comp").alias("lo"), F.max("comp").alias("hi")).where("lo < hi").select("bucket")
    return known.join(mixed, "bucket").select("node", "comp").distinct()


def size_class(n: int) -> int:
    return int(np.log(n) / np.log(CLASS_WIDTH) + 1e-9)


def prefix_lengths(n: int) -> list[tuple[int, int]]:
    """(partner's size class, how many first shingles must hold a shared one) for a set of n shingles.

    Sets of n and m shingles that reach the threshold share at least PERCENT * (n + m) / (100 + PERCENT)."""
    out = []
    for c in range(size_class(max(1, -(-n * PERCENT // 100))) - 1, size_class(n * 100 // PERCENT + 1) + 2):
        least = max(int(np.floor(CLASS_WIDTH**c)) - 1, -(-n * PERCENT // 100), 1)
        need = -(-PERCENT * (n + least) // (100 + PERCENT))
        if c >= 0 and need <= n:
            out.append((c, n - need + 1))
    return out


def residual_pairs(members: DataFrame, packs: DataFrame) -> DataFrame:
    """Pairs (a, b) of different components that can still be linked, by an exact prefix filter: two sets whose first
    shingles, in one common order, do not meet cannot share enough. Sets meet by size class, so that the bound
    knows both sizes."""

    def shred(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        memo, open_ = WordHashes(), zstandard.ZstdDecompressor()

        def table(rows: list[tuple[int, int, np.ndarray]]) -> pa.RecordBatch:
            sizes = [len(got) for _, _, got in rows]
            node, comp = (np.repeat(np.array([r[k] for r in rows], np.int64), sizes) for k in (0, 1))
            shingles = np.concatenate([got for _, _, got in rows]).view(np.int64) if rows else np.empty(0, np.int64)
            return pa.RecordBatch.from_arrays([pa.array(node), pa.array(comp), pa.array(np.repeat(np.array(sizes, np.int32), sizes)), pa.array(shingles)], ["node", "comp", "n", "shingle"])

        for batch in batches:
            rows, held = [], 0
            for node, comp, pack in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2), strict=True):
                rows.append((node, comp, shingle_set(open_.decompress(pack.as_py()).lower().split(), memo, WIDTH)))
                held += len(rows[-1][2])
                if held > BATCH_SHINGLES:
                    yield table(rows)
                    rows, held = [], 0
            yield table(rows)

    each = members.join(packs, "node").select("node", "comp", "pack").mapInArrow(trimmed(shred), "node long, comp long, n int, shingle long")
    each = materialise(each, "shingles")
    live = each.groupBy("shingle").agg(F.count("*").alias("df"), F.min("comp").alias("lo"), F.max("comp").alias("hi")).where("lo < hi").select("shingle", "df")
    lists = each.join(live, "shingle").groupBy("node", "comp", "n").agg(F.collect_list(F.struct("df", "shingle")).alias("live")).where(F.size("live") * 100 >= F.col("n") * PERCENT)

    def prefixes(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out: list[tuple] = []
            for row in batch.to_pylist():
                n, dead = row["n"], row["n"] - len(row["live"])
                order = [x["shingle"] for x in row["live"]]
                for c, length in prefix_lengths(n):
                    out += [(row["node"], row["comp"], size_class(n), c, s) for s in order[: max(0, length - dead)]]
            columns = list(zip(*out, strict=True)) if out else [()] * 5
            yield pa.RecordBatch.from_arrays([pa.array(list(v), t) for v, t in zip(columns, (pa.int64(), pa.int64(), pa.int32(), pa.int32(), pa.int64()), strict=True)], ["node", "comp", "own", "other", "shingle"])

    firsts = materialise(lists.withColumn("live", F.array_sort("live")).mapInArrow(trimmed(prefixes), "node long, comp long, own int, other int, shingle long"), "prefixes")
    x, y = firsts.alias("x"), firsts.alias("y")
    meet = (F.col("x.shingle") == F.col("y.shingle")) & (F.col("x.own") == F.col("y.other")) & (F.col("x.other") == F.col("y.own")) & (F.col("x.node") < F.col("y.node")) & (F.col("x.comp") != F.col("y.comp"))
    return x.join(y, meet).select(F.col("x.node").alias("a"), F.col("y.node").alias("b")).distinct()


def _one_id(usable: DataFrame, nodes: DataFrame) -> DataFrame | None:
    """Edges (a, b) between the nodes of different texts that share an id; None where no id has two texts."""
    several = usable.groupBy("doc_id").agg(F.min("fp").alias("lo"), F.max("fp").alias("hi")).where("lo < hi").select("doc_id")
    if several.isEmpty():
        return None
    held = usable.join(several, "doc_id", "left_semi").select("doc_id", "fp").distinct().join(nodes, "fp")
    first = held.groupBy("doc_id").agg(F.min("node").alias("a"))
    return held.join(first, "doc_id").where("a <> node").select("a", F.col("node").alias("b")).distinct()


def classes(docs: DataFrame) -> DataFrame:
    """doc_id, n_shingles, component_id, kept: one row per input row."""
    sketch = materialise(sketches(docs), "sketches")
    usable = sketch.where("fp is not null and doc_id is not null")
    nodes = materialise(usable.groupBy("fp").agg(F.min("doc_id").alias("node")), "nodes")
    reps = usable.join(nodes.select("fp", F.col("node").alias("doc_id")), ["fp", "doc_id"], "left_semi")
    reps = materialise(reps.select(F.col("doc_id").alias("node"), "keys"), "reps")
    rows = reps.select(F.explode("keys").alias("bucket"), "node")
    crowded = rows.groupBy("bucket").agg(F.count("*").alias("members"), F.min("node").alias("lo"), F.max("node").alias("hi")).where("lo < hi").select("bucket", "members")
    shared = materialise(rows.join(crowded, "bucket"), "buckets")
    central = shared.groupBy("node").agg(F.sum("members").alias("central"))
    scored = materialise(shared.join(central, "node").select("bucket", "node", "central"), "scored")
    hubs = scored.groupBy("bucket").agg(F.max(F.struct("central", (-F.col("node")).alias("minus"))).alias("x")).select("bucket", (-F.col("x.minus")).alias("hub"))
    pairs = materialise(scored.select("bucket", "node").join(hubs, "bucket").where("node <> hub").select(F.col("hub").alias("a"), F.col("node").alias("b")).distinct(), "pairs")
    packs = materialise(packed_texts(docs).join(shared.select("node").distinct(), "node", "left_semi"), "texts")
    links = confirmed(pairs, packs)
    same = _one_id(usable, nodes)
    labels = components(links if same is None else links.unionByName(same))
    members = materialise(_open_nodes(shared, labels), "open")
    if not members.isEmpty():
        more = materialise(confirmed(materialise(residual_pairs(members, packs), "pairs"), packs), "links")
        if not more.isEmpty():
            labels = components(more.unionByName(labels.select(F.col("node").alias("a"), F.col("comp").alias("b"))))
    release(shared, scored, packs, reps, pairs)
    named = nodes.join(labels, "node", "left").select("fp", F.coalesce("comp", "node").alias("comp"))
    out = sketch.select("doc_id", "n", F.when(F.col("doc_id").isNotNull(), F.col("fp")).alias("fp")).join(named, "fp", "left")
    component = F.coalesce("comp", "doc_id")
    return out.select("doc_id", F.col("n").alias("n_shingles"), component.alias("component_id"), F.coalesce(F.col("doc_id") == component, F.lit(True)).alias("kept"))


def keep_one(docs: DataFrame) -> DataFrame:
    """The documents table with one row of each group of linked texts: the one with the smallest id."""
    repeated = docs.where("doc_id is not null").groupBy("doc_id").agg(F.count("*").alias("n")).where("n > 1")
    if repeated.isEmpty():
        gone = classes(docs).where("not kept").select("doc_id")
        return docs.join(gone, "doc_id", "left_anti").select(*docs.columns)
    row = unused(docs, "row")  # ids repeat: rows are numbered in the order of their ids, and the numbers compared
    numbered = materialise(docs.orderBy(F.col("doc_id").asc_nulls_last()).withColumn(row, F.monotonically_increasing_id()), "numbered")
    named = numbered.select(F.when(F.col("doc_id").isNotNull(), F.col(row)).alias("doc_id"), "text")
    gone = classes(named).where("not kept").select(F.col("doc_id").alias(row))
    return numbered.join(gone, row, "left_anti").select(*docs.columns)
