"""Mining all actionable patterns, or the k best.

Five ways to count, one result:

* ``tables``: the cells, packed into a word and a weight each, fit a task (``max_task_bytes``, checked): they are broadcast, the
  sets of features are spread over the tasks, and one table of counts serves all nodes of a set.
* ``subtree``: the weighted cells fit a task (``max_task_cells``, checked): they are broadcast, and the units of the
  search tree (first item, second feature) are spread over the tasks, each searched depth first.
* ``cuboid``: level by level over DataFrames. A level's candidates join the histograms of their feature sets, which
  one scan of the cells yields by grouping sets; a set of k features has at most d^k rows, whatever the table's size.
* ``member``: level by level with an explicit membership relation (node, cell), the populations of the paper.
* ``scan``: level by level; each task passes its cells once for a broadcast block of nodes and counts all their children
  from one table by value, and the partial histograms are summed by child: no node is a group that one task holds.

``auto`` takes ``tables`` where it fits (``subtree`` for sorted populations), else ``cuboid``. Only nodes ever reach the driver, and only their counts.
"""

from __future__ import annotations

import time
from collections.abc import Iterator, Sequence
from dataclasses import dataclass, field, replace
from fractions import Fraction

import numpy as np
import pyarrow as pa
from pyspark import Broadcast
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import measures as ms
from ..sources.scratch import release, written
from . import cells as cell_ops
from . import items as item_ops
from .influence import InfluenceMatrix
from .localsearch import Limits, Search, Stats
from .tablesearch import Layout, TableSearch

PATTERN_FIELDS = "pattern_key string, u int, length int, actionset string, base_cnt long, model_cnt long, util_sum long"


@dataclass(frozen=True)
class MineConfig:
    sigma1: float | str | Fraction = "0.001"
    sigma2: float | str | Fraction = "0.01"
    sigma3: float | str | Fraction = "0"
    levels: int = 7
    item_mode: str = "canonical"
    feature_order: tuple[str, ...] | None = None
    u_order: tuple[int, ...] | None = None
    max_length: int | None = None
    min_length: int = 0
    require_actions: bool = False
    prune_support: bool = True
    prune_gain: str | None = "top_mu"
    prune_topk: bool = True
    prune_subsets: bool = False
    interval_coding: bool = False
    mu_mode: str = "paper"
    counting: str = "auto"
    population: str = "scan"
    enumerate: str = "patterns"
    compaction: str = "auto"
    max_task_cells: int = 2_000_000
    max_task_bytes: int = 128 << 20
    max_block: int = 5_000_000
    scan_nodes: int = 20_000
    broadcast_rows: int = 200_000

    def report(self) -> MineConfig:
        """Only patterns that ask for something: at least one item and one action."""
        return replace(self, min_length=1, require_actions=True)

    @classmethod
    def outlier_preset(cls, **more) -> MineConfig:
        """Rare weak bases with overwhelming role models."""
        return cls(**({"sigma1": "0.001", "sigma2": "0.5"} | more))


@dataclass
class MineResult:
    patterns: DataFrame
    stats: list[dict]
    n_cases: int
    counting: str
    seconds: float = 0.0

    def total(self, name: str) -> int:
        return sum(r[name] for r in self.stats)


def limits_of(cfg: MineConfig, n: int, k: int | None) -> Limits:
    return Limits(
        n_cases=n, min_base=ms.least_count(cfg.sigma1, n), min_model=ms.least_count(cfg.sigma2, n), mu=ms.mu_of(cfg.sigma1, cfg.sigma2, n, cfg.mu_mode), sigma3=ms.ratio(cfg.sigma3), levels=cfg.levels,
        prune_support=cfg.prune_support, prune_gain=cfg.prune_gain, top_k=k, prune_topk=cfg.prune_topk, min_length=cfg.min_length, max_length=cfg.max_length, require_actions=cfg.require_actions, population=cfg.population,
    )


def with_measures(patterns: DataFrame, n: int) -> DataFrame:
    """Supports and gain beside the counts."""
    per = lambda c: (F.col(c).cast("double") / F.lit(float(max(n, 1)))).alias
    return patterns.select(
        "*", F.lit(n).cast("long").alias("n_cases"), per("base_cnt")("bs"), per("model_cnt")("ms"), per("util_sum")("us"),
        (F.col("util_sum").cast("double") / F.col("model_cnt")).alias("u_mean"), ms.gain(F.col("util_sum"), F.col("model_cnt"), F.col("u")).alias("ad"),
    )


#: The total order of patterns: ties of gain never depend on arrival.
def total_order() -> list[Column]:
    return [F.col("ad").desc(), F.col("model_cnt").desc(), F.col("base_cnt").desc(), F.col("length").asc(), F.col("pattern_key").asc()]


@dataclass
class Cells:
    """The weighted cells of a case table, made once for many runs; ``release(cells.table)`` when done. ``shared`` keeps what
    runs of the same features send to all tasks."""

    table: DataFrame
    n_cells: int
    n: int
    shared: dict = field(default_factory=dict)


def prepared(cases: DataFrame, order: Sequence[str], cfg: MineConfig = MineConfig()) -> Cells:
    cells = cell_ops.compact(cases, order, cfg.compaction)
    shape = cells.agg(F.count("*"), F.sum("w")).first()
    return Cells(cells, int(shape[0]), int(shape[1] or 0))


def mine_patterns(cases: DataFrame | Cells, matrix: InfluenceMatrix, cfg: MineConfig = MineConfig(), k: int | None = None) -> MineResult:
    """All actionable patterns, or with ``k`` the k best in the total order (fewer if there are fewer).
    ``cases`` may be the cells of ``prepared``, over the same features in the same order."""
    began = time.perf_counter()
    order = list(cfg.feature_order or [s.name for s in matrix.features])
    items = item_ops.catalogue(matrix, cfg.item_mode, order)
    ready = cases if isinstance(cases, Cells) else prepared(cases, order, cfg)
    cells, n_cells, n = ready.table, ready.n_cells, ready.n
    lim = limits_of(cfg, n, k)
    if n and cfg.interval_coding and cfg.prune_support:
        items, edges = _edges(cells, items, order, lim)
        coded = written(cell_ops.merge_values(cells, edges), "coded")
        if ready is not cases:
            release(cells)
        cells, n_cells = coded, coded.count()
        ready = Cells(cells, n_cells, n)
    counting, fits = cfg.counting, n_cells <= cfg.max_task_cells and n_cells * (len(order) + 9) <= cfg.max_task_bytes
    packs = n_cells * PACKED <= cfg.max_task_bytes and Layout.of(items, len(order), lim.levels).bits <= 62
    if counting == "auto":
        counting = "cuboid" if cfg.enumerate != "patterns" or not (fits or packs) else "tables" if packs and cfg.population == "scan" else "subtree" if fits else "cuboid"
    if not n:
        found, stats = cells.sparkSession.createDataFrame([], PATTERN_FIELDS), Stats()
    elif counting == "subtree" and not fits:
        raise ValueError(f"{n_cells} cells of {len(order) + 9} bytes exceed max_task_cells={cfg.max_task_cells} or max_task_bytes={cfg.max_task_bytes}; use counting='cuboid'")
    elif counting == "tables" and not packs:
        raise ValueError(f"{n_cells} cells of {PACKED} bytes exceed max_task_bytes={cfg.max_task_bytes}, or their features exceed a word; use counting='cuboid'")
    else:
        found, stats = None, Stats()
        # One pass serves all utilities; in a stated order each has a pass of its own, and the k best so far cut the later ones.
        for some in [(u,) for u in cfg.u_order] if cfg.u_order else [None]:
            one = replace(lim, utilities=some)
            if counting == "tables":
                part, tally = _tables(ready, order, items, matrix, one)
            else:
                part, tally = _subtrees(cells, order, items, matrix, one) if counting == "subtree" else _levels(cells, order, items, matrix, one, cfg, counting)
            found = part if found is None else found.unionByName(part)
            for level, row in tally.rows.items():
                for name, count in row.items():
                    stats.add(level, name, count)
            if some and k is not None:
                best = _kth(found, lim)
                lim = lim if best is None else replace(lim, cutoff=max(lim.cutoff, best))
    if cells is not getattr(cases, "table", None):
        release(cells)
    patterns = with_measures(found, n)
    if k is not None:
        patterns = patterns.orderBy(*total_order()).limit(k)
    rows = [{"level": level, **row} for level, row in sorted(stats.rows.items())]
    return MineResult(patterns, rows, n, counting, time.perf_counter() - began)


def _kth(found: DataFrame, lim: Limits) -> float | None:
    """The gain of the k-th best pattern so far; None before there are k."""
    best = with_measures(found, lim.n_cases).orderBy(*total_order()).limit(lim.top_k).agg(F.count("*"), F.min("ad")).first()
    return float(best[1]) if best[0] == lim.top_k else None


def _edges(cells: DataFrame, items: list[item_ops.Item], order: Sequence[str], lim: Limits) -> tuple[list[item_ops.Item], dict[str, list[int]]]:
    """The items that have both supports alone, and per feature the values at which one of them begins, ends, or has its
    base. What lies between two of these values is told apart by no pattern."""
    long = cells.select(F.explode(F.array(*[F.struct(F.lit(f).alias("name"), F.col(f).alias("value")) for f in order])).alias("x"), "u", "w").where("x.value is not null")
    counts = {(r["name"], r["value"], r["u"]): r["n"] for r in long.groupBy("x.name", "x.value", "u").agg(F.sum("w").alias("n")).collect()}
    left, edges = [], {f: {min((v for n, v, _ in counts if n == f), default=0)} for f in order}
    for item in items:
        model = sum(n for (name, v, _), n in counts.items() if name == item.name and item.l <= v <= item.h)
        base = max((n for (name, v, _), n in counts.items() if name == item.name and v == item.f), default=0)
        if base >= max(1, lim.min_base) and model >= max(1, lim.min_model):
            left.append(item)
            edges[item.name] |= {item.l, item.h + 1, item.f, item.f + 1}
    return left, {f: sorted(e) for f, e in edges.items()}


def mine_top_k(cases: DataFrame, matrix: InfluenceMatrix, k: int, cfg: MineConfig = MineConfig()) -> MineResult:
    return mine_patterns(cases, matrix, cfg, k)


# --- subtree search -----------------------------------------------------------------------------------------------


def _subtrees(cells: DataFrame, order: Sequence[str], items: list[item_ops.Item], matrix: InfluenceMatrix, lim: Limits) -> tuple[DataFrame, Stats]:
    spark = cells.sparkSession
    arrays = _arrays(cells, order)
    texts = [item_ops.item_text(i, matrix) for i in items]
    root = Search(*arrays, items, texts, lambda m: item_ops.action_text(matrix, m), lim)
    alive = root.judged_root(root.root_histogram())
    grows = any(x is not None for x in alive)
    if grows and (lim.max_length is None or lim.max_length >= 1):
        root.first_level(alive)
    stats, rows = root.stats, [r for _, r in root.best.heap]
    promise = root.promise() if lim.max_length is None or lim.max_length >= 2 else {}
    # Low first items have the largest subtrees; for the k best, the most promising first items raise the cutoff soonest.
    firsts = sorted(promise, key=lambda k: (-promise[k] if lim.top_k else 0, k))
    units = [(k, j) for k in firsts for j in range(items[k].feature + 1, len(order))]
    found = spark.createDataFrame(rows, PATTERN_FIELDS)
    slots = max(1, 3 * spark.sparkContext.defaultParallelism)
    lim = replace(lim, cutoff=max(lim.cutoff, root.best.cutoff)) if lim.top_k else lim
    # One round for all patterns; for the k best a first round of the most promising units, whose cutoff all later tasks share.
    rounds = [units[:slots], units[slots:]] if lim.top_k and lim.prune_topk else [units]
    for some in rounds:
        if not some:
            continue
        out = _searched(spark, some, slots, (arrays, items, texts, matrix, lim, alive))
        for r in out.where("pattern_key like '#%'").groupBy("pattern_key", "u").agg(F.sum("base_cnt").alias("n")).collect():
            stats.add(r["u"], r["pattern_key"][1:], r["n"])
        found = found.unionByName(out.where("pattern_key not like '#%'"))
        if lim.top_k and some is not rounds[-1]:
            best = _kth(found, lim)
            lim = lim if best is None else replace(lim, cutoff=max(lim.cutoff, best))
    return found, stats


def _arrays(cells: DataFrame, order: Sequence[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Values (a column per feature, -1 for missing), utilities and weights of the cells."""
    table = cells.select(*[F.coalesce(F.col(f), F.lit(-1)).cast("byte").alias(f) for f in order], F.col("u").cast("byte").alias("u"), "w").toArrow()
    values = np.empty((len(table), len(order)), np.int8, order="F")
    for j, f in enumerate(order):
        values[:, j] = table.column(f).to_numpy()
    return values, table.column("u").to_numpy(), table.column("w").to_numpy()


def _searched(spark: SparkSession, units: list[tuple[int, int]], slots: int, shared_state: tuple) -> DataFrame:
    """The patterns that the units find, and the tallies as rows with a key that begins with #."""
    slots = min(slots, len(units))
    dealt = spark.createDataFrame([(n, n % slots, a, b) for n, (a, b) in enumerate(units)], "n int, slot int, first int, feature int")
    shared = spark.sparkContext.broadcast(shared_state)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        arrays, its, txt, mat, limits, live = shared.value
        search = Search(*arrays, its, txt, lambda m: item_ops.action_text(mat, m), limits)
        for batch in batches:
            for one, feature in zip(batch.column(2).to_pylist(), batch.column(3).to_pylist(), strict=True):
                search.run_unit(one, feature, live)
                if limits.top_k is None and len(search.best.heap) > 20_000:
                    yield _pattern_batch([r for _, r in search.best.heap])
                    search.best.heap.clear()
        yield _pattern_batch([r for _, r in search.best.heap])
        counts = [(f"#{name}", level, 0, "", n, 0, 0) for level, row in search.stats.rows.items() for name, n in row.items()]
        yield _pattern_batch(counts)

    return written(dealt.repartitionByRange(slots, "slot").sortWithinPartitions("n").mapInArrow(run, PATTERN_FIELDS), "patterns")


def _pattern_batch(rows: list[tuple]) -> pa.RecordBatch:
    columns = list(zip(*rows, strict=True)) if rows else [()] * 7
    kinds = [pa.string(), pa.int32(), pa.int32(), pa.string(), pa.int64(), pa.int64(), pa.int64()]
    return pa.RecordBatch.from_arrays([pa.array(list(c), t) for c, t in zip(columns, kinds, strict=True)], ["pattern_key", "u", "length", "actionset", "base_cnt", "model_cnt", "util_sum"])


# --- search by feature sets -------------------------------------------------------------------------------------------


#: Bytes of a packed cell: its word and its weight.
PACKED = 12


def _tables(cells: Cells, order: Sequence[str], items: list[item_ops.Item], matrix: InfluenceMatrix, lim: Limits) -> tuple[DataFrame, Stats]:
    spark, layout = cells.table.sparkSession, Layout.of(items, len(order), lim.levels)
    texts = [item_ops.item_text(i, matrix) for i in items]
    name = lambda m: item_ops.action_text(matrix, m)
    search = TableSearch(np.empty(0, np.int64), None, layout, items, texts, name, lim)
    if ("histogram", lim.levels) not in cells.shared:
        cells.shared["histogram", lim.levels] = cell_ops.root_histogram(cells.table, lim.levels)
    alive = search.judged_root(np.array(cells.shared["histogram", lim.levels]))
    stats, found = search.stats, spark.createDataFrame([r for _, r in search.best.heap], PATTERN_FIELDS)
    units = search.units() if any(x is not None for x in alive) else []
    lim = replace(lim, cutoff=max(lim.cutoff, search.best.cutoff)) if lim.top_k else lim
    # For the k best, short patterns prove a cutoff before the deep units run.
    rounds = [[x for x in units if len(x) < 3], [x for x in units if len(x) == 3]] if lim.top_k and lim.prune_topk else [units]
    slots = max(1, 6 * spark.sparkContext.defaultParallelism)
    for some in rounds:
        if not some:
            continue
        if (tuple(order), layout) not in cells.shared:
            cells.shared[tuple(order), layout] = spark.sparkContext.broadcast(_words(cells.table, order, layout, lim.levels))
        packed, rest = cells.shared[tuple(order), layout], spark.sparkContext.broadcast((layout, items, texts, matrix, lim, alive))
        costs = np.cumsum([search.cost(x) for x in some])
        rows = [(n, int((c - 1) * slots // costs[-1]), list(x)) for n, (x, c) in enumerate(zip(some, costs.tolist(), strict=True))]
        out = _worked(spark.createDataFrame(rows, "n int, slot int, unit array<int>"), slots, packed, rest)
        for r in out.where("pattern_key like '#%'").groupBy("pattern_key", "u").agg(F.sum("base_cnt").alias("n")).collect():
            stats.add(r["u"], r["pattern_key"][1:], r["n"])
        found = found.unionByName(out.where("pattern_key not like '#%'"))
        if lim.top_k and some is not rounds[-1]:
            best = _kth(found, lim)
            lim = lim if best is None else replace(lim, cutoff=max(lim.cutoff, best))
    return found, stats


def _words(cells: DataFrame, order: Sequence[str], layout: Layout, levels: int) -> tuple[np.ndarray, np.ndarray | None]:
    """The cells as words, and their weights in the smallest type (None: all 1)."""
    word = F.col("u").cast("long")
    for f, width, shift in zip(order, layout.widths, layout.shifts, strict=True):
        word = word.bitwiseOR(F.shiftleft(F.when(F.col(f).between(0, width - 2), F.col(f) + 1).otherwise(0).cast("long"), shift))
    some = cells.where(F.col("u").between(0, levels - 1))
    table = some.select(word.alias("word"), "w").toArrow()
    w = table.column("w").to_numpy()
    top = int(w.max(initial=0))
    return table.column("word").to_numpy(), None if top <= 1 else w.astype(np.min_scalar_type(top))


def _worked(dealt: DataFrame, slots: int, packed: Broadcast, rest: Broadcast) -> DataFrame:
    """The patterns that the units find, and the tallies as rows with a key that begins with #."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        layout, its, txt, mat, limits, live = rest.value
        search = TableSearch(*packed.value, layout, its, txt, lambda m: item_ops.action_text(mat, m), limits)
        for batch in batches:
            for unit in batch.column(2).to_pylist():
                for _ in search.run(tuple(unit), live):
                    if limits.top_k is None and len(search.best.heap) > 20_000:
                        yield _pattern_batch([r for _, r in search.best.heap])
                        search.best.heap.clear()
        yield _pattern_batch([r for _, r in search.best.heap])
        yield _pattern_batch([(f"#{name}", level, 0, "", n, 0, 0) for level, row in search.stats.rows.items() for name, n in row.items()])

    return written(dealt.repartitionByRange(slots, "slot").sortWithinPartitions("n").mapInArrow(run, PATTERN_FIELDS), "patterns")


# --- level by level -----------------------------------------------------------------------------------------------


def _levels(cells: DataFrame, order: Sequence[str], items: list[item_ops.Item], matrix: InfluenceMatrix, lim: Limits, cfg: MineConfig, counting: str) -> tuple[DataFrame, Stats]:
    spark, m = cells.sparkSession, len(order)
    hist = cell_ops.root_histogram(cells, lim.levels)
    search = Search(np.empty((0, m), np.int8), np.empty(0), np.empty(0), items, ["" for _ in items], lambda x: "-", replace(lim, top_k=None))
    live = search.judged_root(np.array(hist))[0]
    alive, stats = [] if live is None else np.flatnonzero(live[0]).tolist(), search.stats
    done = spark.createDataFrame([r for _, r in search.best.heap], PATTERN_FIELDS)
    catalogue = item_ops.to_df(spark, items, matrix).select("item", "feature", "name", "f", "l", "h", F.col("act").alias("i_act"), F.col("forbid").alias("i_forbid"), F.concat_ws(":", "name", F.col("f").cast("string"), F.concat_ws("-", F.col("l").cast("string"), F.col("h").cast("string")), "actions").alias("text"))
    triple = lambda j: (f"f_{j}", f"l_{j}", f"h_{j}")
    wide = [c for j in range(m) for c in triple(j)]
    start = {"node": "long", "subset": "long", "last": "int", "act": "long", "forbid": "long", "alive": "long"}
    frontier = spark.createDataFrame([(-1, 0, -1, 0, 0, sum(1 << u for u in alive), [], *[None] * len(wide))], ", ".join([*(f"{k} {v}" for k, v in start.items()), "key array<string>", *(f"{c} int" for c in wide)]))
    members = None
    if counting == "member":
        numbered = written(cells.withColumn("cell", F.monotonically_increasing_id()), "numbered")
        long_cells = numbered.select("cell", F.explode(F.array(*[F.struct(F.lit(j).alias("feature"), F.col(f).alias("value")) for j, f in enumerate(order)])).alias("x")).select("cell", "x.feature", "x.value").where("value is not null")
        members = numbered.select(F.lit(-1).cast("long").alias("parent"), "cell", F.lit(True).alias("in_base"), "u", "w")
    for level in range(1, (m if cfg.max_length is None else min(m, cfg.max_length)) + 1):
        valid = (F.col("i_act").bitwiseAND(F.col("forbid")) == 0) & (F.col("act").bitwiseAND(F.col("i_forbid")) == 0) if cfg.enumerate == "patterns" else F.lit(True)
        grown = frontier.withColumnRenamed("node", "parent").join(F.broadcast(catalogue), (F.col("feature") > F.col("last")) & valid)
        place = lambda j, c, src: F.when(F.col("feature") == j, F.col(src)).otherwise(F.col(c)).alias(c)
        cand = grown.select(
            "parent", "item", F.col("subset").bitwiseOR(F.expr("shiftleft(1L, feature)")).alias("subset"), F.col("feature").alias("last"),
            F.col("act").bitwiseOR(F.col("i_act")).alias("act"), F.col("forbid").bitwiseOR(F.col("i_forbid")).alias("forbid"), "alive", F.concat("key", F.array("text")).alias("key"),
            *[place(j, c, src) for j in range(m) for c, src in zip(triple(j), ("f", "l", "h"), strict=True)],
        )
        cand = written(cand.withColumn("node", F.monotonically_increasing_id()), "candidates")
        if cfg.prune_subsets and level > 1:
            cand, whole = _with_frequent_parts(cand, frontier), cand
            release(whole)
        size = cand.count()
        if not size:
            release(cand)
            break
        # A level of more candidates than a block is counted and judged block by block: its size costs time, not memory.
        blocks, judged, steps = -(-size // (cfg.scan_nodes if counting == "scan" else cfg.max_block)), None, None
        if counting == "cuboid":
            subsets = sorted(r[0] for r in cand.select("subset").distinct().collect())
            box = written(cell_ops.cuboids(cells, order, subsets, lim.levels), "cuboids")
            small = sum(_size_bound(s, items, m) for s in subsets) <= cfg.broadcast_rows
        for block in range(blocks):
            some = cand if blocks == 1 else cand.where(F.pmod(F.xxhash64("parent"), F.lit(blocks)) == block)
            if counting == "member":
                values = catalogue.select("item", F.col("f").alias("at"), F.explode(F.sequence("l", "h")).alias("value"), F.col("feature"))
                step = members.join(long_cells, "cell").join(F.broadcast(values), ["feature", "value"]).join(some.select("parent", "item", "node"), ["parent", "item"])
                step = written(step.select("node", "cell", (F.col("in_base") & (F.col("value") == F.col("at"))).alias("in_base"), "u", "w"), "members")
                steps = step if steps is None else steps.unionByName(step)
                counted = step.groupBy("node").agg(*ms.level_sums(lim.levels), *ms.level_sums(lim.levels, "b", F.col("in_base")))
            elif counting == "scan":
                counted = _scanned(cells, order, some.select("parent", "node", "last", *wide), lim.levels)
            else:
                same = F.lit(True)
                for j, f in enumerate(order):
                    same = same & (F.col(f"p.f_{j}").isNull() | (F.col(f"c.{f}") == F.col(f"p.f_{j}")))
                sums = [F.sum(f"c.h{v}").alias(f"h{v}") for v in range(lim.levels)] + [F.sum(F.when(same, F.col(f"c.h{v}")).otherwise(F.lit(0))).alias(f"b{v}") for v in range(lim.levels)]
                slim = some.select("node", "subset", *wide)
                counted = cell_ops.box_pairs(slim, box, order, level, small).groupBy("p.node").agg(*sums)
            one = written(_judge_level(some.join(counted, "node", "left"), level, lim, cfg), "judged")
            judged = one if judged is None else judged.unionByName(one)
        release(box if counting == "cuboid" else None, cand)
        row = judged.agg(*[F.sum(n).alias(n) for n in Stats.NAMES if n not in ("expanded", "cut_topk")]).first()
        for name, value in row.asDict().items():
            stats.add(level, name, int(value or 0))
        emitted = judged.where(F.size("hits") > 0).select("key", "act", F.explode("hits").alias("x"), "model_cnt", "util_sum")
        done = written(done.unionByName(emitted.select(F.concat(F.col("x.u").cast("string"), F.lit("|"), F.array_join("key", ";")).alias("pattern_key"), F.col("x.u").alias("u"), F.lit(level).alias("length"), item_ops.actions_column(matrix, F.col("act")).alias("actionset"), F.col("x.base").alias("base_cnt"), "model_cnt", "util_sum")), "found")
        keep = judged.where("alive2 <> 0")
        if lim.top_k and lim.prune_topk:
            best = max(lim.cutoff, lim.cutoff if (kth := _kth(done, lim)) is None else kth)
            if best > float("-inf"):
                cut = F.lit(best - 1e-12)
                bits = sum((F.when(F.col("alive2").bitwiseAND(F.lit(1 << u)) != 0, F.when(F.col("top_mean") - u >= cut, F.lit(1 << u)).otherwise(F.lit(0))).otherwise(F.lit(0)) for u in range(lim.levels)), F.lit(0))
                thinned = keep.withColumn("alive3", bits.cast("long"))
                lost = thinned.agg(F.sum(F.bit_count("alive2") - F.bit_count("alive3"))).first()[0]
                stats.add(level, "cut_topk", int(lost or 0))
                keep = thinned.where("alive3 <> 0").drop("alive2").withColumnRenamed("alive3", "alive2")
        frontier = keep.select("node", "subset", "last", "act", "forbid", F.col("alive2").alias("alive"), "key", *wide)
        if counting == "member":
            members = steps.join(keep.select("node"), "node", "left_semi").select(F.col("node").alias("parent"), "cell", "in_base", "u", "w")
    return done, stats


def _with_frequent_parts(cand: DataFrame, frontier: DataFrame) -> DataFrame:
    """The candidates all of whose parts (one item left out) are in the frontier, alive for what all of them are alive for:
    bases, models and optimistic means only shrink as items join, in whatever order."""
    parts = cand.select("node", F.explode(F.transform(F.sequence(F.lit(1), F.size("key")), lambda k: F.array_join(F.filter("key", lambda _, i: i + 1 != k), ";"))).alias("part"))
    known = frontier.select(F.array_join("key", ";").alias("part"), F.col("alive").alias("part_alive"))
    bits = parts.join(known, "part", "left").groupBy("node").agg(F.bit_and(F.coalesce("part_alive", F.lit(0).cast("long"))).alias("parts_alive"))
    both = cand.join(bits, "node").withColumn("alive", F.col("alive").bitwiseAND(F.col("parts_alive"))).drop("parts_alive")
    return written(both.where("alive <> 0"), "candidates")


def _scanned(cells: DataFrame, order: Sequence[str], cand: DataFrame, levels: int) -> DataFrame:
    """Histograms of a block of candidates: the block's nodes are broadcast (their number is bounded by the block's), each task
    passes its cells once per node and counts all its children of a feature from one table by value."""
    m = len(order)
    table = cand.orderBy("parent", "last", "node").toArrow()
    node, last = table.column("node").to_numpy(), table.column("last").to_numpy()
    f, low, high = (np.stack([np.nan_to_num(table.column(f"{c}_{j}").to_numpy().astype(float), nan=-9).astype(np.int16) for j in range(m)], axis=1) if len(node) else np.empty((0, m), np.int16) for c in "flh")
    cuts = np.r_[0, np.flatnonzero(np.diff(table.column("parent").to_numpy()) | np.diff(last)) + 1, len(node)] if len(node) else np.zeros(1, int)
    shared = cells.sparkSession.sparkContext.broadcast((node, last, f, low, high, cuts))
    names = ["node", *[f"h{v}" for v in range(levels)], *[f"b{v}" for v in range(levels)]]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        node, last, f, low, high, cuts = shared.value
        total = np.zeros((len(node), 2 * levels), np.int64)
        for batch in batches:
            values = np.stack([batch.column(j).to_numpy(zero_copy_only=False) for j in range(m)], axis=1)
            u, w = (batch.column(j).to_numpy(zero_copy_only=False).astype(np.int64) for j in (m, m + 1))
            for a, b in zip(cuts[:-1], cuts[1:], strict=True):
                inside, same = np.ones(len(u), bool), np.ones(len(u), bool)
                for j in (j for j in range(m) if j != last[a] and f[a, j] >= 0):
                    inside &= (values[:, j] >= low[a, j]) & (values[:, j] <= high[a, j])
                    same &= values[:, j] == f[a, j]
                top = int(high[a:b, last[a]].max()) + 1
                for rows, at in ((inside, 0), (same, levels)):
                    rows = rows & (values[:, last[a]] >= 0) & (values[:, last[a]] < top)
                    by = np.bincount(values[rows, last[a]].astype(np.int64) * levels + u[rows], weights=w[rows], minlength=top * levels).reshape(top, levels).astype(np.int64)
                    upto = np.vstack([np.zeros(levels, np.int64), by.cumsum(axis=0)])
                    of = (low, high) if at == 0 else (f, f)
                    total[a:b, at : at + levels] += upto[of[1][a:b, last[a]] + 1] - upto[of[0][a:b, last[a]]]
        some = np.flatnonzero(total.any(axis=1))
        yield pa.RecordBatch.from_arrays([pa.array(node[some]), *[pa.array(total[some, c]) for c in range(2 * levels)]], names)

    slim = cells.select(*[F.coalesce(F.col(c), F.lit(-1)).cast("int").alias(c) for c in order], F.col("u").cast("int").alias("u"), "w")
    parts = slim.mapInArrow(run, ", ".join(f"{c} long" for c in names))
    return parts.groupBy("node").agg(*[F.sum(c).alias(c) for c in names[1:]])


def _size_bound(subset: int, items: list[item_ops.Item], m: int) -> int:
    """Most rows that a set of features can have: the product of its scales."""
    out = 1
    for j in range(m):
        if subset >> j & 1:
            out *= len({i.f for i in items if i.feature == j})
    return out


def _judge_level(rows: DataFrame, level: int, lim: Limits, cfg: MineConfig) -> DataFrame:
    """Per candidate: hits (u, base) that are actionable, the bits of the utilities worth following, and the tallies."""
    zero = F.lit(0).cast("long")
    hist = [F.coalesce(F.col(f"h{v}"), zero) for v in range(lim.levels)]
    base = [F.coalesce(F.col(f"b{v}"), zero) for v in range(lim.levels)]
    rows = rows.withColumn("model_cnt", ms.count_of(hist)).withColumn("util_sum", ms.sum_of(hist)).withColumn("top_sum", ms.top_mu_sum(hist, lim.mu))
    rows = rows.withColumn("top_mean", F.col("top_sum").cast("double") / F.lit(float(lim.mu)))
    model_ok = F.col("model_cnt") >= max(1, lim.min_model)
    sound = (F.col("act").bitwiseAND(F.col("forbid")) == 0) & F.lit(level >= lim.min_length) & ((F.col("act") != 0) | F.lit(not lim.require_actions))
    hits, alive, tallies = [], [], {n: [] for n in ("generated", "actionable", "cut_base", "cut_model", "cut_gain")}
    for u in range(lim.levels):
        live = F.col("alive").bitwiseAND(F.lit(1 << u)) != 0
        base_ok = base[u] >= max(1, lim.min_base)
        good = live & base_ok & model_ok & ms.reaches(F.col("util_sum"), F.col("model_cnt"), F.lit(u), lim.sigma3)
        if lim.prune_gain == "max":
            dull = F.lit(lim.sigma3.denominator) * (ms.max_level(hist) - u) < F.lit(lim.sigma3.numerator)
        elif lim.prune_gain == "base_aware":
            dull = ms.base_aware_mean(hist, u, lim.mu, lim.min_base) + 1e-9 < F.lit(float(lim.sigma3))
        elif lim.prune_gain == "top_mu":
            dull = F.lit(lim.sigma3.denominator) * (F.col("top_sum") - F.lit(u * lim.mu)) < F.lit(lim.sigma3.numerator * lim.mu)
        else:
            dull = F.lit(False)
        dull = dull & (F.col("model_cnt") >= lim.mu)
        passes = (base_ok & model_ok) if lim.prune_support else (base[u] > 0) & (F.col("model_cnt") > 0)
        hits.append(F.when(good & sound, F.struct(F.lit(u).alias("u"), base[u].alias("base"))))
        alive.append(F.when(live & passes & ~dull, F.lit(1 << u)).otherwise(F.lit(0)))
        one = lambda c: F.when(c, 1).otherwise(0)
        tallies["generated"].append(one(live))
        tallies["actionable"].append(one(good & sound))
        if lim.prune_support:
            tallies["cut_base"].append(one(live & ~base_ok))
            tallies["cut_model"].append(one(live & base_ok & ~model_ok))
        tallies["cut_gain"].append(one(live & passes & dull))
    total = lambda parts: sum(parts, F.lit(0)).cast("long")
    return rows.withColumn("hits", F.filter(F.array(*hits), lambda x: x.isNotNull())).withColumn("alive2", total(alive)).withColumns({n: total(p) for n, p in tallies.items()})
