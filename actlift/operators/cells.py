"""Weighted cells: cases with equal features and utility count as one row with a weight. No measure changes."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.measures import level_sums
from ..sources.scratch import written


def compact(cases: DataFrame, features: Sequence[str], mode: str = "auto") -> DataFrame:
    """(features, u, w), from one pass over the cases: a case table is often a join of large tables, which costs more than
    to move its few small columns once, even where no two cases are equal."""
    slim = cases.select(*features, "u").where("u is not null")
    if mode == "never":
        return written(slim.withColumn("w", F.lit(1).cast("long")), "cells")
    return written(slim.groupBy(*features, "u").agg(F.count("*").alias("w")), "cells")


def merge_values(cells: DataFrame, edges: dict[str, Sequence[int]]) -> DataFrame:
    """Interval coding: values between two edges, which no surviving item tells apart, become their lower edge."""
    names = [c for c in cells.columns if c not in ("u", "w")]
    lower = lambda n: F.greatest(F.lit(min(edges[n])), *[F.when(F.col(n) >= e, F.lit(e)).otherwise(F.lit(min(edges[n]))) for e in edges[n]])
    coded = [F.when(F.col(n).isNotNull(), lower(n)).alias(n) if edges.get(n) else F.col(n) for n in names]
    return cells.select(*coded, "u", "w").groupBy(*names, "u").agg(F.sum("w").alias("w"))


def root_histogram(cells: DataFrame, levels: int) -> list[int]:
    row = cells.agg(*level_sums(levels)).first()
    return [int(x or 0) for x in row]


def covers(subsets: Sequence[int], width: int) -> dict[int, list[int]]:
    """Few sets of at most ``width`` features such that each wanted set lies in one of them: cover -> wanted sets."""
    made: list[int] = []
    for s in sorted(subsets, key=lambda x: (-x.bit_count(), x)):
        if any(s & ~c == 0 for c in made):
            continue
        near = max((c for c in made if (c | s).bit_count() <= width), key=lambda c: (c & s).bit_count(), default=None)
        if near is not None:
            made[made.index(near)] = near | s
        else:
            made.append(s)
    out: dict[int, list[int]] = {}
    for s in subsets:
        out.setdefault(next(c for c in made if s & ~c == 0), []).append(s)
    return out


def _grouped(rows: DataFrame, features: Sequence[str], subsets: Sequence[int], sums: list) -> DataFrame:
    wanted = [[features[j] for j in range(len(features)) if s >> j & 1] for s in subsets]
    used = [f for j, f in enumerate(features) if any(s >> j & 1 for s in subsets)]
    bits = sum((F.when(F.grouping(f) == 0, F.lit(1 << features.index(f))).otherwise(F.lit(0)) for f in used), F.lit(0)).cast("long")
    out = rows.groupingSets([[F.col(f) for f in w] for w in wanted], *[F.col(f) for f in used]).agg(bits.alias("subset"), *sums)
    return out.select("subset", *[F.col(f) if f in used else F.lit(None).cast("int").alias(f) for f in features], *[c for c in out.columns if c not in used and c != "subset"])


#: More sets than this are rolled up from covers instead of being grouped from the cells one by one.
DIRECT_SETS, COVER_WIDTH = 8, 7


def cuboids(cells: DataFrame, features: Sequence[str], subsets: Sequence[int], levels: int) -> DataFrame:
    """(subset, features, h0..): histograms by every wanted set of features, from one scan of the cells.

    A few wanted sets are grouped directly. Many are rolled up from covers of at most ``COVER_WIDTH`` features, which have
    at most d^width rows however large the table, so the scan is expanded by the number of covers only. Features
    outside a set are null; a missing feature inside the set cannot match a range, so its rows go.
    """
    hist = [f"h{v}" for v in range(levels)]
    if len(subsets) <= DIRECT_SETS:
        out = _grouped(cells, features, subsets, level_sums(levels))
    else:
        plan, out = covers(subsets, COVER_WIDTH), None
        wide = written(_grouped(cells, features, list(plan), level_sums(levels)), "covers")
        for cover, parts in plan.items():
            one = _grouped(wide.where(F.col("subset") == cover).drop("subset"), features, parts, [F.sum(h).alias(h) for h in hist])
            out = one if out is None else out.unionByName(one)
    keep = F.lit(True)
    for j, f in enumerate(features):
        keep = keep & (F.col(f).isNotNull() | (F.col("subset").bitwiseAND(F.lit(1 << j)) == 0))
    return out.where(keep)


#: So many of a box's last features are matched by equal values, the rest by ranges.
KEYED = 3


def box_pairs(boxes: DataFrame, counts: DataFrame, features: Sequence[str], level: int, small: bool = False) -> DataFrame:
    """Boxes (alias ``p``: subset, l_0, h_0, ... null outside the subset), all of ``level`` features, beside the rows of
    ``counts`` (alias ``c``, as ``cuboids`` makes them) that lie inside.

    The ranges of a box's last features are spread out into values, so that the join is one of equal keys (feature set
    and values): a set has d**KEYED keys, none is hot, and only the features before them are compared as ranges.
    ``small`` says that counts is known to fit a task.
    """
    m, wide = len(features), min(level, KEYED)
    ranges = F.filter(F.array(*[F.when(F.col(f"l_{j}").isNotNull(), F.struct(F.col(f"l_{j}").alias("l"), F.col(f"h_{j}").alias("h"))) for j in range(m)]), lambda x: x.isNotNull())
    spread = F.aggregate(F.slice(ranges, level - wide + 1, wide), F.array(F.lit(0).cast("long")), lambda acc, r: F.flatten(F.transform(acc, lambda a: F.transform(F.sequence(r["l"], r["h"]), lambda v: _joined(a, v)))))
    held = F.filter(F.array(*[F.col(f) for f in features]), lambda x: x.isNotNull())
    code = F.aggregate(F.slice(held, level - wide + 1, wide), F.lit(0).cast("long"), _joined)
    left, right = boxes.withColumn("code", F.explode(spread)).alias("p"), counts.withColumn("code", code)
    on = (F.col("p.subset") == F.col("c.subset")) & (F.col("p.code") == F.col("c.code"))
    for j, f in enumerate(features if level > wide else ()):
        on = on & (F.col(f"p.l_{j}").isNull() | F.col(f"c.{f}").between(F.col(f"p.l_{j}"), F.col(f"p.h_{j}")))
    return left.join((F.broadcast(right) if small else right).alias("c"), on)


def _joined(code: Column, value: Column) -> Column:
    """One more small whole number in a key."""
    return code * 4096 + (value + 2048)
