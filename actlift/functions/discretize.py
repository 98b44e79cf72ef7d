"""Ranked domains: raw columns become small ordinals. A missing input stays missing."""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


@dataclass(frozen=True)
class FeatureSpec:
    """A feature and its scale lo..hi."""

    name: str
    lo: int = 0
    hi: int = 6


@dataclass(frozen=True)
class UtilitySpec:
    """The utility, levels 0..levels-1."""

    name: str = "u"
    levels: int = 7


def clamp(x: Column, lo: int = 0, hi: int = 6) -> Column:
    """Into lo..hi; least and greatest skip nulls, so a null is kept by the guard."""
    return F.when(x.isNotNull(), F.least(F.greatest(x, F.lit(lo)), F.lit(hi))).cast("int")


def band(x: Column, width: float, origin: float = 0.0, lo: int = 0, hi: int = 6) -> Column:
    """Equal bands of ``width`` from ``origin``, floored, then clamped."""
    return clamp(F.floor((x - F.lit(origin)) / F.lit(width)), lo, hi)


def log_band(x: Column, base: float = 10.0, lo: int = 0, hi: int = 6) -> Column:
    """Bands by powers of ``base``; values under 1 count as 1."""
    return clamp(F.when(x.isNotNull(), F.floor(F.log(base, F.greatest(x.cast("double"), F.lit(1.0))) + 1e-9)), lo, hi)


def cuts(x: Column, edges: Sequence[float]) -> Column:
    """Number of edges that the value reaches: edges are ascending and inclusive."""
    reached = [F.when(x >= F.lit(e), 1).otherwise(0) for e in edges]
    total = reached[0]
    for r in reached[1:]:
        total = total + r
    return F.when(x.isNotNull(), total).cast("int")


def categories(x: Column, ordered: Sequence[str]) -> Column:
    """Place of a category in a stated order; unknown categories are missing."""
    out = F.lit(None).cast("int")
    for place, name in reversed(list(enumerate(ordered))):
        out = F.when(x == name, F.lit(place)).otherwise(out)
    return out.cast("int")


def quantile_band(df: DataFrame, column: str, out: str, parts: int = 7, accuracy: int = 10_000) -> DataFrame:
    """Bands by approximate quantiles: one aggregate, then a scan; no global sort."""
    probes = [k / parts for k in range(1, parts)]
    edges = df.agg(F.percentile_approx(column, probes, accuracy)).first()[0] or []
    return df.withColumn(out, cuts(F.col(column), sorted(edges)) if edges else F.lit(None).cast("int"))


def ntile_band(df: DataFrame, column: str, out: str, parts: int = 7, within: Sequence[str] = ()) -> DataFrame:
    """Exact equal-frequency bands within the given groups (a window; for one large group use ``quantile_band``)."""
    window = Window.partitionBy(*within).orderBy(F.col(column).asc_nulls_last())
    return df.withColumn(out, F.when(F.col(column).isNotNull(), F.ntile(parts).over(window) - 1).cast("int"))


def encode(df: DataFrame, key: str, encoders: dict[str, Column], utility: Column) -> DataFrame:
    """(key, features, u); rows without utility are dropped, since every measure needs it."""
    return df.select(F.col(key).alias("case_id"), *[c.cast("int").alias(n) for n, c in encoders.items()], utility.cast("int").alias("u")).where("u is not null")
