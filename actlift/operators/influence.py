"""The influence matrix and what it implies for values: destination ranges, bounding actions, destination spaces."""

from __future__ import annotations

from collections.abc import Iterable, Sequence
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.discretize import FeatureSpec


@dataclass(frozen=True)
class Influence:
    """One entry: the action moves values of the feature that lie between a and b, towards b."""

    action: str
    feature: str
    a: int
    b: int

    def acts_on(self, f: int) -> bool:
        return min(self.a, self.b) <= f <= max(self.a, self.b)

    def range_at(self, f: int) -> tuple[int, int]:
        if not self.acts_on(f):
            return f, f
        return (f, self.b) if self.a < self.b else (self.b, f)


class InfluenceMatrix:
    """Sparse matrix of influences; an absent entry is no influence. Action k has bit k of a mask."""

    def __init__(self, entries: Iterable[Influence], features: Sequence[FeatureSpec], actions: Sequence[str] | None = None):
        self.entries, self.features = list(entries), list(features)
        self.actions = list(actions) if actions is not None else sorted({e.action for e in self.entries})
        self._validate()
        self.bit = {a: 1 << k for k, a in enumerate(self.actions)}
        self.at = {(e.action, e.feature): e for e in self.entries}

    @classmethod
    def from_rows(cls, rows: Iterable[tuple[str, str, int, int]], features: Sequence[FeatureSpec], actions: Sequence[str] | None = None) -> InfluenceMatrix:
        return cls([Influence(*r) for r in rows], features, actions)

    def _validate(self) -> None:
        specs = {s.name: s for s in self.features}
        if len(self.actions) > 63:
            raise ValueError("at most 63 actions fit a mask")
        if len({(e.action, e.feature) for e in self.entries}) < len(self.entries):
            raise ValueError("an action has two entries for one feature")
        for e in self.entries:
            spec = specs.get(e.feature)
            if spec is None or e.action not in self.actions:
                raise ValueError(f"unknown feature or action in {e}")
            if e.a == e.b:
                raise ValueError(f"{e}: a and b must differ; leave the row out for no influence")
            if not all(spec.lo <= x <= spec.hi for x in (e.a, e.b)):
                raise ValueError(f"{e}: outside {spec.lo}..{spec.hi}")

    def influencing(self, feature: str) -> list[Influence]:
        return [e for e in self.entries if e.feature == feature]

    def names(self, mask: int) -> list[str]:
        return [a for a in self.actions if mask & self.bit[a]]

    def mask(self, actions: Iterable[str]) -> int:
        return sum(self.bit[a] for a in set(actions))

    def destination_range(self, actions: Iterable[str], feature: str, f: int) -> tuple[int, int]:
        """Smallest low and largest high over the set; no action leaves f alone."""
        ranges = [self.at[a, feature].range_at(f) for a in actions if (a, feature) in self.at]
        return min([f, *(r[0] for r in ranges)]), max([f, *(r[1] for r in ranges)])

    def bounding(self, actions: Iterable[str], feature: str, f: int) -> set[str]:
        """Actions with f inside their interval whose own range reaches a bound of the joint range."""
        actions = list(actions)
        lo, hi = self.destination_range(actions, feature, f)
        out = set()
        for a in actions:
            e = self.at.get((a, feature))
            if e and e.acts_on(f) and (e.range_at(f)[0] == lo or e.range_at(f)[1] == hi):
                out.add(a)
        return out

    def destination_space(self, actions: Iterable[str], vector: dict[str, int]) -> dict[str, tuple[int, int]]:
        actions = list(actions)
        return {name: self.destination_range(actions, name, f) for name, f in vector.items()}

    def reduce_actions(self, actions: Iterable[str], vector: dict[str, int]) -> set[str]:
        """The bounding actions of all values: the same destination space with no idle action."""
        actions = list(actions)
        return set().union(*[self.bounding(actions, name, f) for name, f in vector.items()]) if vector else set()

    def to_df(self, spark: SparkSession) -> DataFrame:
        rows = [(e.action, e.feature, e.a, e.b, self.bit[e.action]) for e in self.entries]
        return spark.createDataFrame(rows, "action string, feature string, a int, b int, bit long")


def low_of(f: Column, a: Column, b: Column) -> Column:
    """Low end of a single action's destination range, as an expression (nulls: no influence)."""
    return F.when((a > b) & f.between(b, a), b).otherwise(f)


def high_of(f: Column, a: Column, b: Column) -> Column:
    return F.when((a < b) & f.between(a, b), b).otherwise(f)


def single_ranges(spark: SparkSession, matrix: InfluenceMatrix) -> DataFrame:
    """(action, feature, f, l, h, acts) for every entry and every value of its feature."""
    scale = spark.createDataFrame([(s.name, s.lo, s.hi) for s in matrix.features], "feature string, lo int, hi int")
    values = scale.select("feature", F.explode(F.sequence("lo", "hi")).alias("f"))
    joined = values.join(F.broadcast(matrix.to_df(spark)), "feature")
    inside = F.col("f").between(F.least("a", "b"), F.greatest("a", "b"))
    return joined.select("action", "bit", "feature", "f", low_of(F.col("f"), F.col("a"), F.col("b")).alias("l"), high_of(F.col("f"), F.col("a"), F.col("b")).alias("h"), inside.alias("acts"))


def set_ranges(spark: SparkSession, matrix: InfluenceMatrix) -> DataFrame:
    """(mask, feature, f, l, h, bounding): every set of actions, every value. For matrices of a few actions."""
    if len(matrix.actions) > 12:
        raise ValueError("all sets of actions are listed only for up to 12 actions")
    masks = spark.range(1 << len(matrix.actions)).withColumnRenamed("id", "mask")
    scale = spark.createDataFrame([(s.name, s.lo, s.hi) for s in matrix.features], "feature string, lo int, hi int")
    values = scale.select("feature", F.explode(F.sequence("lo", "hi")).alias("f"))
    single = single_ranges(spark, matrix).withColumnsRenamed({"l": "sl", "h": "sh"})
    every = values.join(single, ["feature", "f"], "left").crossJoin(F.broadcast(masks))
    used = F.col("bit").isNotNull() & (F.col("bit").bitwiseAND(F.col("mask")) != 0)
    ends = every.groupBy("mask", "feature", "f").agg(
        F.least(F.min(F.when(used, F.col("sl"))), F.col("f")).alias("l"), F.greatest(F.max(F.when(used, F.col("sh"))), F.col("f")).alias("h"),
        F.collect_list(F.when(used & F.col("acts"), F.struct("bit", "sl", "sh"))).alias("each"),
    )
    touching = F.aggregate(F.filter("each", lambda x: (x["sl"] == F.col("l")) | (x["sh"] == F.col("h"))), F.lit(0).cast("long"), lambda m, x: m.bitwiseOR(x["bit"]))
    return ends.select("mask", "feature", "f", "l", "h", touching.alias("bounding"))
