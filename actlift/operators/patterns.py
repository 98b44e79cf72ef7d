"""Patterns as tables: pairs of items, extensions, keys, predicates, and the joins that relate them to cases."""

from __future__ import annotations

import re
from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .influence import InfluenceMatrix, set_ranges

_ITEM = re.compile(r"([^:;|]+):(\d+):(\d+)-(\d+):([^;]*)")


def text_of(prefix: str = "") -> Column:
    c = lambda n: F.col(prefix + n).cast("string")
    return F.concat_ws(":", c("name"), c("f"), F.concat_ws("-", c("l"), c("h")), c("actions"))


def preserved(act_a: Column, forbid_a: Column, act_b: Column, forbid_b: Column) -> Column:
    """Whether two items keep their ranges together: neither holds an action that widens the other."""
    return (act_a.bitwiseAND(forbid_b) == 0) & (act_b.bitwiseAND(forbid_a) == 0)


def is_bound_preserving(act: Column, forbid: Column) -> Column:
    """The same for a whole itemset, from the unions of its masks."""
    return act.bitwiseAND(forbid) == 0


def item_pairs(items: DataFrame) -> DataFrame:
    """(left_item, right_item, preserved) of all items of different features. The catalogue is small and broadcast."""
    a, b = items.alias("a"), items.alias("b")
    joined = a.join(F.broadcast(b), F.col("a.name") < F.col("b.name"))
    return joined.select(text_of("a.").alias("left_item"), text_of("b.").alias("right_item"), preserved(F.col("a.act"), F.col("a.forbid"), F.col("b.act"), F.col("b.forbid")).alias("preserved"))


def extension_counts(items: DataFrame) -> DataFrame:
    """How many items of each later feature may join a pattern of one item."""
    a, b = items.alias("a"), items.alias("b")
    ok = preserved(F.col("a.act"), F.col("a.forbid"), F.col("b.act"), F.col("b.forbid"))
    return a.join(F.broadcast(b), (F.col("a.name") < F.col("b.name")) & ok).groupBy(text_of("a.").alias("item"), F.col("b.name").alias("name")).agg(*[F.max(f"a.{c}").alias(c) for c in items.columns if c == "cases"], F.count("*").alias("extensions"))


def allowed_actions(items: DataFrame, matrix: InfluenceMatrix) -> DataFrame:
    """Mask of the actions that later items may still use beside an item; it only shrinks as items join."""
    everything = sum(matrix.bit.values())
    return items.select(text_of().alias("item"), F.bitwise_not("forbid").bitwiseAND(F.lit(everything).cast("long")).alias("allowed"), *[c for c in items.columns if c == "cases"])


def destination_spaces(spark: SparkSession, matrix: InfluenceMatrix, features: Sequence[str]) -> DataFrame:
    """(mask, f, l, h of two features, reduced): where every set of actions takes every vector, and its reduction."""
    ranges = set_ranges(spark, matrix)
    one = lambda k, name: ranges.where(F.col("feature") == name).select("mask", F.col("f").alias(f"f{k}"), F.col("l").alias(f"l{k}"), F.col("h").alias(f"h{k}"), F.col("bounding").alias(f"b{k}"))
    return one(1, features[0]).join(one(2, features[1]), "mask").select("mask", "f1", "f2", "l1", "h1", "l2", "h2", F.col("b1").bitwiseOR(F.col("b2")).alias("reduced"))


def parse(key: str) -> tuple[int, list[tuple[str, int, int, int, list[str]]]]:
    """(u, [(feature, f, low, high, actions)]) of a pattern key."""
    u, _, rest = key.partition("|")
    return int(u), [(m[1], int(m[2]), int(m[3]), int(m[4]), [] if m[5] == "-" else m[5].split("+")) for m in _ITEM.finditer(rest)]


def with_ranges(patterns: DataFrame, features: Sequence[str]) -> DataFrame:
    """Add f_, l_, h_ columns per feature from the key (null where the pattern has no item)."""
    out = patterns
    for name in features:
        for k, c in enumerate(("f", "l", "h"), 1):
            got = F.regexp_extract("pattern_key", rf"(?:^|[|;]){re.escape(name)}:([0-9]+):([0-9]+)-([0-9]+)", k)
            out = out.withColumn(f"{c}_{name}", F.when(got != "", got).cast("int"))
    return out


def to_triple(patterns: DataFrame, features: Sequence[str]) -> DataFrame:
    """(base, model, actionset) as text: the view of a pattern as population, target box and actions."""
    wide = with_ranges(patterns, features)
    base = F.concat_ws(",", F.concat(F.lit("u="), F.col("u").cast("string")), *[F.when(F.col(f"f_{n}").isNotNull(), F.concat(F.lit(f"{n}="), F.col(f"f_{n}").cast("string"))) for n in features])
    model = F.concat_ws(",", *[F.when(F.col(f"l_{n}").isNotNull(), F.format_string(f"{n}=[%d,%d]", f"l_{n}", f"h_{n}")) for n in features])
    return wide.select("pattern_key", base.alias("base"), model.alias("model"), "actionset")


def value_counts(cases: DataFrame, features: Sequence[str]) -> DataFrame:
    """(name, f, cases): the values that the cases hold, and how many cases hold each."""
    long = cases.select(F.explode(F.array(*[F.struct(F.lit(n).alias("name"), F.col(n).alias("f")) for n in features])).alias("x"))
    return long.where("x.f is not null").groupBy("x.name", "x.f").agg(F.count("*").alias("cases"))


def at_values(table: DataFrame, held: DataFrame, name: str = "name") -> DataFrame:
    """The rows (name, f, ...) for values that cases hold, with the number of these cases."""
    return table.join(held.withColumnRenamed("name", name), [name, "f"])


def range_counts(cases: DataFrame, items: DataFrame, features: Sequence[str]) -> DataFrame:
    """Cases and utility in the range of every item: ranges are exploded to values, so the join is an equi-join on
    (feature, value) of histograms, not of cases."""
    long = cases.select(F.explode(F.array(*[F.struct(F.lit(n).alias("name"), F.col(n).alias("value")) for n in features])).alias("x"), "u")
    sums = long.select("x.name", "x.value", "u").where("value is not null").groupBy("name", "value").agg(F.count("*").alias("cases"), F.sum("u").cast("long").alias("util"))
    ranges = items.select(text_of().alias("item"), "name", F.explode(F.sequence("l", "h")).alias("value"))
    return ranges.join(sums, ["name", "value"]).groupBy("item").agg(F.sum("cases").alias("model_cnt"), F.sum("util").alias("util_sum"))


def as_of(left: DataFrame, right: DataFrame) -> DataFrame:
    """For every row (key, ts) the latest ``at`` of the same key that is not after ts. One union and one window by
    key: no range join, no pairs."""
    marks = right.select("key", F.col("at").alias("ts"), F.col("at"), F.lit(0).alias("side"))
    names = [c for c in left.columns if c not in ("key", "ts")]
    rows = left.select("key", "ts", F.lit(None).cast(right.schema["at"].dataType).alias("at"), F.lit(1).alias("side"), *names)
    for n in names:
        marks = marks.withColumn(n, F.lit(None).cast(left.schema[n].dataType))
    window = Window.partitionBy("key").orderBy("ts", "side").rowsBetween(Window.unboundedPreceding, 0)
    return rows.unionByName(marks).withColumn("at", F.last("at", ignorenulls=True).over(window)).where("side = 1").select("key", "ts", "at", *names)
