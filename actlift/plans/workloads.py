"""Case tables over the given tables, and the influence matrices that go with them.

Bands come from integers (cents, hundredths), so that no edge depends on the order of a floating sum.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.discretize import FeatureSpec, categories, clamp, cuts
from ..operators.influence import InfluenceMatrix

SEGMENTS = ["AUTOMOBILE", "BUILDING", "FURNITURE", "HOUSEHOLD", "MACHINERY"]
LANGUAGES = ["de", "en", "es", "fr"]


def read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def cents(c: str) -> Column:
    """A hundred times the column, halves away from zero, in plain doubles: the part behind the point is exact."""
    size = F.abs(F.col(c).cast("double") * 100)
    up = F.floor(size) + F.when(size - F.floor(size) >= 0.5, 1).otherwise(0)
    return F.when(F.col(c) < 0, -up).otherwise(up).cast("long")


def whole(num: Column, den: Column | int) -> Column:
    """Integer part of a ratio of whole numbers, rounded down, in 64-bit integers."""
    num, den = num.cast("long"), (F.lit(den) if isinstance(den, int) else den).cast("long")
    return F.call_function("div", num - F.pmod(num, den), den)


def small_cases(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Lineitem rows: line number 1-5, quantity band 1-6, price band 0-3."""
    rows = read(spark, sf_dir, "lineitem").select("l_linenumber", "l_quantity", "l_extendedprice")
    quantity = F.col("l_quantity").cast("long")
    return rows.select(
        clamp(F.col("l_linenumber"), 1, 5).alias("f1"), clamp(whole((quantity - 1) * 6, 50) + 1, 1, 6).alias("f2"), clamp(whole(cents("l_extendedprice"), 3_000_000), 0, 3).alias("u")
    ).where("u is not null")


def order_lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Per order: sums over its lines, in integers. Lines meet parts by hash tables of one partition each, so that neither side is
    sorted or broadcast; they then move once, by order, which serves the distinct count and the join with the orders."""
    lines = read(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_suppkey", "l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_returnflag", "l_linestatus")
    parts = read(spark, sf_dir, "part").select(F.col("p_partkey").alias("l_partkey"), "p_size", cents("p_retailprice").alias("retail"))
    flag = lambda c: F.sum(F.when(c, 1).otherwise(0)).cast("long")
    return lines.join(parts.hint("shuffle_hash"), "l_partkey", "left").repartition("l_orderkey").groupBy("l_orderkey").agg(
        F.count("*").alias("n"), F.sum(F.col("l_quantity").cast("long")).alias("qty"), F.sum(cents("l_discount")).alias("disc"), F.sum(cents("l_tax")).alias("tax"),
        F.countDistinct("l_suppkey").alias("supps"), flag(F.col("l_returnflag") == "R").alias("returned"), flag(F.col("l_linestatus") == "O").alias("pending"),
        F.sum("p_size").cast("long").alias("size"), F.sum("retail").alias("retail"), F.sum(cents("l_extendedprice")).alias("revenue"),
    )


def orders14_cases(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One case per order, 14 features 0-6, utility = revenue band 0-6; orders without lines have missing line features."""
    orders = read(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", "o_orderdate", "o_orderpriority")
    people = read(spark, sf_dir, "customer").select(F.col("c_custkey").alias("o_custkey"), "c_acctbal", "c_mktsegment")
    c = orders.join(order_lines(spark, sf_dir), F.col("l_orderkey") == F.col("o_orderkey"), "left").join(people, "o_custkey", "left")
    n = F.col("n")
    return c.select(
        F.col("o_orderkey").alias("case_id"),
        clamp(n - 1).alias("f1"), clamp(whole(F.col("qty"), 40)).alias("f2"), clamp(whole(F.col("qty") * 7, n * 50)).alias("f3"), clamp(whole(F.col("disc") * 7, n * 10)).alias("f4"),
        clamp(whole(F.col("tax") * 7, n * 8)).alias("f5"), clamp(F.lit(5) - F.substring("o_orderpriority", 1, 1).cast("int"), 0, 4).alias("f6"), clamp(F.col("supps") - 1).alias("f7"),
        clamp(whole(F.col("returned") * 6, n)).alias("f8"), clamp(whole(F.col("pending") * 6, n)).alias("f9"), clamp(whole((cents("c_acctbal") + 100_000) * 7, 1_100_000)).alias("f10"),
        clamp(whole((F.col("size") - n) * 7, n * 50)).alias("f11"), clamp(whole((F.col("retail") - n * 90_000) * 7, n * 10_000)).alias("f12"),
        categories(F.col("c_mktsegment"), SEGMENTS).alias("f13"), clamp(F.dayofweek("o_orderdate") - 1).alias("f14"),
        clamp(whole(F.coalesce(F.col("revenue"), F.lit(0)), 6_000_000)).alias("u"),
    )


def rate_cases(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Orders with lines: average discount of 5 % or more (0/1), market segment, high revenue (0/1)."""
    orders = read(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    people = read(spark, sf_dir, "customer").select(F.col("c_custkey").alias("o_custkey"), "c_mktsegment")
    c = orders.join(order_lines(spark, sf_dir), F.col("l_orderkey") == F.col("o_orderkey")).join(people, "o_custkey", "left")
    return c.select(F.col("o_orderkey").alias("case_id"), (F.col("disc") >= F.col("n") * 5).cast("int").alias("rate"), categories(F.col("c_mktsegment"), SEGMENTS).alias("segment"), (F.col("revenue") >= 24_000_000).cast("int").alias("u"))


def customer_cases(spark: SparkSession, sf_dir: str) -> DataFrame:
    orders = read(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    bought = orders.join(order_lines(spark, sf_dir), F.col("l_orderkey") == F.col("o_orderkey"), "left").groupBy("o_custkey").agg(
        F.count("*").alias("orders"), F.sum("n").alias("lines"), F.sum("disc").alias("disc"), F.sum("revenue").alias("revenue"))
    people = read(spark, sf_dir, "customer").select("c_custkey", "c_acctbal", "c_mktsegment", F.col("c_nationkey").alias("n_nationkey"))
    nations = read(spark, sf_dir, "nation").select("n_nationkey", "n_regionkey")
    c = people.join(F.broadcast(nations), "n_nationkey", "left").join(bought, F.col("o_custkey") == F.col("c_custkey"), "left")
    return c.select(
        F.col("c_custkey").alias("case_id"), clamp(whole(F.coalesce(F.col("orders"), F.lit(0)), 3)).alias("orders"), clamp(whole(F.col("lines"), 12)).alias("lines"), clamp(whole(F.col("disc") * 7, F.col("lines") * 10)).alias("discount"),
        clamp(whole((cents("c_acctbal") + 100_000) * 7, 1_100_000)).alias("balance"), categories(F.col("c_mktsegment"), SEGMENTS).alias("segment"), clamp(F.col("n_regionkey"), 0, 4).alias("region"), clamp(whole(F.coalesce(F.col("revenue"), F.lit(0)), 50_000_000)).alias("u"),
    )


def doc_cases(spark: SparkSession, sf_dir: str, graded: bool = False) -> DataFrame:
    """Labelled documents: shares of kinds of characters, lines and words; utility = quality, or with ``graded`` 2 * quality + (1 - toxic)."""
    docs = read(spark, sf_dir, "documents").select("doc_id", "text", "lang").where("text is not null")
    labels = read(spark, sf_dir, "labels")
    c = docs.join(labels, "doc_id")
    size = F.length("text").cast("long")
    share = lambda kind: F.length(F.regexp_replace("text", f"[^{kind}]", "")).cast("long") * 1000
    per_mille = lambda kind: F.when(size > 0, whole(share(kind), size))
    lines = F.split("text", "\n")
    words = F.size(F.filter(F.split("text", r"[ \t\n\r\x0b\x0c]+"), lambda x: x != ""))
    digits_of = lambda n: cuts(n, [10, 100, 1_000, 10_000, 100_000, 1_000_000])
    return c.select(
        F.col("doc_id").alias("case_id"), digits_of(size).alias("length"), cuts(per_mille("A-Z"), [10, 20, 50, 100, 300, 600]).alias("upper"), cuts(per_mille("#%*"), [1, 20, 50, 100, 200, 300]).alias("symbols"),
        cuts(whole(words.cast("long"), F.size(lines)), [5, 10, 20, 40, 80, 160]).alias("wordline"), cuts(per_mille("0-9"), [1, 5, 10, 20, 50, 100]).alias("digits"),
        cuts(whole((F.size(lines) - F.size(F.array_distinct(lines))).cast("long") * 1000, F.size(lines)), [1, 50, 100, 200, 300, 500]).alias("repeated"),
        categories(F.col("lang"), LANGUAGES).alias("language"), (F.col("quality") * 2 + 1 - F.col("toxic") if graded else F.col("quality")).cast("int").alias("u"),
    )


EVENT_TYPES = ("click", "error", "purchase", "signup", "view")


def event_aggregates(events: DataFrame, *extra: Column) -> DataFrame:
    """Per user and day: counts by type, first hour, value. One tumbling window of a day in UTC."""
    day = F.date_trunc("day", "ts").alias("day")
    counts = [F.sum(F.when(F.col("event_type") == t, 1).otherwise(0)).alias(t) for t in EVENT_TYPES]
    return events.groupBy("user_id", day, *extra).agg(*counts, F.min(F.hour("ts")).alias("first_hour"), F.sum(cents("value")).alias("value"))


def event_encoded(days: DataFrame) -> DataFrame:
    return days.select(F.concat_ws("@", F.col("user_id").cast("string"), F.date_format("day", "yyyy-MM-dd")).alias("case_id"), *[clamp(F.col(t)).alias(t) for t in EVENT_TYPES], clamp(whole(F.col("first_hour"), 4)).alias("hour"), clamp(whole(F.coalesce(F.col("value"), F.lit(0)), 4_000)).alias("u"))


def event_cases(spark: SparkSession, sf_dir: str) -> DataFrame:
    return event_encoded(event_aggregates(read(spark, sf_dir, "events").select("user_id", "ts", "event_type", "value")))


CASES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "small": small_cases, "orders14": orders14_cases, "rate": rate_cases, "customers": customer_cases, "docs": doc_cases, "events": event_cases,
}

_ORDER_SPECS = {f"f{k}": FeatureSpec(f"f{k}", 0, 4 if k in (6, 13) else 6) for k in range(1, 15)}
#: Features of the oracle-compared mining runs.
SIX = ("f1", "f2", "f7", "f8", "f10", "f13")

#: The entries of the matrices (action, feature, a, b).
_MAX = [("a1", "f1"), ("a2", "f6"), ("a2", "f10"), ("a3", "f3"), ("a3", "f5"), ("a4", "f9"), ("a5", "f8"), ("a5", "f9"), ("a6", "f12"), ("a6", "f13"), ("a7", "f13"), ("a7", "f14")]
ENTRIES = {
    "max": [(a, f, _ORDER_SPECS[f].lo, _ORDER_SPECS[f].hi) for a, f in _MAX],
    "narrow": [("a1", "f1", 1, 5), ("a2", "f2", 0, 4), ("a3", "f7", 1, 4), ("a5", "f8", 2, 6)],
    "mixed": [("a1", "f1", 0, 6), ("a2", "f2", 1, 5), ("a2", "f7", 5, 2), ("a3", "f8", 6, 1), ("a3", "f1", 3, 5), ("a4", "f10", 2, 6)],
    "empty": [],
    "small": [("A1", "f1", 1, 5), ("A1", "f2", 1, 6), ("A2", "f1", 4, 2)],
    "docs": [("normalise_case", "upper", 6, 0), ("strip_symbols", "symbols", 6, 0), ("strip_symbols", "length", 5, 2), ("dedup_lines", "repeated", 6, 0)],
    "events": [("remind", "view", 0, 4), ("fix", "error", 6, 0), ("offer", "purchase", 0, 3), ("offer", "view", 0, 6)],
    "rate": [("raise_rate", "rate", 0, 1)],
    "customers": [("bundle", "orders", 0, 6), ("bundle", "lines", 0, 5), ("discount", "discount", 0, 6), ("credit", "balance", 1, 6)],
}
SPECS = {
    "small": {"f1": FeatureSpec("f1", 1, 5), "f2": FeatureSpec("f2", 1, 6)},
    "orders": _ORDER_SPECS,
    "docs": {k: FeatureSpec(k, 0, 3 if k == "language" else 6) for k in ("length", "upper", "symbols", "wordline", "digits", "repeated", "language")},
    "events": {k: FeatureSpec(k, 0, 6) for k in (*EVENT_TYPES, "hour")},
    "rate": {"rate": FeatureSpec("rate", 0, 1), "segment": FeatureSpec("segment", 0, 4)},
    "customers": {k: FeatureSpec(k, 0, 4 if k in ("segment", "region") else 6) for k in ("orders", "lines", "discount", "balance", "segment", "region")},
}


def matrix(entries: str, scale: str, features: tuple[str, ...]) -> InfluenceMatrix:
    """A matrix cut to the given features; its actions keep their bits."""
    specs = [SPECS[scale][f] for f in features]
    actions = sorted({e[0] for e in ENTRIES[entries]})
    return InfluenceMatrix.from_rows([e for e in ENTRIES[entries] if e[1] in features], specs, actions)
