"""Sources and sinks: case tables and matrices in, pattern tables out."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame, SparkSession

from ..functions.discretize import FeatureSpec
from ..operators.influence import InfluenceMatrix

FORMATS = ("parquet", "orc", "csv", "json")


def read_cases(spark: SparkSession, path: str, kind: str = "parquet", columns: Sequence[str] | None = None) -> DataFrame:
    """A case table from a file of the given kind, or from the catalogue (kind "table"); only the columns asked for are read."""
    if kind == "table":
        df = spark.table(path)
    elif kind in FORMATS:
        reader = spark.read.option("header", "true").option("inferSchema", "true") if kind == "csv" else spark.read
        df = reader.format(kind).load(path)
    else:
        raise ValueError(f"unknown kind {kind}; use one of {', '.join(FORMATS)} or table")
    return df.select(*columns) if columns else df


def read_matrix(spark: SparkSession, path: str, features: Sequence[FeatureSpec], kind: str = "csv") -> InfluenceMatrix:
    """Entries (action, feature, a, b); a matrix is small by nature, and at most 63 actions by its masks."""
    rows = read_cases(spark, path, kind, ["action", "feature", "a", "b"]).limit(63 * max(1, len(features)) + 1).collect()
    return InfluenceMatrix.from_rows([(r["action"], r["feature"], int(r["a"]), int(r["b"])) for r in rows], features)


def write_patterns(patterns: DataFrame, path: str, kind: str = "parquet", mode: str = "overwrite") -> None:
    """Patterns by utility: Parquet or ORC in one folder a level, or JSON lines."""
    out = patterns.write.mode(mode)
    (out.json(path) if kind == "json" else out.partitionBy("u").format(kind).save(path))


def as_view(patterns: DataFrame, name: str) -> None:
    patterns.createOrReplaceTempView(name)
