"""Intermediate tables in the folder that the whole cluster shares."""

from __future__ import annotations

import atexit
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

_LOCAL: list[tempfile.TemporaryDirectory] = []


def root(spark: SparkSession) -> str:
    """``spark.checkpoint.dir`` of the session; a temporary folder only where the session is one machine and names none."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    master = spark.sparkContext.master
    if not master.startswith("local") or master.startswith("local-cluster"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
    if not _LOCAL:
        _LOCAL.append(tempfile.TemporaryDirectory(prefix="actlift-"))
    return f"file://{_LOCAL[0].name}"


def path(spark: SparkSession, label: str) -> str:
    """A fresh path under the shared folder, deleted when the driver ends."""
    place = f"{root(spark)}/actlift-{label}-{uuid.uuid4().hex}"
    atexit.register(forget, spark, place)
    return place


def written(df: DataFrame, label: str) -> DataFrame:
    """The table, written as Parquet and read again: cuts the lineage and outlives a lost executor, and later scans read
    only the columns they use."""
    place = path(df.sparkSession, label)
    df.write.parquet(place)
    out = df.sparkSession.read.schema(df.schema).parquet(place)
    out._actlift_path = place
    return out


def release(*tables: DataFrame | None) -> None:
    """Delete tables of ``written`` that no later plan reads."""
    for df in tables:
        place = getattr(df, "_actlift_path", None)
        if place:
            forget(df.sparkSession, place)


def forget(spark: SparkSession, place: str) -> None:
    try:
        target = spark._jvm.org.apache.hadoop.fs.Path(place)
        target.getFileSystem(spark._jsc.hadoopConfiguration()).delete(target, True)
    except Exception:  # noqa: BLE001 - the session may be gone; the folder belongs to the cluster's clean-up then
        return
