"""Cells kept up to date over the event stream: windows, watermarks, late rows and repeated events."""

from __future__ import annotations

from collections.abc import Callable, Sequence

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..plans import workloads as wl
from ..sources import scratch

_BATCH = "actlift_batch"


def event_stream(spark: SparkSession, sf_dir: str, files_per_batch: int = 1) -> DataFrame:
    """The events table as a stream of its files."""
    schema = spark.read.parquet(f"{sf_dir}/events.parquet").schema
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_batch).option("pathGlobFilter", "*.parquet").parquet(f"{sf_dir}/events.parquet*")


def _timed(events: DataFrame) -> tuple[DataFrame, Callable[[str], Column]]:
    """The events with ``ts`` as an instant, which watermarks need, and the way back. A wall-clock time counts as UTC, so that
    windows do not depend on the session's time zone."""
    out = events.withColumn("event_hour", F.hour("ts"))
    if not isinstance(events.schema["ts"].dataType, T.TimestampNTZType):
        return out, F.col
    zero = "TIMESTAMP_NTZ'1970-01-01 00:00:00'"
    return out.withColumn("ts", F.timestamp_micros(F.expr(f"timestampdiff(MICROSECOND, {zero}, ts)"))), lambda c: F.timestamp_add("MICROSECOND", F.unix_micros(c), F.expr(zero))


def daily_counts(events: DataFrame, late: str = "2 days") -> DataFrame:
    """Per user and day in tumbling windows; rows later than the watermark are dropped, repeated events counted once."""
    timed, clock = _timed(events)
    once = timed.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])
    counts = [F.sum(F.when(F.col("event_type") == t, 1).otherwise(0)).alias(t) for t in wl.EVENT_TYPES]
    days = once.groupBy(F.window("ts", "1 day").alias("w"), "user_id").agg(*counts, F.min("event_hour").alias("first_hour"), F.sum(wl.cents("value")).alias("value"))
    return days.select("user_id", clock("w.start").alias("day"), *wl.EVENT_TYPES, "first_hour", "value")


def sessions(events: DataFrame, gap: str = "30 minutes", late: str = "2 days") -> DataFrame:
    """Session windows per user."""
    timed, clock = _timed(events)
    found = timed.withWatermark("ts", late).groupBy(F.session_window("ts", gap).alias("s"), "user_id").agg(F.count("*").alias("events"), F.sum(wl.cents("value")).alias("value"))
    return found.select("user_id", clock("s.start").alias("start"), clock("s.end").alias("end"), "events", "value")


def sliding(events: DataFrame, length: str = "1 day", step: str = "6 hours", late: str = "2 days") -> DataFrame:
    """Sliding windows by type of event."""
    timed, clock = _timed(events)
    found = timed.withWatermark("ts", late).groupBy(F.window("ts", length, step).alias("w"), "event_type").agg(F.count("*").alias("events"))
    return found.select(clock("w.start").alias("start"), "event_type", "events")


def rescore(patterns: DataFrame, features: Sequence[str], sink):
    """A foreachBatch function that recounts fixed patterns on every batch of encoded cases and hands them to ``sink``."""
    from ..operators.report import explain

    def each(batch: DataFrame, batch_id: int) -> None:
        sink(explain(batch, patterns, features).withColumn("batch", F.lit(batch_id)))

    return each


def drain(stream: DataFrame, keys: Sequence[str] | None = None) -> DataFrame:
    """Run a stream until its input is used up; its result as a table. Every batch's rows go to a folder of its own in the
    shared folder, so nothing gathers in the driver and a batch that is run again replaces itself. Without ``keys``
    rows are final when they come (append); with them a later batch's row replaces an earlier one's (update)."""
    spark, place = stream.sparkSession, scratch.path(stream.sparkSession, "stream")

    def keep(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{place}/rows/{_BATCH}={number}")

    mode = "update" if keys else "append"
    run = stream.writeStream.foreachBatch(keep).outputMode(mode).trigger(availableNow=True).option("checkpointLocation", f"{place}/state").start()
    run.awaitTermination()
    if not run.recentProgress and run.lastProgress is None:
        return spark.createDataFrame([], stream.schema)
    rows = spark.read.schema(T.StructType([*stream.schema.fields, T.StructField(_BATCH, T.LongType())])).parquet(f"{place}/rows")
    if not keys:
        return rows.drop(_BATCH)
    rest = [c for c in stream.columns if c not in keys]
    last = rows.groupBy(*keys).agg(F.max_by(F.struct(*rest), _BATCH).alias("last"))
    return last.select(*[c if c in keys else F.col(f"last.{c}").alias(c) for c in stream.columns])


def drained_cells(spark: SparkSession, sf_dir: str, features: Sequence[str]) -> DataFrame:
    """The stream's user-days, encoded and compacted to (features, u, w)."""
    days = event_stream(spark, sf_dir)
    counts = [F.sum(F.when(F.col("event_type") == t, 1).otherwise(0)).alias(t) for t in wl.EVENT_TYPES]
    grouped = days.groupBy("user_id", F.window("ts", "1 day").alias("w")).agg(*counts, F.min(F.hour("ts")).alias("first_hour"), F.sum(wl.cents("value")).alias("value"))
    table = drain(grouped, ["user_id", "w"]).select("user_id", F.col("w.start").alias("day"), *wl.EVENT_TYPES, "first_hour", "value")
    return wl.event_encoded(table).groupBy(*features, "u").agg(F.count("*").alias("w"))


def drained_windows(spark: SparkSession, sf_dir: str, length: str) -> DataFrame:
    events = event_stream(spark, sf_dir)
    grouped = events.groupBy(F.window("ts", length).alias("w"), "event_type").agg(F.count("*").alias("events"), F.sum(wl.cents("value")).alias("cents"))
    return drain(grouped, ["w", "event_type"]).select(F.col("w.start").alias("window_start"), "event_type", "events", F.round(F.col("cents").cast("double") / 100, 2).alias("value"))
