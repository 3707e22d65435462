"""Rules over streams: windowed caps, duplicates of replayed events, and a dependency watched key by key."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def event_stream(spark, path: str, schema, per_trigger: int | None = None) -> DataFrame:
    """Files of a folder as a stream, with time as a zoned timestamp (watermarks take no other)."""
    reader = spark.readStream.schema(schema)
    if per_trigger:
        reader = reader.option("maxFilesPerTrigger", per_trigger)
    return reader.parquet(path).withColumn("ts", F.col("ts").cast("timestamp"))


def hourly_mean(events: DataFrame, width: str = "1 hour", slide: str | None = None, late: str = "2 hours") -> DataFrame:
    """(hour, n, total): counts and exact sums per window; events later than the watermark are dropped where state is cleared."""
    w = F.window("ts", width, slide) if slide else F.window("ts", width)
    if events.isStreaming:
        events = events.withWatermark("ts", late)
    return events.groupBy(w.alias("w")).agg(F.count("value").alias("n"), F.sum(F.col("value").cast("decimal(18,6)")).alias("total")).select(F.col("w.start").alias("hour"), "n", "total")


def sessions(events: DataFrame, gap: str = "30 minutes", late: str = "2 hours") -> DataFrame:
    if events.isStreaming:
        events = events.withWatermark("ts", late)
    return events.groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.count(F.lit(1)).alias("n")).select("user_id", F.col("w.start").alias("began"), "n")


def without_replays(events: DataFrame, late: str = "2 hours") -> DataFrame:
    """An event id counts once within the watermark."""
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"]) if events.isStreaming else events.dropDuplicates(["event_id"])


def dependency_conflicts(rows: DataFrame, lhs: str, rhs: str, keep_for: str | None = None) -> DataFrame:
    """(lhs, first, other): emits each value of rhs that differs from the first seen for its lhs. State is one
    value per key; with ``keep_for`` (a duration, processing time) keys that stay silent are forgotten."""
    from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

    ms = int(pd.Timedelta(keep_for).total_seconds() * 1000) if keep_for else 0

    def run(key, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            return
        first = state.get[0] if state.exists else None
        for f in frames:
            for v in f[rhs].dropna():
                if first is None:
                    first = v
                elif v != first:
                    yield pd.DataFrame({"lhs": [str(key[0])], "first": [first], "other": [v]})
        if first is not None:
            state.update((first,))
        if ms:
            state.setTimeoutDuration(ms)

    timeout = GroupStateTimeout.ProcessingTimeTimeout if ms else GroupStateTimeout.NoTimeout
    named = rows.select(F.col(lhs).cast("string").alias(lhs), F.col(rhs).cast("string").alias(rhs))
    return named.groupBy(lhs).applyInPandasWithState(run, "lhs string, first string, other string", "first string", "update", timeout)
