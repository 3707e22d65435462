"""Joins over time that Spark has no operator for."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def asof_join(left: DataFrame, right: DataFrame, key: str, time: str, values: list[str]) -> DataFrame:
    """Each left row with the last right row of its key at or before its time (null without one). One sort by
    (key, time) of both sides together; right rows of equal time count by their largest values."""
    right = right.groupBy(key, time).agg(F.max(F.struct(*values)).alias("_r"))
    a = left.withColumn("_r", F.lit(None).cast(right.schema["_r"].dataType)).withColumn("_left", F.lit(1))
    both = a.unionByName(right.withColumn("_left", F.lit(0)), allowMissingColumns=True)
    last = F.last("_r", ignorenulls=True).over(Window.partitionBy(key).orderBy(time, "_left").rowsBetween(Window.unboundedPreceding, 0))
    return both.withColumn("_r", last).filter("_left = 1").select(*left.columns, *(F.col("_r")[v].alias(f"last_{v}") for v in values))


def session_starts(rows: DataFrame, key: str, time: str, seconds: int) -> DataFrame:
    """Rows with the number of their session: a new one starts after a gap of ``seconds`` or more."""
    order = Window.partitionBy(key).orderBy(time)
    gap = F.col(time).cast("timestamp").cast("double") - F.lag(F.col(time).cast("timestamp").cast("double")).over(order)
    return rows.withColumn("_new", F.coalesce((gap >= seconds).cast("int"), F.lit(1))).withColumn("session", F.sum("_new").over(order.rangeBetween(Window.unboundedPreceding, 0))).drop("_new")
