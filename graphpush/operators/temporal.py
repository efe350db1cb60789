"""Edges from time: as-of, interval, session and window operators."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def micros(ts: str):
    """Microseconds since 1970 of a zoneless time, whatever the session's zone."""
    return F.expr(f"timestampdiff(MICROSECOND, TIMESTAMP_NTZ'1970-01-01 00:00:00', CAST({ts} AS TIMESTAMP_NTZ))")


def asof(left: DataFrame, right: DataFrame, key: str, ts: str, value: str) -> DataFrame:
    """``left`` with the latest ``value`` of ``right`` at or before ``ts``, by union and one window per key."""
    both = left.withColumn("__v", F.lit(None).cast(right.schema[value].dataType)).withColumn("__side", F.lit(1))
    other = right.select(key, ts, F.col(value).alias("__v"), F.lit(0).alias("__side"))
    w = Window.partitionBy(key).orderBy(ts, "__side").rowsBetween(Window.unboundedPreceding, 0)
    out = both.unionByName(other, allowMissingColumns=True).withColumn("asof_value", F.last("__v", ignorenulls=True).over(w))
    return out.where("__side = 1").drop("__v", "__side")


def asof_purchase(events: DataFrame) -> DataFrame:
    """Views with the value of the user's latest purchase before."""
    views = events.where("event_type <> 'purchase'").select("event_id", "user_id", "ts")
    return asof(views, events.where("event_type = 'purchase'").select("user_id", "ts", "value"), "user_id", "ts", "value")


def co_occurrence(events: DataFrame, seconds: int = 60) -> DataFrame:
    """(a, b, n): users with events within ``seconds`` of each other, by time buckets instead of a cartesian product."""
    e = events.select("user_id", micros("ts").alias("t"))
    width = seconds * 1_000_000
    x = e.select(F.col("user_id").alias("ua"), F.col("t").alias("ta"), F.floor(F.col("t") / width).alias("k"))
    y = e.select(F.col("user_id").alias("ub"), F.col("t").alias("tb"), F.explode(F.array(F.floor(F.col("t") / width), F.floor(F.col("t") / width) + 1)).alias("k"))
    near = x.join(y, "k").where((F.col("ta") >= F.col("tb")) & (F.col("ta") - F.col("tb") <= width) & (F.col("ua") != F.col("ub")))
    return near.groupBy(F.least("ua", "ub").alias("a"), F.greatest("ua", "ub").alias("b")).agg(F.count(F.lit(1)).alias("n"))


def sessions(events: DataFrame, gap: str = "30 minutes") -> DataFrame:
    """(user_id, start, events) of each run of a user's events without a gap."""
    s = events.groupBy("user_id", F.session_window("ts", gap).alias("s")).agg(F.count(F.lit(1)).alias("events"))
    return s.select("user_id", F.col("s.start").alias("start"), "events")


def windowed(events: DataFrame, size: str = "1 day", slide: str | None = None) -> DataFrame:
    """(user_id, event_type, start, n) by tumbling or sliding windows."""
    w = F.window("ts", size, slide) if slide else F.window("ts", size)
    return events.groupBy("user_id", "event_type", w.alias("w")).agg(F.count(F.lit(1)).alias("n")).select("user_id", "event_type", F.col("w.start").alias("start"), "n")


def decayed(events: DataFrame, now: str, half_life_days: float = 7.0) -> DataFrame:
    """(user_id, event_type, w): counts that halve with age."""
    age = F.datediff(F.to_date(F.lit(now)), F.to_date("ts"))
    return events.groupBy("user_id", "event_type").agg(F.sum(F.exp(F.lit(-0.6931471805599453) * age / F.lit(half_life_days))).alias("w"))
