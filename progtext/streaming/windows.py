"""Event-time operators over the event table, with the event type as the word. They run on batches and streams alike."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def timed(events: DataFrame) -> DataFrame:
    return events.withColumn("ts", F.col("ts").cast("timestamp"))


def tumbling(events: DataFrame, size: str = "1 hour", late: str | None = None) -> DataFrame:
    df = events.withWatermark("ts", late) if late else events
    return df.groupBy(F.window("ts", size).alias("w"), F.col("event_type").alias("word")).agg(F.count("*").alias("freq")).select(F.col("w.start").alias("start"), "word", "freq")


def sliding(events: DataFrame, size: str = "1 hour", step: str = "15 minutes", late: str | None = None) -> DataFrame:
    df = events.withWatermark("ts", late) if late else events
    return df.groupBy(F.window("ts", size, step).alias("w"), F.col("event_type").alias("word")).agg(F.count("*").alias("freq")).select(F.col("w.start").alias("start"), "word", "freq")


def sessions(events: DataFrame, gap: str = "30 minutes", late: str | None = None) -> DataFrame:
    df = events.withWatermark("ts", late) if late else events
    return df.groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("events")).select(F.col("w.start").alias("start"), "user_id", "events")


def without_repeats(events: DataFrame, late: str = "1 hour") -> DataFrame:
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def within(first: DataFrame, then: DataFrame, key: str = "user_id", seconds: int = 3600) -> DataFrame:
    """Pairs of a first and a later event of one key in at most so many seconds (stream-stream interval join)."""
    a = first.select(F.col(key).alias("k"), F.col("ts").alias("t0"), F.col("event_id").alias("first_id"))
    b = then.select(F.col(key).alias("k2"), F.col("ts").alias("t1"), F.col("event_id").alias("then_id"))
    reach = F.col("t0") + F.expr(f"INTERVAL {seconds} SECONDS")
    return a.join(b, (F.col("k") == F.col("k2")) & (F.col("t1") >= F.col("t0")) & (F.col("t1") <= reach)).select(F.col("k").alias(key), "first_id", "then_id", "t0", "t1")
