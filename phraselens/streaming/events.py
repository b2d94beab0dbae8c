"""Streams over event tables: late rows, duplicates, and joins of two streams."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def timed(stream: DataFrame, column: str = "ts", delay: str = "2 hours") -> DataFrame:
    """The stream with an event time (watermarks need a zoned timestamp) and a watermark."""
    return stream.withColumn("at", F.col(column).cast("timestamp")).withWatermark("at", delay)


def without_duplicates(stream: DataFrame, keys: list[str], delay: str = "2 hours") -> DataFrame:
    """First row of each key within the watermark; state goes when the watermark passes."""
    return timed(stream, delay=delay).dropDuplicatesWithinWatermark(keys)


def counts_by_hour(stream: DataFrame, key: str = "event_type") -> DataFrame:
    """Counts per hour, said once each hour is over; rows later than the watermark are dropped."""
    return timed(stream).groupBy(F.window("at", "1 hour").alias("w"), key).agg(F.count("*").alias("n"))


def clicks_with_purchases(clicks: DataFrame, purchases: DataFrame, within: str = "1 hour", delay: str = "2 hours") -> DataFrame:
    """Pairs of a user's click and a purchase no longer than ``within`` after it; both sides'
    state is bounded by the watermarks and the interval."""
    left = timed(clicks, delay=delay).select("user_id", F.col("event_id").alias("click"), F.col("at").alias("click_at"))
    right = timed(purchases, delay=delay).select(F.col("user_id").alias("buyer"), F.col("event_id").alias("purchase"), F.col("at").alias("purchase_at"))
    return left.join(right, F.expr(f"user_id = buyer and purchase_at >= click_at and purchase_at <= click_at + interval {within}")).select("click", "purchase")
