"""The event hierarchy in windows, for batch tables and for streams alike."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def hourly(events: DataFrame, watermark: str | None = None) -> DataFrame:
    """Events of each user and hour; with a watermark, later ones are dropped and counted by Spark."""
    rows = events.withWatermark("ts", watermark) if watermark else events
    return rows.groupBy("user_id", F.window("ts", "1 hour").alias("w")).agg(F.count("*").alias("events")).select("user_id", F.col("w.start").alias("hour_start"), "events")


def sliding(events: DataFrame, watermark: str | None = None) -> DataFrame:
    """Two-hour windows that begin every hour."""
    rows = events.withWatermark("ts", watermark) if watermark else events
    return rows.groupBy("user_id", F.window("ts", "2 hours", "1 hour").alias("w")).agg(F.count("*").alias("events")).select("user_id", F.col("w.start").alias("start"), "events")


def sessions(events: DataFrame, gap: str = "30 minutes", watermark: str | None = None) -> DataFrame:
    """Sessions of each user, ended by a gap: a level of the tree below the user."""
    rows = events.withWatermark("ts", watermark) if watermark else events
    return rows.groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.count("*").alias("events")).select("user_id", F.col("w.start").alias("start"), F.col("w.end").alias("stop"), "events")


def deduplicated(events: DataFrame, watermark: str = "1 day") -> DataFrame:
    """One event of each id within the watermark."""
    return events.withWatermark("ts", watermark).dropDuplicatesWithinWatermark(["event_id"])


def with_users(events: DataFrame, users: DataFrame, key: str = "user_id", most: int = 100_000) -> DataFrame:
    """Stream-static join; the static side is broadcast only up to most rows."""
    side = F.broadcast(users) if users.limit(most + 1).count() <= most else users
    return events.join(side, key, "left")
