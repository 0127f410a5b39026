"""Windowed edge sets over a stream of events, and their batch twins.

The same functions take a batch or a stream; event time must be a timestamp
with zone, as watermarks ask for."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

LATENESS = "1 day"


def events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return timed(spark.read.parquet(f"{sf_dir}/events.parquet"))


def timed(df: DataFrame) -> DataFrame:
    """(event_id, user_id, event_type, k, at) with the time as a timestamp."""
    return df.select("event_id", "user_id", "event_type", F.get_json_object("props", "$.k").try_cast("long").alias("k"), F.col("ts").cast("timestamp").alias("at"))


def tumbling(df: DataFrame, width: str = "1 day") -> DataFrame:
    own = df.groupBy(F.window("at", width), "user_id").agg(F.count("*").alias("n"))
    return own.select(F.unix_seconds("window.start").alias("start"), "user_id", "n")


def sliding(df: DataFrame, width: str = "1 day", step: str = "6 hours") -> DataFrame:
    own = df.groupBy(F.window("at", width, step), "event_type").agg(F.count("*").alias("n"))
    return own.select(F.unix_seconds("window.start").alias("start"), "event_type", "n")


def sessions(df: DataFrame, gap: str = "2 hours") -> DataFrame:
    own = df.groupBy(F.session_window("at", gap), "user_id").agg(F.count("*").alias("n"))
    return own.select(F.unix_micros("session_window.start").alias("start"), "user_id", "n")


def interval_join(left: DataFrame, right: DataFrame, seconds: int = 3600) -> DataFrame:
    """Events of one user within an interval: (a, b). Either side may be a
    stream with its watermark."""
    a = left.select(F.col("event_id").alias("a"), F.col("user_id").alias("user"), F.col("at").alias("a_at"))
    b = right.select(F.col("event_id").alias("b"), F.col("user_id"), F.col("at").alias("b_at"))
    within = (F.col("user") == F.col("user_id")) & (F.col("b_at") > F.col("a_at")) & (F.col("b_at") <= F.col("a_at") + F.expr(f"INTERVAL {seconds} SECONDS"))
    return a.join(b, within).select("a", "b")


TWINS: dict[str, tuple[Callable[[SparkSession, str], DataFrame], str]] = {
    "tumbling": (lambda s, d: tumbling(events(s, d)), "SELECT floor(epoch(ts) / 86400)::BIGINT * 86400 AS start, user_id, count(*) AS n FROM events GROUP BY 1, 2"),
    "sliding": (
        lambda s, d: sliding(events(s, d)),
        "SELECT floor(epoch(ts) / 21600)::BIGINT * 21600 - k * 21600 AS start, event_type, count(*) AS n FROM events, (SELECT range AS k FROM range(4)) GROUP BY 1, 2",
    ),
    "session": (
        lambda s, d: sessions(events(s, d)),
        """SELECT min(epoch_us(ts)) AS start, user_id, count(*) AS n FROM (SELECT ts, user_id, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS s FROM (
             SELECT ts, user_id, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 2 HOUR THEN 0 ELSE 1 END AS fresh FROM events)) GROUP BY user_id, s""",
    ),
    "interval_join": (
        lambda s, d: interval_join(events(s, d), events(s, d)),
        "SELECT x.event_id AS a, y.event_id AS b FROM events x JOIN events y ON x.user_id = y.user_id AND y.ts > x.ts AND y.ts <= x.ts + INTERVAL 3600 SECOND",
    ),
}
