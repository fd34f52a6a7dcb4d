"""Windowed counts and joins; each function takes a batch or a streaming frame."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def watermarked(df: DataFrame, ts: str = "ts", late: str = "2 hours") -> DataFrame:
    """Event time as a timestamp with a watermark; on a batch frame the watermark has no effect."""
    return df.withColumn(ts, F.col(ts).cast("timestamp")).withWatermark(ts, late)


def tumbling_counts(df: DataFrame, by: str, ts: str = "ts", width: str = "1 hour") -> DataFrame:
    g = df.groupBy(F.window(ts, width).alias("w"), by).agg(F.count(F.lit(1)).alias("n"))
    return g.select(F.unix_seconds("w.start").alias("start_s"), by, "n")


def sliding_counts(df: DataFrame, by: str, ts: str = "ts", width: str = "4 hours", step: str = "1 hour") -> DataFrame:
    g = df.groupBy(F.window(ts, width, step).alias("w"), by).agg(F.count(F.lit(1)).alias("n"))
    return g.select(F.unix_seconds("w.start").alias("start_s"), by, "n")


def session_bursts(df: DataFrame, by: str, ts: str = "ts", gap: str = "30 minutes") -> DataFrame:
    """Bursts of commenting: comments less than ``gap`` apart."""
    g = df.groupBy(F.session_window(ts, gap).alias("w"), by).agg(F.count(F.lit(1)).alias("n"))
    return g.select(F.unix_seconds("w.start").alias("start_s"), by, "n")


def dedup_feed(feed: DataFrame, ts: str = "ts", late: str = "2 hours") -> DataFrame:
    """Repeated feed items dropped within the watermark; needs ``canonical_url``."""
    w = watermarked(feed, ts, late)
    return w.dropDuplicatesWithinWatermark(["canonical_url"]) if feed.isStreaming else w.dropDuplicates(["canonical_url"])


def visits_with_outcomes(visits: DataFrame, outcomes: DataFrame, within: str = "1 hour", late: str = "2 hours") -> DataFrame:
    """Interval join: the outcome of a visit arrives at most ``within`` after it. Columns page_id, attempt, visit_ts; outcome_ts."""
    v = watermarked(visits, "visit_ts", late).alias("v")
    o = watermarked(outcomes, "outcome_ts", late).alias("o")
    on = (F.col("v.page_id") == F.col("o.page_id")) & (F.col("v.attempt") == F.col("o.attempt")) & (F.col("o.outcome_ts") >= F.col("v.visit_ts")) & (F.col("o.outcome_ts") <= F.col("v.visit_ts") + F.expr(f"INTERVAL {within}"))
    return v.join(o, on).select("v.page_id", "v.attempt", "v.visit_ts", "o.outcome_ts", "o.outcome")


def with_static(arrivals: DataFrame, static: DataFrame, on: str) -> DataFrame:
    """Stream-static left join, such as pages with what is known of their host."""
    return arrivals.join(static, on, "left")
