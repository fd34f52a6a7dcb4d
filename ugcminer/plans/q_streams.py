"""Queries that run a stream over what is there (available now) and return what it has written."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ugcminer.plans.entry import registrar
from ugcminer.plans.q_events import QUERIES as EVENTS
from ugcminer.plans.q_general import QUERIES as GENERAL
from ugcminer.plans.runtime import scratch_root
from ugcminer.sources import feed as feed_source
from ugcminer.sources import fixtures as fx
from ugcminer.sources.tables import load
from ugcminer.streaming import sinks, windows

QUERIES, query = registrar()


def _events_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    schema = load(spark, sf_dir, "events").schema
    s = spark.readStream.schema(schema).parquet(f"{sf_dir}/events.parquet*")
    return s.withColumn("ts", F.col("ts").cast("timestamp"))


def _complete(stream: DataFrame) -> DataFrame:
    """The result of an aggregating stream: as many rows as it has groups, kept by the driver's memory sink."""
    name = f"stream_{uuid.uuid4().hex}"
    q = stream.writeStream.format("memory").queryName(name).outputMode("complete").option("checkpointLocation", f"{scratch_root(stream.sparkSession)}/{name}").trigger(availableNow=True).start()
    q.awaitTermination()
    return stream.sparkSession.table(name)


@query(GENERAL["tumbling_counts"][1])
def stream_tumbling_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _complete(windows.tumbling_counts(_events_stream(spark, sf_dir), "event_type"))


@query(GENERAL["sliding_counts"][1])
def stream_sliding_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _complete(windows.sliding_counts(_events_stream(spark, sf_dir), "event_type"))


@query(EVENTS["deduplicated_feed"][1].replace("min(page_id) AS page_id", "u AS canonical_url"))
def stream_deduplicated_feed(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Addresses of the feed, repeated announcements dropped within the watermark; rows written by an idempotent sink."""
    at = f"{scratch_root(spark)}/feed-{uuid.uuid4().hex}"
    feed_source.write_replay(fx.article_feed(spark, sf_dir), f"{at}/in", 3)
    once = windows.dedup_feed(feed_source.read_replay(spark, f"{at}/in"), late="60 days")
    sinks.stream_comments(once.select("canonical_url"), f"{at}/out", f"{at}/checkpoint", keys=("canonical_url",)).awaitTermination()
    return spark.read.parquet(f"{at}/out").select(F.when(F.col("canonical_url").contains("?"), F.col("canonical_url")).otherwise(F.concat("canonical_url", F.lit("?"))).alias("canonical_url"))
