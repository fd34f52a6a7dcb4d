"""Replay of an article feed as a stream: a Python data source, and a directory of files."""

from __future__ import annotations

import json
from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceStreamReader, InputPartition

SCHEMA = "page_id bigint, url string, host string, category string, arrival_s double"


class FeedReplay(DataSource):
    """``spark.readStream.format("feed_replay").option("items", json).option("per_batch", n)``: items in the given order."""

    @classmethod
    def name(cls) -> str:
        return "feed_replay"

    def schema(self) -> str:
        return SCHEMA

    def streamReader(self, schema) -> "FeedReader":
        return FeedReader(self.options)


class FeedReader(DataSourceStreamReader):
    def __init__(self, options: dict):
        self.items = [tuple(x) for x in json.loads(options["items"])]
        self.step, self.at = int(options.get("per_batch", "10")), 0

    def initialOffset(self) -> dict:
        return {"at": 0}

    def latestOffset(self) -> dict:
        self.at = min(len(self.items), self.at + self.step)
        return {"at": self.at}

    def partitions(self, start: dict, end: dict) -> list[InputPartition]:
        return [InputPartition((start["at"], end["at"]))]

    def read(self, partition: InputPartition) -> Iterator[tuple]:
        lo, hi = partition.value
        yield from self.items[lo:hi]

    def commit(self, end: dict) -> None:
        pass


def replay_items(feed: DataFrame) -> str:
    """A small feed as the option that :class:`FeedReplay` takes; for tests and demonstrations, as it is collected."""
    rows = feed.select("page_id", "url", "host", "category", "arrival_s").orderBy("arrival_s", "page_id").collect()
    return json.dumps([list(r) for r in rows])


def write_replay(feed: DataFrame, path: str, files: int = 4) -> None:
    """A feed as ``files`` parquet files in order of arrival, for a file stream."""
    feed.withColumn("ts", F.timestamp_micros((F.col("arrival_s") * 1e6).cast("long"))).repartitionByRange(files, "arrival_s").sortWithinPartitions("arrival_s").write.mode("overwrite").parquet(path)


def read_replay(spark: SparkSession, path: str, files_per_batch: int = 1) -> DataFrame:
    schema = spark.read.parquet(path).schema
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_batch).option("latestFirst", "false").parquet(path)
