"""Readers and writers."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ugcminer.plans.runtime import load as load_table

#: Columns that the library reads of each table.
SCHEMAS = {
    "pages": {"page_id": "bigint", "url": "string", "html": "string"},
    "conversations": {"conv_id": "bigint", "turn": "bigint", "role": "string", "text": "string"},
    "events": {"event_id": "bigint", "user_id": "bigint", "event_type": "string", "value": "double", "props": "string"},
    "documents": {"doc_id": "bigint", "text": "string", "lang": "string", "source": "string"},
}


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A table, after a check of the columns that are needed."""
    df = load_table(spark, sf_dir, name)
    have = dict(df.dtypes)
    wrong = {c: have.get(c) for c, t in SCHEMAS.get(name, {}).items() if have.get(c) != t}
    if wrong:
        raise ValueError(f"{name}: columns missing or of another type: {wrong}")
    return df


def read_html_dir(spark: SparkSession, path: str, charset: str = "UTF-8") -> DataFrame:
    """url (the file's path) and html of every file below ``path``."""
    b = spark.read.format("binaryFile").option("recursiveFileLookup", "true").load(path)
    return b.select(F.col("path").alias("url"), F.decode("content", charset).alias("html"))


def read_feed(spark: SparkSession, path: str, row_tag: str = "item") -> DataFrame:
    """Items of XML feeds: title, link, category, published; malformed items come with ``_corrupt_record`` set."""
    schema = "title string, link string, category string, pubDate string, _corrupt_record string"
    x = spark.read.format("xml").option("rowTag", row_tag).option("mode", "PERMISSIVE").schema(schema).load(path)
    return x.select("title", F.col("link").alias("url"), "category", F.col("pubDate").alias("published"), "_corrupt_record")


def write(df: DataFrame, path: str, fmt: str = "parquet", partition: str | None = None, mode: str = "overwrite") -> None:
    """Export as parquet, orc, json or csv, in one directory for each value of ``partition``."""
    w = df.write.mode(mode).format(fmt)
    if fmt == "csv":
        w = w.option("header", "true").option("escape", '"')
    if fmt in ("parquet", "orc"):
        w = w.option("compression", "zstd")
    (w.partitionBy(partition) if partition else w).save(path)


def save_bucketed(df: DataFrame, table: str, by: str, buckets: int) -> None:
    """A table in buckets of ``by``, so that later joins on it need no exchange."""
    df.write.mode("overwrite").bucketBy(buckets, by).sortBy(by).saveAsTable(table)


def redact(df: DataFrame, column: str) -> DataFrame:
    """Mail addresses and long digit runs blanked; a hook for sinks, as comments hold personal data."""
    return df.withColumn(column, F.regexp_replace(F.regexp_replace(column, "[\\w.+-]+@[\\w-]+\\.[\\w.]+", "[mail]"), "\\+?\\d[\\d ()/-]{6,}\\d", "[number]"))
