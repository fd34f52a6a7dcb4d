"""Stratified audit samples with exact quotas, and hash-ordered deterministic samples."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def quotas(counts: DataFrame, day: str, stratum: str, per_day: int) -> DataFrame:
    """Largest remainders: each day's quota dealt out over its strata in proportion; ties by name of the stratum.

    A day with fewer rows than its quota gives all of them. One row a (day, stratum).
    """
    d = Window.partitionBy(day)
    total = F.sum("n").over(d)
    want = F.least(F.lit(per_day), total)
    q = counts.withColumns({"__exact": want * F.col("n") / total, "__want": want}).withColumn("__base", F.floor("__exact"))
    q = q.withColumn("__left", F.col("__want") - F.sum("__base").over(d))
    rank = F.row_number().over(d.orderBy(F.desc(F.col("__exact") - F.col("__base")), stratum))
    return q.withColumn("quota", (F.col("__base") + (rank <= F.col("__left")).cast("long")).cast("long")).select(day, stratum, "n", "quota")


def stratified_daily(df: DataFrame, key: str, day: str, stratum: str, per_day: int = 100) -> DataFrame:
    """``df`` rows of the audit: per day ``per_day`` rows, proportional over the strata, in digest order of ``key``."""
    q = quotas(df.groupBy(day, stratum).agg(F.count(F.lit(1)).alias("n")), day, stratum, per_day).drop("n")
    order = Window.partitionBy(day, stratum).orderBy(F.md5(F.col(key).cast("string")), key)
    return df.withColumn("__k", F.row_number().over(order)).join(q, [day, stratum]).filter(F.col("__k") <= F.col("quota")).drop("__k", "quota")


def digest_sample(df: DataFrame, key: str, share: float, salt: str = "") -> DataFrame:
    """The same rows each time, whatever the partitioning: those whose digest falls into the first ``share``."""
    u = F.conv(F.substring(F.md5(F.concat(F.lit(salt), F.col(key).cast("string"))), 1, 8), 16, 10).cast("double") / float(1 << 32)
    return df.filter(u < share)


def stratified_share(df: DataFrame, column: str, shares: dict, seed: int = 1) -> DataFrame:
    return df.sampleBy(column, shares, seed)


def dedup_urls(df: DataFrame, url: str, order: Sequence[str]) -> DataFrame:
    """One row for each canonical URL, the first in ``order``: a partial aggregate, so repeated URLs never meet in one task."""
    from ugcminer.functions.urls import canonical

    cols = [c for c in df.columns]
    first = F.min_by(F.struct(*cols), F.struct(*order)).alias("__row")
    return df.groupBy(canonical(F.col(url)).alias("canonical_url")).agg(first).select("canonical_url", "__row.*")
