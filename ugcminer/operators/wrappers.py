"""Learned site wrappers: what loaded and held comments on a host before is tried first there."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def learn(results: DataFrame, min_support: int = 3, min_share: float = 0.8, host: str = "host", rule: str = "invariant_path") -> DataFrame:
    """(host, rule, support, share): the most frequent rule of each host, if it is frequent and sure enough.

    ``results`` has a row for each confirmed section with its host and rule (such as the path from invariant to record).
    """
    c = results.groupBy(host, rule).agg(F.count(F.lit(1)).alias("support"))
    c = c.withColumn("share", F.col("support") / F.sum("support").over(Window.partitionBy(host)))
    best = Window.partitionBy(host).orderBy(F.desc("support"), rule)
    c = c.withColumn("__k", F.row_number().over(best)).filter((F.col("__k") == 1) & (F.col("support") >= min_support) & (F.col("share") >= min_share))
    return c.select(host, rule, "support", "share")


def apply(sections: DataFrame, rules: DataFrame, host: str = "host", rule: str = "invariant_path") -> DataFrame:
    """``sections`` and ``by_wrapper``: true where the host's rule holds, false where it fails, null where the host has none.

    Sections with null go to the classifier, as do all of a host whose rule no longer matches any section.
    """
    r = rules.select(host, F.col(rule).alias("__rule"))
    alive = sections.join(r, host).filter(F.col(rule) == F.col("__rule")).select(host, "__rule").distinct()
    return sections.join(alive, host, "left").withColumn("by_wrapper", F.col(rule) == F.col("__rule")).drop("__rule")


def detect(sections: DataFrame, rules: DataFrame, scored: DataFrame, threshold: float = 0.5, keys: tuple[str, ...] = ("page_id", "section_id"), host: str = "host", rule: str = "invariant_path") -> DataFrame:
    """``sections`` taken for comments: by their host's wrapper where it works, else by the ``probability`` in ``scored``."""
    j = apply(sections, rules, host, rule).join(scored.select(*keys, "probability"), list(keys), "left")
    return j.filter(F.coalesce("by_wrapper", F.col("probability") >= threshold, F.lit(False)))
