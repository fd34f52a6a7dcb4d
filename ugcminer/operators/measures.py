"""Accuracy and cost measures, all as grouped aggregates."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def ratio(a: Column, b: Column) -> Column:
    return F.when(b != 0, a / b).otherwise(F.lit(0.0))


def binary_f1(df: DataFrame, label: str = "label", pred: str = "predicted", by: Sequence[str] = ()) -> DataFrame:
    """tp, fp, fn, precision, recall, f1 and accuracy of the positive class; ratios over nothing are 0."""
    yes, said = F.col(label) == 1, F.col(pred) == 1
    c = df.groupBy(*by).agg(F.count_if(yes & said).alias("tp"), F.count_if(~yes & said).alias("fp"), F.count_if(yes & ~said).alias("fn"), F.count(F.lit(1)).alias("n"))
    tp, fp, fn = F.col("tp"), F.col("fp"), F.col("fn")
    return c.withColumns({"precision": ratio(tp, tp + fp), "recall": ratio(tp, tp + fn), "f1": ratio(2 * tp, 2 * tp + fp + fn), "accuracy": ratio(F.col("n") - fp - fn, F.col("n"))})


def page_accuracy(detected: DataFrame, truth: DataFrame, page: str = "page_id", key: str = "key") -> DataFrame:
    """Per page with truth: the largest share of its comments found in one section, ``acc``; 0 where nothing is found.

    ``detected``: page, section_id, key; ``truth``: page, key. A key counts once in a section.
    """
    t = truth.select(page, key).distinct()
    hits = detected.select(page, "section_id", key).distinct().join(t, [page, key]).groupBy(page, "section_id").agg(F.count(F.lit(1)).alias("hit")).groupBy(page).agg(F.max("hit").alias("hit"))
    total = t.groupBy(page).agg(F.count(F.lit(1)).alias("truth"))
    return total.join(hits, page, "left").select(page, "truth", F.coalesce("hit", F.lit(0)).alias("hit")).withColumn("acc", F.col("hit") / F.col("truth"))


def page_prf(detected: DataFrame, truth: DataFrame, pages: DataFrame | None = None, page: str = "page_id", key: str = "key", empty: str = "one") -> DataFrame:
    """Per page recall, precision and f1 of the detected comments.

    Nothing found of nothing scores 1 (``empty='one'``), 0 (``zero``) or leaves the page out (``skip``); only one side
    empty scores 0. ``pages`` adds pages that neither side names.
    """
    d = detected.select(page, key).distinct().withColumn("d", F.lit(1))
    t = truth.select(page, key).distinct().withColumn("t", F.lit(1))
    both = d.join(t, [page, key], "full")
    c = both.groupBy(page).agg(F.count("d").alias("detected"), F.count("t").alias("truth"), F.count_if(F.col("d").isNotNull() & F.col("t").isNotNull()).alias("correct"))
    if pages is not None:
        c = pages.select(page).distinct().join(c, page, "left").na.fill(0, ["detected", "truth", "correct"])
    none = (F.col("detected") == 0) & (F.col("truth") == 0)
    if empty == "skip":
        c = c.filter(~none)
    blank = F.lit(1.0 if empty == "one" else 0.0)
    r, p = F.when(none, blank).otherwise(ratio(F.col("correct"), F.col("truth"))), F.when(none, blank).otherwise(ratio(F.col("correct"), F.col("detected")))
    return c.withColumns({"recall": r, "precision": p}).withColumn("f1", ratio(2 * F.col("recall") * F.col("precision"), F.col("recall") + F.col("precision")))


def mean_scores(per_page: DataFrame, by: Sequence[str] = ()) -> DataFrame:
    return per_page.groupBy(*by).agg(F.count(F.lit(1)).alias("pages"), *(F.avg(c).alias(c) for c in ("recall", "precision", "f1")))


def visit_table(scored: DataFrame, by: str = "max_visits") -> DataFrame:
    """f1 and recall by number of visits: ``scored`` is :func:`page_prf` output with a ``by`` column."""
    return scored.groupBy(by).agg(F.avg("f1").alias("f1"), F.avg("recall").alias("recall"), F.count(F.lit(1)).alias("pages")).orderBy(by)


def miss_causes(misses: DataFrame, cause: str = "cause") -> DataFrame:
    """Missed pages by cause and each cause's share of all misses."""
    c = misses.groupBy(cause).agg(F.count(F.lit(1)).alias("pages"))
    return c.withColumn("share", F.col("pages") / F.sum("pages").over(Window.partitionBy()))


def crawl_volume(visits: DataFrame, page: str = "page_id", host: str = "host", category: str = "category", ts: str = "visit_ts", exact: bool = True) -> DataFrame:
    """Pages, sites, categories and days of a crawl; distinct counts by sketch with ``exact=False``."""
    n = F.countDistinct if exact else F.approx_count_distinct
    return visits.agg(n(F.col(page)).alias("pages"), n(F.col(host)).alias("sites"), n(F.col(category)).alias("categories"), n(F.to_date(ts)).alias("days"))


def click_cost(candidates: DataFrame, page: str = "page_id", clicked: str = "clicked", fruitful: str = "fruitful") -> DataFrame:
    """Clicks per page, unfruitful clicks, and clicks saved against clicking everything."""
    per = candidates.groupBy(page).agg(F.count(F.lit(1)).alias("n"), F.count_if(F.col(clicked)).alias("c"), F.count_if(F.col(clicked) & ~F.col(fruitful)).alias("u"))
    s = per.agg(F.count(F.lit(1)).alias("pages"), F.sum("n").alias("clickable"), F.sum("c").alias("clicks"), F.sum("u").alias("unfruitful"))
    return s.withColumns({"clicks_per_page": ratio(F.col("clicks"), F.col("pages")), "saved": 1 - ratio(F.col("clicks"), F.col("clickable"))})


def queue_stats(visits: DataFrame, start: str = "enqueue_s", end: str = "visit_s", service: str = "service_s") -> DataFrame:
    """Mean wait, arrival rate, utilisation, mean queue length by Little's law and by integrating the queue over time."""
    span = F.max(F.col(end)) - F.min(F.col(start))
    s = visits.agg(F.count(F.lit(1)).alias("n"), F.avg(F.col(end) - F.col(start)).alias("mean_wait"), span.alias("span"), F.sum(F.col(end) - F.col(start)).alias("area"), F.sum(service).alias("busy"))
    return s.select("n", "mean_wait", ratio(F.col("n"), F.col("span")).alias("rate"), F.least(F.lit(1.0), ratio(F.col("busy"), F.col("span"))).alias("utilisation"), (ratio(F.col("n"), F.col("span")) * F.col("mean_wait")).alias("little_length"), ratio(F.col("area"), F.col("span")).alias("mean_length"))


def fragmentation(detected: DataFrame, truth: DataFrame, page: str = "page_id", key: str = "key") -> DataFrame:
    """Per page with truth: how many disjoint sections its comments are spread over (0: none found)."""
    t = truth.select(page, key).distinct()
    first = Window.partitionBy(page, key).orderBy("section_id")
    hits = detected.join(t, [page, key], "left_semi").withColumn("k", F.row_number().over(first)).filter("k = 1").groupBy(page).agg(F.countDistinct("section_id").alias("sections"))
    return t.select(page).distinct().join(hits, page, "left").na.fill(0, ["sections"])
