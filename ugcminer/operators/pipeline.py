"""The three steps in sequence: entry points, record extraction on the result pages, comment sections."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ugcminer.operators.classify import ElementClassifier, fold_of
from ugcminer.operators.dom import clickables
from ugcminer.operators.records import Extraction, extract_sections


@dataclass(frozen=True)
class Crawl:
    """Settings of a crawl. ``max_clicks`` is the politeness budget of a page; ``first_success`` keeps only the best section."""

    entry_threshold: float = 0.5
    section_threshold: float = 0.5
    max_clicks: int | None = None
    first_success: bool = True
    extraction: Extraction = field(default_factory=Extraction)


def discover_entry_points(elements: DataFrame, model: ElementClassifier, threshold: float = 0.5, max_clicks: int | None = None, page: str = "page_id", node: str = "node") -> DataFrame:
    """Elements to click, best first (``click`` from 1): those that score at least ``threshold``, at most ``max_clicks`` a page."""
    w = Window.partitionBy(page).orderBy(F.desc("probability"), node)
    c = model.score(elements).filter(F.col("probability") >= threshold).withColumn("click", F.row_number().over(w))
    return c if max_clicks is None else c.filter(F.col("click") <= max_clicks)


def exhaustive(pages: DataFrame, page: str = "page_id") -> DataFrame:
    """Baseline: every clickable element is clicked, in page order."""
    c = clickables(pages, (page,))
    return c.withColumn("click", F.row_number().over(Window.partitionBy(page).orderBy("node")))


def scroll_responses(pages: DataFrame, page: str = "page_id") -> DataFrame:
    """Scrolling to the end loads what it loads on the page itself; nothing is classified."""
    return pages.select(F.col(page), F.lit(None).cast("int").alias("node"), F.col(page).alias("result_page_id"), F.lit("scroll").alias("trigger"), F.lit("inline").alias("effect"))


def result_pages(candidates: DataFrame, responses: DataFrame, pages: DataFrame, page: str = "page_id", node: str = "node") -> DataFrame:
    """Result page of each click: page, node, result_page_id, effect, html; clicks without a response drop out.

    ``responses``: page, node, result_page_id, effect (inline, modal or new_page). Ids are joined first, pages last.
    """
    clicks = candidates.select(page, node).join(responses, [page, node])
    html = pages.select(F.col(page).alias("result_page_id"), "html")
    return clicks.join(html, "result_page_id")


def detect_comment_sections(sections: DataFrame, model: ElementClassifier, threshold: float = 0.5, first_success: bool = False, page: str = "page_id") -> DataFrame:
    """Sections that the model takes for comments; with ``first_success`` only the likeliest of each page."""
    s = model.score(sections).filter(F.col("probability") >= threshold)
    if not first_success:
        return s
    w = Window.partitionBy(page).orderBy(F.desc("probability"), F.desc("n_records"), "section_id")
    return s.withColumn("__k", F.row_number().over(w)).filter(F.col("__k") == 1).drop("__k")


def crawl(candidates: DataFrame, responses: DataFrame, pages: DataFrame, section_model: ElementClassifier, cfg: Crawl = Crawl()) -> DataFrame:
    """Comments of the clicked pages: page_id, node, result_page_id, section_id, record, key, parent_record, own_text."""
    r = result_pages(candidates, responses, pages)
    s = extract_sections(r, cfg.extraction, keep=("page_id", "node", "result_page_id"))
    kept = detect_comment_sections(s, section_model, cfg.section_threshold, cfg.first_success)
    recs = kept.select("page_id", F.col("node").alias("clicked_node"), "result_page_id", "section_id", "probability", F.inline("records"))
    return recs


def simulate_responses(elements: DataFrame, pages: DataFrame, seed: str = "link", host: str = "host", folds: int = 10) -> DataFrame:
    """Random links for the offline test: each element of a fold gets a page of the same fold and label.

    ``elements``: element_id, host, label; ``pages``: page_id, host, has_comments. Both are put in digest order within
    (fold, label); rank r of the elements is linked to rank r modulo the number of pages. Result: element_id, fold,
    label, result_page_id, trigger, effect.
    """

    def ranked_by_digest(df: DataFrame, key: str, label: str) -> DataFrame:
        """Rank from 0 in digest order within (fold, label): ranks inside cells of equal leading digits, and the counts of the cells before."""
        d = df.select(key, fold_of(F.col(host), folds).alias("fold"), F.col(label).cast("int").alias("label"), F.md5(F.concat(F.lit(f"{seed}:"), F.col(key).cast("string"))).alias("__d"))
        d = d.withColumn("__cell", F.substring("__d", 1, 3))
        sizes = d.groupBy("fold", "label", "__cell").agg(F.count(F.lit(1)).alias("__n"))
        before = F.coalesce(F.sum("__n").over(Window.partitionBy("fold", "label").orderBy("__cell").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
        inside = F.row_number().over(Window.partitionBy("fold", "label", "__cell").orderBy("__d", key)) - 1
        at = ["fold", "label", "__cell"]
        return d.withColumn("r", inside).join(sizes.withColumn("__b", before), at).select(key, "fold", "label", (F.col("r") + F.col("__b")).alias("r"))

    e, p = ranked_by_digest(elements, "element_id", "label"), ranked_by_digest(pages, "page_id", "has_comments")
    n = p.groupBy("fold", "label").agg(F.count(F.lit(1)).alias("n"))
    ranked = e.join(n, ["fold", "label"]).withColumn("r", F.col("r") % F.col("n")).drop("n")
    kinds = F.array(F.lit("inline"), F.lit("modal"), F.lit("new_page"))
    kind = F.element_at(kinds, (F.conv(F.substring(F.md5(F.col("element_id").cast("string")), 1, 6), 16, 10).cast("long") % 3 + 1).cast("int"))
    return ranked.join(p.withColumnRenamed("page_id", "result_page_id"), ["fold", "label", "r"]).select("element_id", "fold", "label", "result_page_id", F.lit("click").alias("trigger"), kind.alias("effect"))
