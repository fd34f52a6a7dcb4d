"""Queries of the crawl: threads, extraction, the classifiers and their baselines, end to end."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ugcminer.functions.tree import BLOCK_FEATURES
from ugcminer.functions.urls import host as url_host
from ugcminer.operators import measures as m
from ugcminer.operators.classify import BlockSvm, DateStrings, FactorisedNgram, Keywords, NgramLinear, TfidfSvm, cross_validate, fold_of
from ugcminer.operators.dom import clickables
from ugcminer.operators.features import element_text, section_text
from ugcminer.operators.pipeline import Crawl, crawl, detect_comment_sections, discover_entry_points, exhaustive, result_pages, scroll_responses, simulate_responses
from ugcminer.operators.records import METHODS, Extraction, extract_records, extract_sections, records, thread_tree
from ugcminer.operators.wrappers import apply, detect, learn
from ugcminer.plans.entry import registrar
from ugcminer.plans.runtime import materialise
from ugcminer.sources import fixtures as fx
from ugcminer.sources.tables import load

QUERIES, query = registrar()


def _small(df: DataFrame) -> DataFrame:
    """A labelled fixture in a few partitions: each training iteration is a job over all of them. What makes it runs in full parallel first."""
    return materialise(df).coalesce(max(2, df.sparkSession.sparkContext.defaultParallelism // 4)).cache()


BUCKETS = 1 << 15  # room for all 3-grams of 26 letters
_TURNS = """t AS (SELECT conv_id // 4 AS page_id, conv_id, turn, text, role FROM conversations WHERE coalesce(role, '') <> 'system'),
 h AS (SELECT page_id, lower(regexp_extract(url, '^[A-Za-z][A-Za-z0-9+.-]*://([^/?#]*)', 1)) AS host FROM pages),
 o AS (SELECT t.*, host, row_number() OVER (PARTITION BY page_id ORDER BY conv_id, turn) - 1 AS ord, row_number() OVER (PARTITION BY page_id, conv_id ORDER BY turn) - 1 AS i,
   ('0x' || substr(md5('shape:' || host), 1, 6))::BIGINT % 3 AS shape FROM t JOIN h USING (page_id)),
 d AS (SELECT *, CASE WHEN shape = 0 THEN 0 ELSE least(i, shape) END AS depth FROM o)"""


@query(f"""WITH {_TURNS} SELECT page_id, 'c' || ord AS key, ord::INTEGER AS ord, CASE depth WHEN 1 THEN 'c' || (ord - i) WHEN 2 THEN 'c' || (ord - i + 1) END AS parent_key, conv_id, turn, depth::INTEGER AS depth FROM d""")
def thread_pages_truth(spark: SparkSession, sf_dir: str) -> DataFrame:
    t = fx.thread_truth(spark, sf_dir)
    return t.select("page_id", "key", F.col("ord").cast("int"), "parent_key", "conv_id", "turn", F.col("depth").cast("int"))


@query(f"WITH {_TURNS} SELECT page_id, count(*) AS truth, CASE WHEN count(*) >= 10 THEN 1.0 ELSE 0.0 END::DOUBLE AS acc FROM d GROUP BY 1")
def thread_record_accuracy(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Accuracy of record extraction on thread pages: all comments of a page in one section."""
    r = extract_records(fx.thread_pages(spark, sf_dir)).filter("key IS NOT NULL")
    return m.page_accuracy(r, fx.thread_truth(spark, sf_dir)).select("page_id", "truth", F.col("acc").cast("double"))


@query(f"WITH {_TURNS} SELECT page_id, 'c' || ord AS key, CASE depth WHEN 1 THEN 'c' || (ord - i) WHEN 2 THEN 'c' || (ord - i + 1) END AS parent_key, depth::INTEGER AS level FROM d WHERE page_id IN (SELECT page_id FROM d GROUP BY 1 HAVING count(*) >= 10)")
def thread_reply_tree(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Reply structure that extraction recovers: the record around each record, and its level."""
    s = extract_sections(fx.thread_pages(spark, sf_dir))
    t = thread_tree(s).filter("key IS NOT NULL")
    up = t.select("page_id", "section_id", F.col("record").alias("parent_record"), F.col("key").alias("parent_key"))
    return t.join(up, ["page_id", "section_id", "parent_record"], "left").select("page_id", "key", "parent_key", "level")


@query(f"""WITH {_TURNS}, p AS (SELECT page_id, count(*) FILTER (WHERE role = 'assistant') AS found, count(*) AS truth FROM d GROUP BY 1)
 SELECT page_id, round(found / truth, 9) AS recall, CASE WHEN found > 0 THEN 1.0 ELSE 0.0 END::DOUBLE AS precision, round(2 * found / (truth + found), 9) AS f1 FROM p""")
def f1_macro_pages(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Per-page recall, precision and f1 where only the comments of one role are detected."""
    t = fx.thread_turns(spark, sf_dir).select("page_id", "ord", "conv_id", "turn")
    c = load(spark, sf_dir, "conversations").select("conv_id", "turn", "role")
    truth = t.join(c, ["conv_id", "turn"]).select("page_id", F.col("ord").alias("key"), "role")
    r = m.page_prf(truth.filter("role = 'assistant'"), truth)
    return r.select("page_id", F.round("recall", 9).alias("recall"), F.round("precision", 9).alias("precision"), F.round("f1", 9).alias("f1"))


@query()
def record_methods(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Record extraction by all methods on thread pages: mean accuracy, sections for each true one, and sections in all."""
    pages, truth = fx.thread_pages(spark, sf_dir).cache(), fx.thread_truth(spark, sf_dir).cache()
    out = []
    for method in METHODS:
        s = extract_sections(pages, Extraction(method=method)).select("page_id", "section_id", "root_node", "records")
        r = records(s).filter("key IS NOT NULL").cache()
        acc = m.page_accuracy(r, truth).join(m.fragmentation(r, truth), "page_id")
        out.append(acc.agg(F.lit(method).alias("method"), F.avg("acc").alias("accuracy"), F.avg("sections").alias("fragments"), F.count(F.lit(1)).alias("pages")))
    return reduce(DataFrame.unionByName, out)


@query()
def stop_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Record extraction by stop rule and shape of the thread."""
    pages, truth = fx.thread_pages(spark, sf_dir).cache(), fx.thread_truth(spark, sf_dir).cache()
    out = []
    for stop in ("lca", "merge", "uniform", "best"):
        r = extract_records(pages, Extraction(stop=stop)).filter("key IS NOT NULL")
        a = m.page_accuracy(r, truth).join(pages.select("page_id", "shape"), "page_id")
        out.append(a.groupBy("shape").agg(F.lit(stop).alias("stop"), F.avg("acc").alias("accuracy"), F.count(F.lit(1)).alias("pages")))
    return reduce(DataFrame.unionByName, out)


@query()
def threshold_sweep(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Accuracy by the two pattern thresholds, on full threads, threads of nine comments, and small headers."""
    truth = fx.thread_truth(spark, sf_dir).cache()
    out = []
    for name, pages, real in (("full", fx.thread_pages(spark, sf_dir), truth), ("scarce", fx.thread_pages(spark, sf_dir, scarce=9), truth.filter("ord < 9")), ("small", fx.thread_pages(spark, sf_dir, small=True), truth)):
        pages = pages.cache()
        for freq, size in ((5, 5), (5, 10), (9, 10), (10, 5), (10, 10), (10, 20)):
            r = extract_records(pages, Extraction(min_freq=freq, min_size=size)).filter("key IS NOT NULL")
            out.append(m.page_accuracy(r, real).agg(F.lit(name).alias("family"), F.lit(freq).alias("min_freq"), F.lit(size).alias("min_size"), F.avg("acc").alias("accuracy")))
    return reduce(DataFrame.unionByName, out)


def _entry_models() -> dict:
    return {
        "ngram_linear": lambda: NgramLinear(element_text(), buckets=BUCKETS), "tfidf_svm": lambda: TfidfSvm(F.col("source")), "keywords": Keywords,
    }


@query()
def entry_detection(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Comment-loading elements: f1 of the methods, held out by host in ten folds (keywords need no training)."""
    e = _small(fx.clickable_elements(spark, sf_dir))
    out = [m.binary_f1(cross_validate(e, make)).select(F.lit(name).alias("method"), "f1", "precision", "recall", "n") for name, make in _entry_models().items()]
    return reduce(DataFrame.unionByName, out)


@query()
def entry_detection_by_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = _small(fx.clickable_elements(spark, sf_dir))
    return m.binary_f1(cross_validate(e, _entry_models()["ngram_linear"]), by=["lang"]).select("lang", "f1", "precision", "recall", "n")


@query()
def entry_factorised(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The rank-constrained form of the entry model, trained on seven folds of hosts and tested on three."""
    e = _small(fx.clickable_elements(spark, sf_dir).withColumn("fold", fold_of(F.col("host"))))
    model = FactorisedNgram(element_text(), ["0", "1"]).fit(e.filter("fold < 7"))
    s = model.score(e.filter("fold >= 7")).withColumn("predicted", F.col("predicted").cast("int"))
    return m.binary_f1(s).select(F.lit("factorised").alias("method"), "f1", "precision", "recall", "n")


def record_sections(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All sections of pages with and without comments, by one extraction for both: label 1 if they hold a known comment."""
    keep = ("page_id", "host", "lang")
    pages = fx.thread_pages(spark, sf_dir).select(*keep, "html").unionByName(fx.plain_pages(spark, sf_dir).select(*keep, "html"))
    s = materialise(extract_sections(pages, keep=keep))
    truth = fx.thread_truth(spark, sf_dir).select("page_id", "key")
    yes = records(s, ("page_id",)).join(truth, ["page_id", "key"]).select("page_id", "section_id").distinct()
    return s.join(yes.withColumn("__yes", F.lit(1)), ["page_id", "section_id"], "left").withColumn("label", F.coalesce("__yes", F.lit(0))).drop("__yes")


def _section_models() -> dict:
    return {
        "ngram_attr": lambda: NgramLinear(section_text(), buckets=BUCKETS), "ngram_text_attr": lambda: NgramLinear(section_text("text+attr"), buckets=BUCKETS), "tfidf_svm": lambda: TfidfSvm(F.col("source_text")), "block_svm": BlockSvm, "date_strings": DateStrings,
    }


@query()
def section_detection(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Comment sections among record sections: f1 of the methods, held out by host in ten folds."""
    s = _small(record_sections(spark, sf_dir))
    out = [m.binary_f1(cross_validate(s, make, partitions=2)).select(F.lit(name).alias("method"), "f1", "precision", "recall", "n") for name, make in _section_models().items()]
    return reduce(DataFrame.unionByName, out)


@query()
def section_detection_by_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    s = _small(record_sections(spark, sf_dir))
    return m.binary_f1(cross_validate(s, _section_models()["ngram_attr"], partitions=2), by=["lang"]).select("lang", "f1", "precision", "recall", "n")


@query()
def section_block_features(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Mean block features of comment and other sections."""
    s = record_sections(spark, sf_dir)
    return s.groupBy("label").agg(*(F.avg(F.col("block")[k]).alias(name) for k, name in enumerate(BLOCK_FEATURES)))


@query()
def end_to_end(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All steps on linked hold-outs, every fold: mean per-page f1, recall and precision of the comments found behind clicked elements.

    An element and the page that it is linked to are in the same fold, so both of its models know neither host.
    """
    e = _small(fx.clickable_elements(spark, sf_dir))
    sections = _small(record_sections(spark, sf_dir))
    threads = fx.thread_truth(spark, sf_dir).select("page_id").distinct().withColumn("has_comments", F.lit(1))
    pages = load(spark, sf_dir, "pages").select("page_id", url_host(F.col("url")).alias("host")).join(threads, "page_id", "left").na.fill(0, ["has_comments"])
    links = materialise(simulate_responses(e, pages))
    clicked = cross_validate(e, _entry_models()["ngram_linear"]).filter("predicted = 1").select("element_id")
    scored = cross_validate(sections, _section_models()["ngram_attr"], partitions=2)
    best = scored.filter("predicted = 1").groupBy("page_id").agg(F.max_by("records", F.struct("probability", "n_records", -F.col("section_id"))).alias("records"))
    found = links.join(clicked, "element_id").join(best.withColumnRenamed("page_id", "result_page_id"), "result_page_id")
    detected = found.select(F.col("element_id").alias("page_id"), F.inline("records")).select("page_id", "key").filter("key IS NOT NULL")
    truth = links.join(fx.thread_truth(spark, sf_dir).select(F.col("page_id").alias("result_page_id"), "key"), "result_page_id").select(F.col("element_id").alias("page_id"), "key")
    per = m.page_prf(detected, truth, links.select(F.col("element_id").alias("page_id")))
    both = materialise(per.join(links.select(F.col("element_id").alias("page_id"), "label"), "page_id"))
    return m.mean_scores(both.filter("label = 1")).select(F.lit("positive").alias("pages_with"), "pages", "f1", "recall", "precision").unionByName(m.mean_scores(both).select(F.lit("all").alias("pages_with"), "pages", "f1", "recall", "precision"))


@query()
def click_costs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Clicks of the classifier against clicking every element of the page."""
    e = _small(fx.clickable_elements(spark, sf_dir).withColumn("fold", fold_of(F.col("host"))))
    model = NgramLinear(element_text(), buckets=BUCKETS).fit(e.filter("fold < 7"))
    s = model.score(e.filter("fold >= 7")).select("page_id", (F.col("probability") >= 0.5).alias("clicked"), (F.col("label") == 1).alias("fruitful"))
    own = exhaustive(load(spark, sf_dir, "pages")).join(s.select("page_id").distinct(), "page_id", "left_semi").select("page_id", F.lit(False).alias("clicked"), F.lit(False).alias("fruitful"))
    every = s.unionByName(own)
    ours = m.click_cost(every).select(F.lit("classifier").alias("policy"), "*")
    return ours.unionByName(m.click_cost(every.withColumn("clicked", F.lit(True))).select(F.lit("exhaustive").alias("policy"), "*"))


@query()
def site_wrappers(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rules learned from the confirmed comment sections of half of each host's pages, tried on the other half: by the rules alone, and with the classifier for hosts without one."""
    s = _small(record_sections(spark, sf_dir).withColumn("__half", fx.pick("half", F.col("page_id"), 2)))
    rules = materialise(learn(s.filter("label = 1 AND __half = 0"), min_support=2, min_share=0.5))
    test = s.filter("__half = 1")
    judged = apply(test, rules).filter("by_wrapper IS NOT NULL").withColumn("predicted", F.col("by_wrapper").cast("int"))
    scored = cross_validate(s, _section_models()["ngram_attr"], partitions=2)
    taken = detect(test, rules, scored).select("page_id", "section_id", F.lit(1).alias("predicted"))
    both = test.join(taken, ["page_id", "section_id"], "left").na.fill(0, ["predicted"])
    name = lambda df, x: m.binary_f1(df).select(F.lit(x).alias("decided_by"), "f1", "precision", "recall", "n")
    return name(judged, "wrapper").unionByName(name(both, "wrapper, else classifier"))


@query()
def label_model_f1(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The linear n-gram model on documents with real labels, held out by source."""
    d = _small(load(spark, sf_dir, "documents").join(load(spark, sf_dir, "labels"), "doc_id").select("doc_id", "text", "source", "quality", "toxic"))
    out = []
    for target in ("quality", "toxic"):
        rows = d.withColumn("label", F.col(target)).withColumn("body", F.lower("text"))
        scored = cross_validate(rows, lambda: NgramLinear(F.col("body"), buckets=BUCKETS, reg=1e-6), folds=3, host="source")
        out.append(m.binary_f1(scored).select(F.lit(target).alias("target"), "f1", "precision", "recall", "n"))
    return reduce(DataFrame.unionByName, out)


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The whole crawl: elements worth a click, the pages behind them, their record sections, the likeliest comment section.

    Hosts are in two halves; each half is crawled with models of the other. A loader of a page with a thread answers with
    the page and its thread; all other elements answer with the page as it is.
    """
    half = fold_of(F.col("host"), 2)
    elements = materialise(fx.clickable_elements(spark, sf_dir).withColumnRenamed("element_id", "node").withColumn("node", F.col("node").cast("int")).withColumn("half", half))
    sections = _small(record_sections(spark, sf_dir).withColumn("half", half))
    threads = materialise(fx.thread_pages(spark, sf_dir).select("page_id", "html"))
    answers = elements.join(threads.select("page_id", F.lit(True).alias("__has")), "page_id", "left").select("page_id", "node", F.when(F.col("__has") & (F.col("label") == 1), F.col("page_id")).otherwise(-1 - F.col("page_id")).alias("result_page_id"), F.lit("inline").alias("effect"))
    pages = threads.unionByName(load(spark, sf_dir, "pages").select((-1 - F.col("page_id")).alias("page_id"), "html"))
    out = None
    train = _small(elements)
    for k in (0, 1):
        entry = NgramLinear(element_text(), buckets=BUCKETS).fit(train.filter(F.col("half") != k))
        section = NgramLinear(section_text(), buckets=BUCKETS).fit(sections.filter(F.col("half") != k))
        clicked = discover_entry_points(elements.filter(F.col("half") == k), entry).select("page_id", "node")
        found = crawl(clicked, answers, pages, section, Crawl())
        out = found if out is None else out.unionByName(found)
    return out


@query()
def crawl_comments(spark: SparkSession, sf_dir: str) -> DataFrame:
    return flagship(spark, sf_dir)


@query(f"WITH {_TURNS}, c AS (SELECT page_id, count(*) AS n FROM d GROUP BY 1) SELECT page_id, 'scroll' AS trigger, 'inline' AS effect, n AS comments FROM c WHERE n >= 10")
def scroll_comments(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pages whose comments come by scrolling: the page answers itself, and records with a container id are counted."""
    pages = fx.thread_pages(spark, sf_dir)
    responses = scroll_responses(pages)
    r = responses.join(pages.select(F.col("page_id").alias("result_page_id"), "html"), "result_page_id")
    recs = extract_records(r, keep=("page_id", "trigger", "effect")).filter("key IS NOT NULL")
    return recs.groupBy("page_id", "trigger", "effect").agg(F.countDistinct("key").alias("comments"))


__all__ = ["QUERIES", "clickables", "flagship", "result_pages"]
