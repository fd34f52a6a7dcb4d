"""Spark level: features, classifiers, extraction plans, streams, sources, SQL names, and every query against its SQL."""

import os

import duckdb
import pandas as pd
import pytest
from pyspark.sql import functions as F

from ugcminer.functions.text import alpha_text, char_ngrams, keyword_match, unescape_entities
from ugcminer.functions.urls import canonical, host
from ugcminer.operators import dom, pipeline
from ugcminer.operators.classify import Keywords, NgramLinear, balanced_folds, fold_of
from ugcminer.operators.features import element_text
from ugcminer.operators.records import Extraction, extract_records, extract_sections
from ugcminer.plans import registry
from ugcminer.plans.sql import register, views
from ugcminer.sources import feed as feed_source
from ugcminer.sources import fixtures as fx
from ugcminer.sources import tables
from ugcminer.streaming import queue as stream_queue
from ugcminer.streaming import sinks, windows

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
#: Queries that train many models; their results are checked by the tests below, on fewer folds.
SLOW = {"entry_detection", "section_detection", "entry_detection_by_language", "label_model_f1", "record_methods", "threshold_sweep", "stop_rules", "end_to_end", "entry_factorised", "click_costs", "visit_policies_table", "site_wrappers", "crawl_comments", "section_block_features"}


def plain(df: pd.DataFrame) -> list[str]:
    def value(v):
        if v is None or v is pd.NA or v is pd.NaT or (isinstance(v, float) and v != v):
            return None
        if isinstance(v, str | bool):
            return v
        return int(v) if float(v).is_integer() else round(float(v), 6)

    return sorted(repr([value(v) for v in row]) for row in df[sorted(df.columns)].itertuples(index=False, name=None))


@pytest.fixture(scope="session")
def duck(sf):
    c = duckdb.connect()
    for t in TABLES:
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    return c


@pytest.mark.parametrize("name", sorted(set(registry.queries()) - SLOW))
def test_query(spark, sf, duck, name):
    got = registry.queries()[name](spark, sf).toPandas()
    sql = registry.oracle_sql().get(name)
    if sql:
        want = duck.execute(sql).df()
        assert sorted(got.columns) == sorted(want.columns)
        assert plain(got) == plain(want)


def test_feature_text(spark):
    df = spark.createDataFrame([("Log In", ["login-button"]), ("", ["x-1", "Über_2"]), (None, [])], "text string, v array<string>")
    none = [r[0] for r in df.select(alpha_text(F.col("text"), F.col("v"))).collect()]
    assert none == ["loginloginbutton", "xüber", ""]
    assert [r[0] for r in df.select(alpha_text(F.col("text"), F.col("v"), "space")).collect()][0] == "log in login button"
    by_value = df.select(char_ngrams(alpha_text(F.col("text"), F.col("v"), "value"), 3, "\n")).first()[0]
    assert "inl" not in by_value and "log" in by_value
    assert [r[0] for r in spark.createDataFrame([("ab",), ("abcd",), (None,), ("é😀xy",)], "s string").select(char_ngrams(F.col("s"))).collect()] == [[], ["abc", "bcd"], [], ["é😀x", "😀xy"]]
    assert spark.range(1).select(unescape_entities(F.lit("&lt;a&gt; &amp;amp; &quot;"))).first()[0] == '<a> &amp; "'
    kw = spark.createDataFrame([("12 Kommentare", "de"), ("12 Kommentare", "fr"), ("Reply", "xx"), (None, "en")], "t string, l string")
    assert [r[0] for r in kw.select(keyword_match(F.col("t"), F.col("l"))).collect()] == [True, False, True, False]


def test_urls(spark):
    rows = [("HTTP://Ex.com:80/a/?utm_source=x&b=2&a=1#top", "ex.com/a?a=1&b=2", "ex.com"), ("https://ex.com/a?a=1&b=2", "ex.com/a?a=1&b=2", "ex.com"), ("https://u@ex.com:8080", "u@ex.com:8080", "ex.com"), ("no url", "no url", "")]
    df = spark.createDataFrame([(r[0],) for r in rows], "u string")
    assert [tuple(r) for r in df.select(canonical(F.col("u")), host(F.col("u"))).collect()] == [r[1:] for r in rows]


def test_extraction_needs_no_exchange(spark, sf, capsys):
    pages = spark.read.parquet(f"{sf}/pages.parquet")
    extract_sections(pages).explain("formatted")
    plan = capsys.readouterr().out
    assert "Exchange" not in plan and "MapInArrow" in plan and "ReadSchema: struct<page_id:bigint,html:string>" in plan
    assert "IsNotNull(html)" in plan
    dom.clickables(pages).explain("formatted")
    assert "Exchange" not in capsys.readouterr().out


def test_odd_pages(spark):
    df = spark.createDataFrame([(1, None), (2, ""), (3, "<p>"), (4, "<a>x<button id=b></button>")], "page_id int, html string")
    assert extract_sections(df).count() == 0 and extract_records(df.limit(0)).count() == 0
    assert [(r.page_id, r.tag, r.text) for r in dom.clickables(df).collect()] == [(4, "a", "x"), (4, "button", "")]
    assert dom.dom_nodes(df).count() == 3
    with pytest.raises(ValueError):
        extract_sections(df, Extraction(method="none"))


def test_methods_rank_as_expected(spark):
    t = {r.method: r.accuracy for r in registry.queries()["record_methods"](spark, "/root/testdata/sf0.01").collect()}
    assert t["invariants"] == 1.0 and t["invariants"] > t["program"] > max(t["alignment"], t["signal"], t["siblings"])


def test_thresholds_and_controls(spark, sf):
    t = {(r.family, r.min_freq, r.min_size): r.accuracy for r in registry.queries()["threshold_sweep"](spark, sf).collect()}
    assert t["scarce", 10, 10] == 0 and t["scarce", 9, 10] == 1 and t["small", 10, 10] < 0.1 and t["small", 5, 5] == 1


def test_entry_models_on_unseen_hosts(spark):
    sf = "/root/testdata/sf0.01"
    e = fx.clickable_elements(spark, sf).withColumn("fold", fold_of(F.col("host"))).coalesce(2).cache()
    assert e.groupBy("label").count().select("count").distinct().count() == 1

    def f1(model):
        from ugcminer.operators.measures import binary_f1

        s = model.fit(e.filter("fold < 7")).score(e.filter("fold >= 7"))
        return binary_f1(s.withColumn("predicted", (F.col("probability") >= 0.5).cast("int"))).first().f1

    linear, words = f1(NgramLinear(element_text(), buckets=1 << 14)), f1(Keywords())
    assert linear > 0.9 > 0.5 > words
    c = pipeline.discover_entry_points(e.withColumnRenamed("element_id", "node").limit(40), Keywords(), max_clicks=1)
    assert c.groupBy("page_id").count().agg(F.max("count")).first()[0] in (None, 1)


def test_hosts_never_straddle_folds(spark, sf):
    h = spark.read.parquet(f"{sf}/pages.parquet").select(host(F.col("url")).alias("host"))
    f = h.withColumn("fold", fold_of(F.col("host")))
    assert f.select("host", "fold").distinct().count() == f.select("host").distinct().count()
    b = balanced_folds(h, folds=4)
    assert b.count() == f.select("host").distinct().count() and b.select("fold").distinct().count() == 4


def test_visits_gain_and_shrink(spark):
    rows = registry.queries()["visit_policies_table"](spark, "/root/testdata/sf0.01").collect()
    t = {(r.setup, r.visits): r.f1 for r in rows}
    assert t["immediate", 1] < 0.5 < t["queue", 1] < t["queue", 2] <= t["queue", 3]
    assert t["queue", 3] - t["queue", 2] < t["queue", 2] - t["queue", 1]
    assert abs(t["queue", 5] - t["queue", 3]) < 0.05  # more visits gain nothing
    waits = {(r.setup, r.visits): r.mean_wait_hours / r.target_hours for r in rows}
    assert waits["immediate", 1] == 0 and waits["fixed_delay", 1] == pytest.approx(1) and 0.5 < waits["queue", 3] < 1.5


def test_every_audited_page_is_scored_against_one_audit(spark, sf):
    from ugcminer.plans import q_events

    feed = q_events._setups(spark, sf)[0]
    rows = registry.queries()["visit_policies_table"](spark, sf).collect()
    assert len(rows) == 6 and all(r.pages == feed.count() for r in rows)  # no day has over a hundred pages
    assert q_events._audit_sample(feed.withColumn("arrival_s", F.lit(0.0)), 7).count() == 7
    f = spark.createDataFrame([(1, 7, 0.0, 0.0), (2, 8, 0.0, 0.0)], "page_id bigint, article_id bigint, arrival_s double, published_s double")
    comments = spark.createDataFrame([(7, float(t)) for t in range(1, 41)], "article_id bigint, comment_s double")
    early, late = (spark.createDataFrame([(1, t, "found"), (2, t, "scarce")], "page_id bigint, visit_s double, outcome string") for t in (10.0, 20.0))
    audited = q_events._audited(f, [early, late], comments)
    assert [sorted((r.page_id, r.recall) for r in q_events._scored(v, audited, comments).collect()) for v in (early, late)] == [[(1, 0.5), (2, 0.0)], [(1, 1.0), (2, 0.0)]]


def test_flagship(spark):
    sf = "/root/testdata/sf0.01"  # smaller tables have too few threads to learn from
    got = {(r.page_id, r.key) for r in registry.flagship(spark, sf).filter("key IS NOT NULL").collect()}
    t = fx.thread_truth(spark, sf)
    truth = {(r.page_id, r.key) for r in t.join(t.groupBy("page_id").count().filter("count >= 10"), "page_id").collect()}
    assert len(got & truth) > 0.7 * len(truth) and len(got - truth) < 0.05 * len(got)


def test_linked_steps_on_all_folds(spark):
    sf = "/root/testdata/sf0.01"
    t = {r.pages_with: r for r in registry.queries()["end_to_end"](spark, sf).collect()}
    assert 0 < t["positive"].pages < t["all"].pages <= 2 * spark.read.parquet(f"{sf}/pages.parquet").count()
    assert t["positive"].recall > 0.5 and t["positive"].f1 <= t["all"].f1


def test_wrappers_hold_out_pages_and_fall_back(spark, sf):
    t = {r.decided_by: r for r in registry.queries()["site_wrappers"](spark, sf).collect()}
    assert t["wrapper"].n < t["wrapper, else classifier"].n and t["wrapper, else classifier"].f1 > 0.5
    from ugcminer.operators import wrappers

    s = spark.createDataFrame([("a", "x", 1), ("a", "y", 2), ("b", "z", 3), ("c", "x", 4)], "host string, invariant_path string, section_id int")
    rules = spark.createDataFrame([("a", "x"), ("b", "gone")], "host string, invariant_path string")
    assert {r.section_id: r.by_wrapper for r in wrappers.apply(s, rules).collect()} == {1: True, 2: False, 3: None, 4: None}
    scored = s.select("section_id", F.when(F.col("section_id") == 4, 0.2).otherwise(0.9).alias("probability"))
    assert {r.section_id for r in wrappers.detect(s, rules, scored, keys=("section_id",)).collect()} == {1, 3}


def test_clicks_are_saved(spark, sf):
    t = {r.policy: r for r in registry.queries()["click_costs"](spark, sf).collect()}
    assert t["classifier"].clicks < 0.5 * t["exhaustive"].clicks and t["exhaustive"].clicks == t["exhaustive"].clickable


def test_stop_rules_and_short_threads(spark, sf):
    rows = registry.queries()["stop_rules"](spark, sf).collect()
    assert {r.stop for r in rows} == {"lca", "merge", "uniform", "best"}
    n = fx.thread_truth(spark, sf).groupBy("shape", "page_id").count().groupBy("shape").agg(F.avg((F.col("count") >= 10).cast("double")).alias("share")).collect()
    assert {r.shape: r.accuracy for r in rows if r.stop == "lca"} == pytest.approx({r.shape: r.share for r in n})  # shorter threads are below the threshold


def test_ranks_by_digest_equal_one_window(spark):
    import hashlib

    e = spark.createDataFrame([(i, f"h{i % 5}", i % 2) for i in range(300)], "element_id bigint, host string, label int")
    p = spark.createDataFrame([(1000 + i, f"h{i % 5}", i % 2) for i in range(90)], "page_id bigint, host string, has_comments int")
    got = {r.element_id: r.result_page_id for r in pipeline.simulate_responses(e, p, folds=2).collect()}
    fold = lambda h: int(hashlib.md5(h.encode()).hexdigest()[:8], 16) % 2
    order = lambda ids: sorted(ids, key=lambda k: (hashlib.md5(f"link:{k}".encode()).hexdigest(), k))
    want = {}
    for f in (0, 1):
        for label in (0, 1):
            own = order([i for i in range(300) if fold(f"h{i % 5}") == f and i % 2 == label])
            pages = order([1000 + i for i in range(90) if fold(f"h{i % 5}") == f and i % 2 == label])
            want |= {k: pages[n % len(pages)] for n, k in enumerate(own) if pages}
    assert got == want


def test_streaming_queue_equals_batch(spark, tmp_path):
    t0 = 10_000.0  # later than the watermark at the start
    rows = [(t0 + i, i, t0 + i + 30 * (i % 5) if i % 4 else None, i % 9 != 0) for i in range(60)]
    df = spark.createDataFrame(rows, "enqueue_s double, page_id bigint, ready_s double, loader boolean").withColumn("arrival_s", F.col("enqueue_s"))
    late = [(1e7, -1, None, False)]  # moves the watermark past all others
    more = spark.createDataFrame(late, "enqueue_s double, page_id bigint, ready_s double, loader boolean").withColumn("arrival_s", F.col("enqueue_s"))
    feed_source.write_replay(df, f"file://{tmp_path}/a", 3)
    for k in range(2):
        more.withColumn("ts", F.timestamp_micros(((F.col("arrival_s") + k) * 1e6).cast("long"))).coalesce(1).write.mode("append").parquet(f"file://{tmp_path}/a")
    s = feed_source.read_replay(spark, f"file://{tmp_path}/a", 2)
    out = stream_queue.queue_visits(s, 2.5, late="1000 seconds", slot_s=7.0)  # files may come in any order
    q = out.writeStream.format("memory").queryName("visits_out").outputMode("append").option("checkpointLocation", f"file://{tmp_path}/c").trigger(availableNow=True).start()
    q.awaitTermination(120)
    got = {(r.page_id, r.attempt, round(r.visit_s, 3), r.outcome) for r in spark.sql("SELECT * FROM visits_out WHERE page_id >= 0").collect()}
    want = {(r.page_id, r.attempt, round(r.visit_s, 3), r.outcome) for r in stream_queue.queue_visits_batch(df, 2.5).collect()}
    assert got == want


def test_streamed_windows_and_dedup(spark, sf, tmp_path):
    feed = fx.article_feed(spark, sf)
    feed_source.write_replay(feed, f"file://{tmp_path}/f", 3)
    once = windows.dedup_feed(feed_source.read_replay(spark, f"file://{tmp_path}/f"), late="40 days")
    q = sinks.stream_comments(once.select("page_id", "canonical_url"), f"file://{tmp_path}/out", f"file://{tmp_path}/ck", keys=("canonical_url",))
    q.awaitTermination(120)
    assert spark.read.parquet(f"file://{tmp_path}/out").count() == feed.select("canonical_url").distinct().count()
    s = feed_source.read_replay(spark, f"file://{tmp_path}/f").withWatermark("ts", "1 hour")
    q = windows.tumbling_counts(s, "category").writeStream.format("memory").queryName("per_hour").outputMode("complete").trigger(availableNow=True).start()
    q.awaitTermination(120)
    batch = windows.tumbling_counts(feed.withColumn("ts", F.timestamp_micros((F.col("arrival_s") * 1e6).cast("long"))), "category")
    assert sorted(map(tuple, spark.table("per_hour").collect())) == sorted(map(tuple, batch.collect()))


def test_feed_data_source(spark, sf):
    spark.dataSource.register(feed_source.FeedReplay)
    items = feed_source.replay_items(fx.article_feed(spark, sf).limit(25))
    s = spark.readStream.format("feed_replay").option("items", items).option("per_batch", "10").load()
    q = s.writeStream.format("memory").queryName("feed_out").start()
    try:
        q.processAllAvailable()
    finally:
        q.stop()
    assert spark.table("feed_out").count() == 25


def test_sources_and_sinks(spark, sf, tmp_path):
    assert tables.load(spark, sf, "pages").count() == 50
    bad = spark.createDataFrame([("x",)], "page_id string")
    bad.write.parquet(f"file://{tmp_path}/pages.parquet")
    with pytest.raises(ValueError):
        tables.load(spark, f"file://{tmp_path}", "pages")
    os.makedirs(tmp_path / "html")
    (tmp_path / "html" / "a.html").write_text("<p>é</p>", "utf-8")
    assert tables.read_html_dir(spark, f"file://{tmp_path}/html").first().html == "<p>é</p>"
    (tmp_path / "feed.xml").write_text("<rss><channel><item><title>t</title><link>http://a/</link><category>news</category></item></channel></rss>")
    assert tables.read_feed(spark, f"file://{tmp_path}/feed.xml").first().url == "http://a/"
    df = spark.createDataFrame([(1, "a@b.de, +49 170 1234567 ok")], "k int, own_text string")
    clean = tables.redact(df, "own_text")
    assert clean.first().own_text == "[mail], [number] ok"
    for fmt in ("parquet", "orc", "json", "csv"):
        tables.write(clean, f"file://{tmp_path}/{fmt}", fmt)
        assert spark.read.format(fmt).option("header", "true").load(f"file://{tmp_path}/{fmt}").count() == 1


def test_sql_names(spark, sf):
    register(spark)
    views(pages=spark.read.parquet(f"{sf}/pages.parquet"))
    assert spark.sql("SELECT char_ngrams(alpha_text('Ab-Cd'), 3)").first()[0] == ["abc", "bcd"]
    assert spark.sql("SELECT count(*) FROM pages WHERE size(parse_dom(html)) > 10").first()[0] == 50
    assert spark.sql("SELECT structure_of('<a href=x>t</a>')").first()[0] == "<a, [href], []>"
    n = spark.sql("SELECT count(*) AS n FROM pages p, LATERAL page_records(p.html, 4, 2) r").first().n
    assert n >= 200 and spark.sql("SELECT count(*) FROM html_tokens('<p>x</p>')").first()[0] == 3
    assert spark.sql("SELECT url_host('https://u@A.com:80/x')").first()[0] == "a.com"


def test_aggregate_and_profile(spark, sf):
    from ugcminer.plans.profile import profile

    register(spark)
    df = spark.createDataFrame([("a", 1, 1), ("a", 0, 1), ("a", 1, 0), ("b", 0, 0)], "k string, label int, said int")
    views(judged=df)
    assert {r.k: r.f for r in spark.sql("SELECT k, f1_score(label, said) AS f FROM judged GROUP BY k").collect()} == {"a": 0.5, "b": 0.0}
    p = profile(df.groupBy("k").count())
    assert p["rows"] == 2 and p["exchanges"] == 1 and p["python"] == 0


def test_interval_join(spark):
    v = spark.createDataFrame([(1, 1, 100), (2, 1, 100)], "page_id int, attempt int, t int").withColumn("visit_ts", F.timestamp_seconds("t"))
    o = spark.createDataFrame([(1, 1, 160, "found"), (2, 1, 99, "early"), (2, 1, 3800, "late")], "page_id int, attempt int, t int, outcome string").withColumn("outcome_ts", F.timestamp_seconds("t"))
    assert [(r.page_id, r.outcome) for r in windows.visits_with_outcomes(v, o).collect()] == [(1, "found")]


def test_result_does_not_depend_on_partitions(spark, sf):
    p = fx.thread_pages(spark, sf)
    a, b = (sorted(map(tuple, extract_records(p.repartition(n)).select("page_id", "section_id", "node").collect())) for n in (1, 5))
    assert a == b


def test_very_long_pages_are_read_whole(spark):
    from ugcminer.operators.dom import clickables, dom_nodes
    from ugcminer.operators.records import Extraction, extract_sections

    n = 500_000
    thread = "".join(f"<li id=c{k}><b>x</b><i>y</i></li>" for k in range(5))
    pages = spark.createDataFrame([(1, "<body>" + "<hr>" * n + "<a href=last>more</a></body>"), (2, "<hr>" * n + f"<ul>{thread}</ul>"), (3, "<a>1</a>")], "page_id int, html string").repartition(3)
    assert sorted(map(tuple, clickables(pages).select("page_id", "node", "text").collect())) == [(1, n + 1, "more"), (3, 0, "1")]
    cfg = Extraction(min_freq=5, min_size=3)
    found = [s for s in extract_sections(pages.filter("page_id = 2"), cfg).collect() if s.n_records == 5]
    assert found and [r.key for r in found[0].records] == [f"c{k}" for k in range(5)] and not found[0].truncated
    assert {r.page_id: r["count"] for r in dom_nodes(pages).groupBy("page_id").count().collect()} == {1: n + 2, 2: n + 16, 3: 1}


def test_many_clickables_are_handed_on_in_parts(spark):
    from ugcminer.operators.dom import HELD, clickables

    pages = spark.createDataFrame([(1, "<a>x</a>" * (2 * HELD)), (2, "<a>y</a>" * 3), (3, None)], "page_id int, html string").coalesce(1)
    assert {r.page_id: (r["count"], r.t) for r in clickables(pages).groupBy("page_id").agg(F.count("*").alias("count"), F.min("text").alias("t")).collect()} == {1: (2 * HELD, "x"), 2: (3, "y")}


def test_sections_are_validated_in_ten_folds(spark, monkeypatch):
    import inspect

    from ugcminer.operators.classify import cross_validate
    from ugcminer.plans import q_crawl

    asked = []

    def record(rows, *a, **k):
        bound = inspect.signature(cross_validate).bind(rows, *a, **k)
        bound.apply_defaults()
        asked.append(bound.arguments["folds"])
        return rows

    monkeypatch.setattr(q_crawl, "cross_validate", record)
    monkeypatch.setattr(q_crawl, "record_sections", lambda *_: spark.createDataFrame([(1, 1)], "label int, predicted int"))
    registry.queries()["section_detection"](spark, "")
    assert asked == [10] * 5
