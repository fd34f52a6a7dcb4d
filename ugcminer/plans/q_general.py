"""Queries for the relational operators around the methods: joins, windows, sets, grouping sets, JSON, vectors."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ugcminer.operators.queueing import seconds
from ugcminer.plans.entry import registrar
from ugcminer.sources.tables import load
from ugcminer.streaming import windows as w

QUERIES, query = registrar()


def _events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp"))


@query("SELECT epoch(time_bucket(INTERVAL 1 HOUR, ts))::BIGINT AS start_s, event_type, count(*) AS n FROM events GROUP BY 1, 2")
def tumbling_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return w.tumbling_counts(_events(spark, sf_dir), "event_type")


@query("SELECT epoch(time_bucket(INTERVAL 1 HOUR, ts))::BIGINT - 3600 * k AS start_s, event_type, count(*) AS n FROM events, (SELECT unnest(range(4)) AS k) GROUP BY 1, 2")
def sliding_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return w.sliding_counts(_events(spark, sf_dir), "event_type")


@query("""WITH o AS (SELECT user_id, ts, CASE WHEN ts < lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) + INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS new FROM events),
 s AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM o) SELECT floor(epoch(min(ts)))::BIGINT AS start_s, user_id, count(*) AS n FROM s GROUP BY user_id, k""")
def session_bursts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return w.session_bursts(_events(spark, sf_dir), "user_id")


@query("SELECT event_type, (ts::DATE)::VARCHAR AS day, round(sum(value), 4) AS total, count(*) AS n, grouping(event_type)::INTEGER * 2 + grouping(ts::DATE)::INTEGER AS gid FROM events GROUP BY ROLLUP (event_type, ts::DATE)")
def rollup_metrics(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = _events(spark, sf_dir).withColumn("day", F.to_date("ts"))
    return e.rollup("event_type", "day").agg(F.round(F.sum("value"), 4).alias("total"), F.count(F.lit(1)).alias("n"), F.grouping_id().cast("int").alias("gid")).withColumn("day", F.col("day").cast("string"))


@query("SELECT event_type, hour(ts)::INTEGER AS hour, count(*) AS n FROM events GROUP BY CUBE (event_type, hour(ts))")
def cube_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = _events(spark, sf_dir).withColumn("hour", F.hour("ts"))
    return e.cube("event_type", "hour").agg(F.count(F.lit(1)).alias("n"))


@query("SELECT lang, source, count(*) AS n, sum(n_chars)::BIGINT AS chars FROM documents GROUP BY GROUPING SETS ((lang), (source), ())")
def grouping_sets_docs(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = load(spark, sf_dir, "documents")
    return d.groupingSets([[F.col("lang")], [F.col("source")], []], F.col("lang"), F.col("source")).agg(F.count(F.lit(1)).alias("n"), F.sum("n_chars").alias("chars"))


@query("SELECT role, min(len_) AS shortest, max(len_) AS longest, median(len_) AS middle FROM (SELECT role, length(text) AS len_ FROM conversations) GROUP BY 1")
def turn_lengths(spark: SparkSession, sf_dir: str) -> DataFrame:
    c = load(spark, sf_dir, "conversations").withColumn("n", F.length("text").cast("long"))
    return c.groupBy("role").agg(F.min("n").alias("shortest"), F.max("n").alias("longest"), F.percentile("n", 0.5).alias("middle"))


@query("SELECT conv_id, count(*) FILTER (WHERE role = 'assistant') AS assistant, count(*) FILTER (WHERE role = 'system') AS system, count(*) FILTER (WHERE role = 'user') AS user FROM conversations GROUP BY 1")
def pivot_roles(spark: SparkSession, sf_dir: str) -> DataFrame:
    c = load(spark, sf_dir, "conversations")
    return c.groupBy("conv_id").pivot("role", ["assistant", "system", "user"]).agg(F.count(F.lit(1))).na.fill(0)


@query("SELECT o_orderkey FROM orders WHERE o_orderkey IN (SELECT l_orderkey FROM lineitem WHERE l_quantity > 45)")
def semi_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "orders").join(load(spark, sf_dir, "lineitem").filter("l_quantity > 45").select(F.col("l_orderkey").alias("o_orderkey")), "o_orderkey", "left_semi").select("o_orderkey")


@query("SELECT c_custkey FROM customer WHERE c_custkey NOT IN (SELECT o_custkey FROM orders)")
def anti_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "customer").join(load(spark, sf_dir, "orders").select(F.col("o_custkey").alias("c_custkey")), "c_custkey", "left_anti").select("c_custkey")


@query("""SELECT a.event_id, count(b.event_id) AS near FROM events a LEFT JOIN events b ON a.user_id = b.user_id AND epoch(b.ts) BETWEEN epoch(a.ts) AND epoch(a.ts) + 21600 AND b.event_id <> a.event_id GROUP BY 1""")
def range_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events of the same user in the six hours after each event: a bounded frame instead of a theta join."""
    e = load(spark, sf_dir, "events").select("event_id", "user_id", seconds(F.col("ts")).alias("s"))
    frame = Window.partitionBy("user_id").orderBy("s").rangeBetween(0, 21600)
    return e.select("event_id", (F.count(F.lit(1)).over(frame) - 1).alias("near"))


@query("""SELECT v.event_id, p.event_id AS last_purchase FROM (SELECT * FROM events WHERE event_type <> 'purchase') v ASOF LEFT JOIN (SELECT user_id, epoch(ts) * 1000000 + event_id / 1000000000 AS t, event_id FROM events WHERE event_type = 'purchase') p
 ON v.user_id = p.user_id AND epoch(v.ts) * 1000000 + v.event_id / 1000000000 >= p.t""")
def asof_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The user's latest purchase before each other event: a running last value."""
    e = load(spark, sf_dir, "events").select("event_id", "user_id", "event_type", "ts")
    frame = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    last = F.last(F.when(F.col("event_type") == "purchase", F.col("event_id")), ignorenulls=True).over(frame)
    return e.withColumn("last_purchase", last).filter("event_type <> 'purchase'").select("event_id", "last_purchase")


@query("SELECT o_custkey, o_orderkey, r FROM (SELECT o_custkey, o_orderkey, row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey)::INTEGER AS r FROM orders) WHERE r <= 3")
def topk_per_group(spark: SparkSession, sf_dir: str) -> DataFrame:
    r = F.row_number().over(Window.partitionBy("o_custkey").orderBy(F.desc("o_totalprice"), "o_orderkey"))
    return load(spark, sf_dir, "orders").withColumn("r", r).filter("r <= 3").select("o_custkey", "o_orderkey", "r")


@query("""SELECT 'both' AS kind, count(*) AS n FROM (SELECT DISTINCT user_id FROM events WHERE event_type = 'click' INTERSECT SELECT user_id FROM events WHERE event_type = 'purchase')
 UNION ALL SELECT 'only', count(*) FROM (SELECT DISTINCT user_id FROM events WHERE event_type = 'click' EXCEPT SELECT user_id FROM events WHERE event_type = 'purchase')
 UNION ALL SELECT 'any', count(*) FROM (SELECT user_id FROM events WHERE event_type = 'click' UNION SELECT user_id FROM events WHERE event_type = 'purchase')""")
def set_ops(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = load(spark, sf_dir, "events")
    a, b = (e.filter(F.col("event_type") == t).select("user_id") for t in ("click", "purchase"))
    n = lambda df, kind: df.agg(F.lit(kind).alias("kind"), F.count(F.lit(1)).alias("n"))
    return n(a.intersect(b), "both").unionByName(n(a.subtract(b), "only")).unionByName(n(a.union(b).distinct(), "any"))


@query("SELECT json_extract_string(props, '$.k')::BIGINT AS k, count(*) AS n, round(avg(value), 6) AS mean_value FROM events GROUP BY 1")
def json_props(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = load(spark, sf_dir, "events").withColumn("k", F.from_json("props", "k bigint")["k"])
    return e.groupBy("k").agg(F.count(F.lit(1)).alias("n"), F.round(F.avg("value"), 6).alias("mean_value"))


@query("SELECT json_extract_string(props, '$.k')::BIGINT AS k, event_type, count(*) AS n FROM events GROUP BY 1, 2")
def variant_props(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Properties without a schema given beforehand: parsed once to a variant, then read by path."""
    e = load(spark, sf_dir, "events").select("event_type", F.variant_get(F.parse_json("props"), "$.k", "long").alias("k"))
    return e.groupBy("k", "event_type").agg(F.count(F.lit(1)).alias("n"))


@query("SELECT doc_id, lang, source FROM documents")
def xml_entries(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Entries of a feed written as XML and read back with a schema; null fields stay null."""
    d = load(spark, sf_dir, "documents").select(F.to_xml(F.struct("doc_id", "lang", "source")).alias("x"))
    return d.select(F.from_xml("x", "doc_id bigint, lang string, source string").alias("e")).select("e.*")


@query("""WITH p AS (SELECT page_id, lower(regexp_extract(url, '^[A-Za-z][A-Za-z0-9+.-]*://([^/?#]*)', 1)) AS h, url FROM pages)
 SELECT page_id, levenshtein(url, lag(url) OVER (PARTITION BY h ORDER BY url, page_id))::INTEGER AS edits FROM p""")
def url_edits(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Edit distance of each URL to the one before it on its host: small within a template, large between templates."""
    from ugcminer.functions.urls import host

    order = Window.partitionBy("h").orderBy("url", "page_id")
    p = load(spark, sf_dir, "pages").select("page_id", "url", host(F.col("url")).alias("h"))
    return p.select("page_id", F.levenshtein("url", F.lag("url").over(order)).alias("edits"))


@query(f"""WITH c AS (SELECT c_name AS name, upper(c_name) AS u FROM customer UNION ALL SELECT n_name, upper(n_name) FROM nation),
 d AS (SELECT name, u, translate(regexp_replace(u, '[^A-Z]', 'A', 'g'), 'AEIOUYBFPVCGJKQSXZDTLMNRHW', '00000011112222222233455677') AS code FROM c),
 r AS (SELECT name, u, code[1] || replace(code[2:], '7', '') AS x FROM d),
 m AS (SELECT name, u, {"regexp_replace(" * 6}x{"".join(f", '{k}+', '{k}', 'g')" for k in range(1, 7))} AS x FROM r)
 SELECT u[1] || left(replace(x[2:], '0', '') || '000', 3) AS sound, count(*) AS n, min(name) AS example FROM m GROUP BY 1""")
def sound_groups(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Names grouped by how they sound."""
    names = load(spark, sf_dir, "customer").select(F.col("c_name").alias("name")).unionByName(load(spark, sf_dir, "nation").select(F.col("n_name").alias("name")))
    return names.groupBy(F.soundex("name").alias("sound")).agg(F.count(F.lit(1)).alias("n"), F.min("name").alias("example"))


@query("SELECT label, count(*) AS n, round(avg(sqrt(list_sum(list_transform(embedding, lambda x: x::DOUBLE * x::DOUBLE)))), 6) AS mean_norm FROM embeddings GROUP BY 1")
def vector_norms(spark: SparkSession, sf_dir: str) -> DataFrame:
    square = F.aggregate("embedding", F.lit(0.0), lambda s, x: s + x.cast("double") * x.cast("double"))
    return load(spark, sf_dir, "embeddings").groupBy("label").agg(F.count(F.lit(1)).alias("n"), F.round(F.avg(F.sqrt(square)), 6).alias("mean_norm"))


@query("""SELECT n_name, r_name, round(sum(l_extendedprice * (1 - l_discount)), 2) AS revenue FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey
 JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY 1, 2""")
def star_revenue(spark: SparkSession, sf_dir: str) -> DataFrame:
    t = lambda n: load(spark, sf_dir, n)
    j = t("lineitem").join(t("orders"), F.col("l_orderkey") == F.col("o_orderkey")).join(t("customer"), F.col("o_custkey") == F.col("c_custkey"))
    j = j.join(t("nation"), F.col("c_nationkey") == F.col("n_nationkey")).join(t("region"), F.col("n_regionkey") == F.col("r_regionkey"))
    return j.groupBy("n_name", "r_name").agg(F.round(F.sum(F.col("l_extendedprice") * (1 - F.col("l_discount"))), 2).alias("revenue"))


@query("SELECT user_id, max(gap) AS longest, round(avg(gap), 3) AS mean_gap FROM (SELECT user_id, round(epoch(ts) - lag(epoch(ts)) OVER (PARTITION BY user_id ORDER BY ts, event_id), 3) AS gap FROM events) GROUP BY 1")
def arrival_gaps(spark: SparkSession, sf_dir: str) -> DataFrame:
    o = Window.partitionBy("user_id").orderBy("ts", "event_id")
    e = load(spark, sf_dir, "events").select("user_id", "ts", "event_id")
    gap = F.round(seconds(F.col("ts")) - F.lag(seconds(F.col("ts"))).over(o), 3)
    return e.withColumn("gap", gap).groupBy("user_id").agg(F.max("gap").alias("longest"), F.round(F.avg("gap"), 3).alias("mean_gap"))


@query("""SELECT event_id, rank() OVER w AS r, dense_rank() OVER w AS d, ntile(4) OVER o AS quarter, round(percent_rank() OVER w, 9) AS pr, round(cume_dist() OVER w, 9) AS cd,
 nth_value(event_id, 3) OVER (PARTITION BY event_type ORDER BY value DESC, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS third FROM events
 WINDOW w AS (PARTITION BY event_type ORDER BY round(value)), o AS (PARTITION BY event_type ORDER BY value, event_id)""")
def window_ranks(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = load(spark, sf_dir, "events").select("event_id", "event_type", "value")
    by, order = Window.partitionBy("event_type").orderBy(F.round("value")), Window.partitionBy("event_type").orderBy("value", "event_id")
    whole = Window.partitionBy("event_type").orderBy(F.desc("value"), "event_id").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return e.select("event_id", F.rank().over(by).cast("long").alias("r"), F.dense_rank().over(by).cast("long").alias("d"), F.ntile(4).over(order).cast("long").alias("quarter"), F.round(F.percent_rank().over(by), 9).alias("pr"), F.round(F.cume_dist().over(by), 9).alias("cd"), F.nth_value("event_id", 3).over(whole).alias("third"))


@query("SELECT event_type, round(avg(value), 6) AS mean, round(stddev(value), 6) AS sd, round(skewness(value), 4) AS skew, round(corr(value, hour(ts)), 6) AS with_hour FROM events GROUP BY 1")
def value_moments(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = _events(spark, sf_dir)
    n = F.count(F.lit(1))
    sample = F.skewness("value") * F.sqrt(n * (n - 1.0)) / (n - 2)  # of the sample, as the SQL has it
    return e.groupBy("event_type").agg(F.round(F.avg("value"), 6).alias("mean"), F.round(F.stddev("value"), 6).alias("sd"), F.round(sample, 4).alias("skew"), F.round(F.corr("value", F.hour("ts").cast("double")), 6).alias("with_hour"))


@query("""SELECT 'both' AS kind, count(*) AS n FROM (SELECT user_id FROM events WHERE event_type = 'click' INTERSECT ALL SELECT user_id FROM events WHERE event_type = 'purchase')
 UNION ALL SELECT 'left', count(*) FROM (SELECT user_id FROM events WHERE event_type = 'click' EXCEPT ALL SELECT user_id FROM events WHERE event_type = 'purchase')""")
def multiset_ops(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = load(spark, sf_dir, "events")
    a, b = (e.filter(F.col("event_type") == t).select("user_id") for t in ("click", "purchase"))
    n = lambda df, kind: df.agg(F.lit(kind).alias("kind"), F.count(F.lit(1)).alias("n"))
    return n(a.intersectAll(b), "both").unionByName(n(a.exceptAll(b), "left"))


@query("SELECT event_type, measure, round(x, 6) AS x FROM (SELECT event_type, count(*)::DOUBLE AS n, avg(value) AS mean, max(value) AS most FROM events GROUP BY 1) UNPIVOT (x FOR measure IN (n, mean, most))")
def unpivoted_metrics(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Metrics in long form, as result tables list them."""
    m = load(spark, sf_dir, "events").groupBy("event_type").agg(F.count(F.lit(1)).cast("double").alias("n"), F.avg("value").alias("mean"), F.max("value").alias("most"))
    return m.unpivot(["event_type"], ["n", "mean", "most"], "measure", "x").withColumn("x", F.round("x", 6))


@query("SELECT page_id, count(*) AS links, count(DISTINCT h) AS targets FROM (SELECT page_id, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS h FROM pages) GROUP BY 1")
def lateral_links(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Link targets of each page by a lateral view."""
    load(spark, sf_dir, "pages").createOrReplaceTempView("__lateral_pages")
    return spark.sql("SELECT page_id, count(*) AS links, count(DISTINCT h) AS targets FROM __lateral_pages, LATERAL (SELECT explode(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS h) GROUP BY page_id")


@query("SELECT event_id, round(avg(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 4 PRECEDING AND CURRENT ROW), 6) AS moving FROM events")
def moving_average(spark: SparkSession, sf_dir: str) -> DataFrame:
    frame = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(-4, 0)
    return load(spark, sf_dir, "events").select("event_id", F.round(F.avg("value").over(frame), 6).alias("moving"))


@query()
def sketched_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Distinct links by a mergeable sketch per language, merged to one; quantiles of page length by sketch."""
    p = load(spark, sf_dir, "pages").select(F.regexp_extract("html", "<html lang=\"([a-z]+)\"", 1).alias("lang"), F.length("html").alias("n"), F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1))).alias("link"))
    s = p.groupBy("lang").agg(F.hll_sketch_agg("link").alias("s"), F.approx_percentile("n", 0.5).alias("middle"))
    return s.agg(F.hll_sketch_estimate(F.hll_union_agg("s")).alias("links"), F.max("middle").alias("largest_median"))


@query("SELECT c.n AS keys, c.t AS rows, c.m AS largest FROM (SELECT count(*) AS n, sum(k)::BIGINT AS t, max(k) AS m FROM (SELECT lower(regexp_extract(url, '^[A-Za-z][A-Za-z0-9+.-]*://([^/?#]*)', 1)) AS h, count(*) AS k FROM pages GROUP BY 1)) c")
def host_skew(spark: SparkSession, sf_dir: str) -> DataFrame:
    from ugcminer.functions.urls import host
    from ugcminer.plans.profile import skew

    return skew(load(spark, sf_dir, "pages").withColumn("host", host(F.col("url"))), "host").select("keys", "rows", "largest")
