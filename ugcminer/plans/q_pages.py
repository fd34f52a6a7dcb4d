"""Queries over pages and documents: elements, features, structure, folds."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ugcminer.functions.text import alpha_text, char_ngrams, letters
from ugcminer.functions.urls import canonical, host
from ugcminer.operators import dom
from ugcminer.operators.classify import fold_of, top_terms
from ugcminer.operators.records import Extraction, extract_sections, frequent_patterns
from ugcminer.plans.entry import registrar
from ugcminer.sources.fixtures import worked_example
from ugcminer.sources.tables import load

QUERIES, query = registrar()
_STRIP = "regexp_replace(html, '(?s)<script.*?</script>|<style.*?</style>|<!--.*?-->', '', 'g')"


@query(f"""SELECT lower(tag) AS tag, count(*) AS n FROM (SELECT unnest(regexp_extract_all({_STRIP}, '<([a-zA-Z][a-zA-Z0-9]*)', 1)) AS tag FROM pages) GROUP BY 1""")
def page_tag_histogram(spark: SparkSession, sf_dir: str) -> DataFrame:
    return dom.tag_histogram(load(spark, sf_dir, "pages"))


@query(f"""SELECT page_id, len(regexp_extract_all({_STRIP}, '<a[ >]', 0))::BIGINT AS links, len(regexp_extract_all({_STRIP}, '<button[ >]', 0))::BIGINT AS buttons FROM pages
           WHERE len(regexp_extract_all({_STRIP}, '<(?:a|button)[ >]', 0)) > 0""")
def page_clickables(spark: SparkSession, sf_dir: str) -> DataFrame:
    c = dom.clickables(load(spark, sf_dir, "pages"))
    return c.groupBy("page_id").agg(F.count_if(F.col("tag") == "a").alias("links"), F.count_if(F.col("tag") == "button").alias("buttons"))


@query("""WITH a AS (SELECT unnest(regexp_extract_all(html, '<a href="[^"]*">[^<]*</a>', 0)) AS x FROM pages),
 t AS (SELECT lower(regexp_replace(replace(replace(replace(replace(regexp_extract(x, '>([^<]*)<', 1), '&lt;', '<'), '&gt;', '>'), '&quot;', '"'), '&amp;', '&') || regexp_extract(x, 'href="([^"]*)"', 1), '[^\\p{L}]+', '', 'g')) AS s FROM a),
 g AS (SELECT unnest(list_transform(range(1, length(s) - 1), lambda i: substr(s, i, 3))) AS gram FROM t WHERE length(s) > 2)
 SELECT gram, count(*) AS n FROM g GROUP BY 1 ORDER BY n DESC, gram LIMIT 500""")
def clickable_ngrams_top(spark: SparkSession, sf_dir: str) -> DataFrame:
    c = dom.clickables(load(spark, sf_dir, "pages"))
    s = alpha_text(F.col("text"), F.transform("attrs", lambda a: a["v"]))
    return c.select(F.explode(char_ngrams(s)).alias("gram")).groupBy("gram").agg(F.count(F.lit(1)).alias("n")).orderBy(F.desc("n"), "gram").limit(500)


@query("""WITH b AS (SELECT page_id, regexp_replace(trim(url), '#.*$', '') AS b FROM pages),
 p AS (SELECT page_id, lower(regexp_replace(regexp_extract(b, '^[A-Za-z][A-Za-z0-9+.-]*://([^/?]*)', 1), ':(?:80|443)?$', '')) AS host,
   regexp_replace(regexp_extract(b, '^[A-Za-z][A-Za-z0-9+.-]*://[^/?]*([^?]*)', 1), '/+$', '') AS path,
   array_to_string(list_sort(list_filter(string_split(regexp_extract(b, '\\?(.*)$', 1), '&'), lambda z: z <> '' AND NOT regexp_matches(z, '^(?:utm_[a-z]+|fbclid|gclid|ref)(?:=|$)'))), '&') AS q FROM b)
 SELECT page_id, host, host || path || CASE WHEN q <> '' THEN '?' || q ELSE '' END AS canonical_url FROM p""")
def url_canonical_hosts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "pages").select("page_id", host(F.col("url")).alias("host"), canonical(F.col("url")).alias("canonical_url"))


@query("SELECT page_id, len(regexp_extract_all(html, '<li>', 0))::INTEGER AS n_records FROM pages WHERE len(regexp_extract_all(html, '<li>', 0)) >= 4")
def nav_records(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Records of the menu section: with thresholds of 4 and 2, the section whose containers are list items."""
    s = extract_sections(load(spark, sf_dir, "pages"), Extraction(min_freq=4, min_size=2))
    items = F.col("invariant_path").startswith("ul[]") | F.col("source_text").startswith("ul li")
    return s.filter(items).groupBy("page_id").agg(F.max("n_records").alias("n_records"))


@query("SELECT page_id, 0::BIGINT AS sections FROM pages")
def default_thresholds_empty(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Negative control: at the default thresholds the given pages have no record section."""
    p = load(spark, sf_dir, "pages")
    s = extract_sections(p).groupBy("page_id").agg(F.count(F.lit(1)).alias("n"))
    return p.select("page_id").join(s, "page_id", "left").select("page_id", F.coalesce("n", F.lit(0)).cast("long").alias("sections"))


@query("SELECT page_id, len(regexp_extract_all(html, '<li><a href=\"[^\"]*\">[^<]*</a></li>', 0))::BIGINT AS freq, 2 AS size FROM pages WHERE html LIKE '%<li>%'")
def struct_frequency(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Relational twin of the subtree miner: nodes with their structure ids, grouped; the menu item's structure."""
    p = load(spark, sf_dir, "pages")
    n = dom.dom_nodes(p).select("page_id", "node", "tag", "size")
    ids = dom.node_codes(p).select("page_id", F.posexplode("codes").alias("node", "struct_id"))
    c = dom.structure_counts(n.join(ids, ["page_id", "node"]))
    li = n.filter("tag = 'li'").join(ids, ["page_id", "node"]).select("page_id", "struct_id").distinct()
    return c.join(li, ["page_id", "struct_id"]).select("page_id", "freq", "size")


@query("""SELECT * FROM (VALUES ('code', 4, 3), ('code', 5, 2), ('code', 6, 1), ('pattern', 6, 3), ('record', 2, 1), ('record', 10, 1), ('record', 18, 1), ('record', 28, 1), ('record', 36, 28), ('nodes', 46, 1)) AS t(kind, node, value)""")
def worked_example_records(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The worked example with nodes numbered from 1: codes of the first avatar, the first pattern, containers and what they lie in."""
    from ugcminer.functions import tree

    t = tree.tree_of(worked_example())
    ids = tree.structure_ids(t)
    codes = tree.local_codes(ids, t)
    first = tree.mine_sequences(codes, 5, 3)[0]
    s = tree.sections(t, [first], "lca", 5)[0]
    up = tree.nesting(t, s.records)
    rows = [("code", i + 1, codes[i]) for i in (3, 4, 5)] + [("pattern", first.freq, first.size), ("nodes", len(t), s.root + 1)]
    rows += [("record", r + 1, s.records[u] + 1 if u >= 0 else s.root + 1) for r, u in zip(s.records, up, strict=True)]
    return spark.createDataFrame(rows, "kind string, node int, value int")


@query("""WITH w AS (SELECT doc_id, lower(unnest(regexp_extract_all(text, '\\p{L}+', 0))) AS w FROM documents), n AS (SELECT count(*) AS docs FROM documents),
 c AS (SELECT w, count(*) AS n, count(DISTINCT doc_id) AS df FROM w GROUP BY 1 ORDER BY n DESC, w LIMIT 25)
 SELECT w, n, df, round(ln((docs + 1) / (df + 1)), 9) AS idf FROM c, n""")
def tfidf_top_terms(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Vocabulary and inverse document frequency of the term baseline, on the documents."""
    d = load(spark, sf_dir, "documents").select("doc_id", F.explode(F.transform(F.regexp_extract_all("text", F.lit("\\p{L}+"), F.lit(0)), lambda w: F.lower(w))).alias("w"))
    top = top_terms(d, 25)
    df = d.join(F.broadcast(top.select("w")), "w").groupBy("w").agg(F.countDistinct("doc_id").alias("df"))
    docs = load(spark, sf_dir, "documents").agg(F.count(F.lit(1)).alias("docs"), F.lit(1).alias("one"))
    return top.join(df, "w").withColumn("one", F.lit(1)).join(docs, "one").select("w", "n", "df", F.round(F.log((F.col("docs") + 1) / (F.col("df") + 1)), 9).alias("idf"))


@query("""WITH t AS (SELECT lang, lower(regexp_replace(text, '[^\\p{L}]+', '', 'g')) AS s FROM documents),
 g AS (SELECT lang, unnest(list_transform(range(1, length(s) - 1), lambda i: substr(s, i, 3))) AS gram FROM t WHERE length(s) > 2)
 SELECT lang, gram, count(*) AS n FROM g GROUP BY 1, 2""")
def ngram_counts_lang(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = load(spark, sf_dir, "documents")
    return d.select("lang", F.explode(char_ngrams(letters(F.col("text")))).alias("gram")).groupBy("lang", "gram").agg(F.count(F.lit(1)).alias("n"))


@query("""WITH h AS (SELECT lower(regexp_extract(url, '^[A-Za-z][A-Za-z0-9+.-]*://([^/?#]*)', 1)) AS host FROM pages)
 SELECT host, (('0x' || substr(md5(host), 1, 8))::BIGINT % 10)::INTEGER AS fold, count(*) AS pages FROM h GROUP BY 1, 2""")
def fold_by_host(spark: SparkSession, sf_dir: str) -> DataFrame:
    h = load(spark, sf_dir, "pages").select(host(F.col("url")).alias("host"))
    return h.groupBy("host").agg(F.count(F.lit(1)).alias("pages")).select("host", fold_of(F.col("host")).alias("fold"), "pages")


@query("SELECT page_id, len(regexp_extract_all(html, '<li>', 0))::INTEGER AS freq FROM pages WHERE len(regexp_extract_all(html, '<li>', 0)) >= 4")
def menu_patterns(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Most frequent pattern of two nodes on each page: the menu item and its link."""
    p = frequent_patterns(load(spark, sf_dir, "pages"), min_freq=4, min_size=2)
    return p.filter("size = 2").groupBy("page_id").agg(F.max("freq").alias("freq"))


@query()
def pattern_forms(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Patterns found by each miner on thread pages: pages with any, patterns, and the size of the largest."""
    from ugcminer.sources.fixtures import thread_pages

    pages = thread_pages(spark, sf_dir).cache()
    out = None
    for kind, signal in (("subtrees", "structure"), ("sequences", "structure"), ("sequences", "path"), ("siblings", "structure")):
        f = frequent_patterns(pages, kind, signal=signal).agg(F.lit(kind).alias("kind"), F.lit(signal).alias("signal"), F.countDistinct("page_id").alias("pages"), F.count(F.lit(1)).alias("patterns"), F.max("size").alias("largest"))
        out = f if out is None else out.unionByName(f)
    return out
