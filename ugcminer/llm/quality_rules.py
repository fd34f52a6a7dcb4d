"""Quality rules whose cutoffs adapt to each language and source; DataFrame functions only.

1. Counts of each whole text, all inside array expressions: no word is ever exploded or shuffled.
2. A mergeable quantile sketch of each rate per (language, source): counts in log-linear buckets, 16 to a doubling, so
   quantiles have a relative error of at most 1/16. Sketches merge by adding counts; small groups use the merged
   sketch of their language, and small languages that of all documents.
3. Fences from these quantiles alone. A rate's upper fence is the greater of its quantile at the level of ``RATES`` and
   third quartile + 3 * interquartile range, so a group with a smooth spread loses next to nothing, and one where almost
   all documents agree loses at most the share above the level. The mean word length has a lower fence of the same
   kind. Documents that the base rule rejects are in no sketch. The fences join back on (language, source), null-safe.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ugcminer.plans.runtime import materialise

SPACE = "[\\x20\\x09-\\x0D]+"
WINDOW = 5
MIN_GROUP = 200
#: Rate -> (level of its quantile in thousandths, whether low values are outliers too). Rates are integers: symbols and
#: repeated words or lines in thousandths, mean word length in hundredths of a character. Junk of symbols comes in
#: families, so up to a tenth of a group may be taken for it; some repetition is ordinary, so only a hundredth.
RATES = {"symbols": (900, False), "lines": (990, False), "repeats": (990, False), "length": (950, True)}
COUNTS = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")


def bucket(v: Column) -> Column:
    """Number of the log-linear bucket of an integer >= 0."""
    shift = F.length(F.bin(v)) - 5
    return F.when(v < 32, v).otherwise(shift * 16 + F.call_function("shiftright", v, shift.cast("int")))


def bucket_edge(b: Column, upper: bool) -> Column:
    shift = F.floor(b / 16).cast("int") - 1
    low = F.call_function("shiftleft", 16 + b % 16, shift)
    return F.when(b < 32, b).otherwise(low + F.call_function("shiftleft", F.lit(1).cast("long"), shift) - 1 if upper else low)


def with_counts(docs: DataFrame, text: str = "text", keep: tuple[str, ...] | None = None) -> DataFrame:
    """``__row`` (a struct of the ``keep`` columns, all if None), ``__lang``, ``__source`` and ``__q``, the counts and rates of each whole text (null: no words)."""
    row = F.struct(*(F.col(f"`{c}`") for c in (docs.columns if keep is None else keep)))
    d = docs.select(row.alias("__row"), F.col("lang").alias("__lang"), F.col("source").alias("__source"), F.coalesce(F.col(text), F.lit("")).alias("__q_text"))
    d = d.withColumns({
        "__q_words": F.array_remove(F.split("__q_text", SPACE), ""),
        "__q_lines": F.filter(F.split("__q_text", "\n"), lambda x: x.rlike("[^\\x20\\x09-\\x0D]")),
        "__q_symbols": F.length(F.regexp_replace("__q_text", "[^#*$%&|<>]+", "")).cast("long"),
    })
    d = d.withColumns({"__q_n": F.size("__q_words").cast("long"), "__q_chars": F.length(F.array_join("__q_words", "")).cast("long"), "__q_h": F.transform("__q_words", lambda w: F.xxhash64(w))})
    grams = F.transform(F.slice("__q_h", 1, F.greatest(F.lit(0), F.size("__q_h") - (WINDOW - 1))), lambda x, i: F.xxhash64(x, *(F.get("__q_h", i + k) for k in range(1, WINDOW))))
    d = d.withColumn("__q_g", grams)
    paired = F.sort_array(F.transform("__q_g", lambda x, i: F.struct(x.alias("g"), i.alias("i"))))
    d = d.withColumn("__q_s", F.when(F.size(F.array_distinct("__q_g")) < F.size("__q_g"), paired))

    def same(e: Column, j: Column) -> Column:
        return F.coalesce(F.get("__q_s", j)["g"] == e["g"], F.lit(False))

    at = F.sort_array(F.transform(F.filter("__q_s", lambda e, i: same(e, i - 1) | same(e, i + 1)), lambda e: e["i"]))
    start = F.struct(F.lit(-WINDOW).alias("last"), F.lit(0).alias("covered"))
    d = d.withColumn("__q_repeats", F.coalesce(F.aggregate(at, start, lambda a, x: F.struct(x.alias("last"), (a["covered"] + F.least(F.lit(WINDOW), x - a["last"])).alias("covered")), lambda a: a["covered"]), F.lit(0)).cast("long"))
    d = d.withColumn("__q_dup", (F.size("__q_lines") - F.size(F.array_distinct("__q_lines"))).cast("long"))
    n, chars, one = F.col("__q_n"), F.col("__q_chars"), F.lit(1).cast("long")

    def rate(part: Column, whole: Column, scale: int) -> Column:
        return F.floor(part * scale / F.greatest(whole, one)).cast("long")

    q = F.struct(
        n.alias("n_words"), chars.alias("word_chars"), F.col("__q_symbols").alias("n_symbols"), F.col("__q_dup").alias("n_dup_lines"), F.col("__q_repeats").alias("n_repeat_words"),
        rate(F.col("__q_symbols"), chars, 1000).alias("symbols"), rate(F.col("__q_dup"), F.size("__q_lines").cast("long"), 1000).alias("lines"),
        rate(F.col("__q_repeats"), n, 1000).alias("repeats"), rate(chars, n, 100).alias("length"),
    )
    return d.select("__row", "__lang", "__source", q.alias("__q"))


def base_failed() -> Column:
    q = F.col("__q")
    return (q["n_words"] < 10) | (100 * q["n_repeat_words"] > 20 * q["n_words"])


def sketches(counted: DataFrame) -> DataFrame:
    """Bucket counts of each rate for (language, source), for the language and for all: level 0, 1, 2."""
    rates = F.explode(F.array(*(F.struct(F.lit(m).alias("rate"), bucket(F.col("__q")[m]).alias("bucket")) for m in RATES)))
    base = counted.filter(~base_failed()).select(F.col("__lang").alias("g_lang"), F.col("__source").alias("g_source"), rates.alias("r")).groupBy("g_lang", "g_source", "r.rate", "r.bucket").agg(F.count(F.lit(1)).alias("n"))
    nothing = F.lit(None).cast("string")
    levels = F.explode(F.array(*(F.struct(F.lit(k).alias("level"), (F.col("g_lang") if k < 2 else nothing).alias("lang"), (F.col("g_source") if k < 1 else nothing).alias("source")) for k in range(3))))
    return base.withColumn("l", levels).groupBy("l.level", "l.lang", "l.source", "rate", "bucket").agg(F.sum("n").alias("n"))


def fences(sketch: DataFrame) -> DataFrame:
    """One row for each (level, lang, source): its number of documents and the fences of each rate."""
    pairs = F.sort_array(F.collect_list(F.struct("bucket", "n")))
    g = sketch.groupBy("level", "lang", "source", "rate").agg(pairs.alias("b"), F.sum("n").alias("docs"))

    def quantile(level: Column) -> Column:
        step = lambda a, x: F.struct((a["cum"] + x["n"]).alias("cum"), F.when(a["hit"].isNull() & ((a["cum"] + x["n"]) * 1000 >= F.col("docs") * level), x["bucket"]).otherwise(a["hit"]).alias("hit"))
        return F.aggregate("b", F.struct(F.lit(0).cast("long").alias("cum"), F.lit(None).cast("long").alias("hit")), step, lambda a: a["hit"])

    level = F.lit(None).cast("int")
    for m, (at, _) in RATES.items():
        level = F.when(F.col("rate") == m, at).otherwise(level)
    low, high = lambda q: bucket_edge(quantile(q), False), lambda q: bucket_edge(quantile(q), True)
    g = g.select("level", "lang", "source", "rate", "docs", low(F.lit(250)).alias("q1"), high(F.lit(750)).alias("q3"), low(1000 - level).alias("least"), high(level).alias("most"))
    reach = 3 * (F.col("q3") - F.col("q1"))
    pick = []
    for m, (_, both) in RATES.items():
        pick.append(F.max(F.when(F.col("rate") == m, F.greatest(F.col("most"), F.col("q3") + reach))).alias(f"{m}_hi"))
        if both:
            pick.append(F.max(F.when(F.col("rate") == m, F.least(F.col("least"), F.col("q1") - reach))).alias(f"{m}_lo"))
    return g.groupBy("level", "lang", "source").agg(F.max("docs").alias("docs"), *pick)


def group_fences(counted: DataFrame, min_group: int = MIN_GROUP) -> DataFrame:
    """The fences that hold for each (language, source): its own, or the merged ones of its language, or of all."""
    f = fences(sketches(counted))
    limits = [c for c in f.columns if c.endswith(("_hi", "_lo"))]
    part = lambda k: f.filter(F.col("level") == k).select(F.col("lang").alias(f"l{k}"), F.col("source").alias(f"s{k}"), F.col("docs").alias(f"d{k}"), F.struct(*limits).alias(f"f{k}"), F.lit(1).alias(f"one{k}"))
    own, by_lang, every = part(0), part(1), part(2)
    j = own.join(by_lang, F.col("l0").eqNullSafe(F.col("l1"))).join(every, F.col("one0") == F.col("one2"))
    best = F.when(F.col("d0") >= min_group, F.col("f0")).when(F.col("d1") >= min_group, F.col("f1")).otherwise(F.col("f2"))
    return j.select(F.col("l0").alias("__f_lang"), F.col("s0").alias("__f_source"), best.alias("__f"))


def judged(counted: DataFrame, min_group: int = MIN_GROUP, tag: str = "query") -> DataFrame:
    """The rows of :func:`with_counts` with booleans ``__base_failed`` and ``__kept``.

    Null texts have no words and fail the base rule; null languages or sources form groups of their own; repeated rows
    are judged alike; an empty table gives an empty result. ``counted`` is written once, so texts are counted once and
    never shuffled.
    """
    counted = materialise(counted, tag)
    f = group_fences(counted, min_group)
    j = counted.join(f, F.col("__lang").eqNullSafe(F.col("__f_lang")) & F.col("__source").eqNullSafe(F.col("__f_source")), "left")
    q, inside = F.col("__q"), F.lit(True)
    for m, (_, both) in RATES.items():
        inside = inside & (q[m] <= F.col("__f")[f"{m}_hi"])
        if both:
            inside = inside & (q[m] >= F.col("__f")[f"{m}_lo"])
    # A group without fences has no document that the base rule keeps.
    return j.select(*counted.columns, base_failed().alias("__base_failed"), (~base_failed() & F.coalesce(inside, F.lit(False))).alias("__kept"))


def quality_filter(docs: DataFrame, tag: str = "query") -> DataFrame:
    """The rows of ``docs`` that keep all rules, with the columns of ``docs``, which may have any name.

    Null and empty texts go; nulls, ties, repeated rows and empty tables otherwise as in :func:`judged`.
    """
    return judged(with_counts(docs), tag=tag).filter("__kept").select(*(F.col(f"__row.`{c}`").alias(c) for c in docs.columns))


def quality_report(docs: DataFrame, tag: str = "query") -> DataFrame:
    """doc_id, the counts, ``base_failed`` and ``kept`` for every row; nulls and so on as in :func:`judged`."""
    return judged(with_counts(docs, keep=("doc_id",)), tag=tag).select("__row.doc_id", *(F.col("__q")[c].alias(c) for c in COUNTS), F.col("__base_failed").alias("base_failed"), F.col("__kept").alias("kept"))


ORACLE = """
WITH d AS (SELECT doc_id, lang, source, coalesce(text, '') AS t FROM documents),
w AS (SELECT doc_id, lang, source, t, regexp_extract_all(t, '[^\\x20\\x09-\\x0D]+') AS w,
             list_filter(string_split(t, chr(10)), lambda x: regexp_matches(x, '[^\\x20\\x09-\\x0D]')) AS l FROM d),
g AS (SELECT doc_id, i, array_to_string(w[i:i+4], ' ') AS g FROM (SELECT doc_id, w, unnest(range(1, len(w) - 3)) AS i FROM w)),
r AS (SELECT doc_id, count(DISTINCT p) AS n FROM (SELECT doc_id, unnest(range(i, i + 5)) AS p FROM
      (SELECT doc_id, i, count(*) OVER (PARTITION BY doc_id, g) AS c FROM g) WHERE c > 1) GROUP BY 1),
c AS (SELECT w.doc_id, lang, source, len(w)::BIGINT AS n_words, length(array_to_string(w, ''))::BIGINT AS word_chars,
             length(regexp_replace(t, '[^#*$%&|<>]+', '', 'g'))::BIGINT AS n_symbols,
             (len(l) - len(list_distinct(l)))::BIGINT AS n_dup_lines, coalesce(r.n, 0)::BIGINT AS n_repeat_words, len(l)::BIGINT AS n_lines
      FROM w LEFT JOIN r USING (doc_id)),
v AS (SELECT *, n_symbols * 1000 // greatest(word_chars, 1) AS symbols, n_dup_lines * 1000 // greatest(n_lines, 1) AS lines,
             n_repeat_words * 1000 // greatest(n_words, 1) AS repeats, word_chars * 100 // greatest(n_words, 1) AS length FROM c),
o AS (SELECT *, n_words < 10 OR 100 * n_repeat_words > 20 * n_words AS base_failed FROM v),
u AS (SELECT lang, source, rate, CASE WHEN x < 32 THEN x ELSE (length(bin(x)) - 5) * 16 + (x >> (length(bin(x)) - 5)) END AS b
      FROM (SELECT lang, source, unnest(['symbols', 'lines', 'repeats', 'length']) AS rate, unnest([symbols, lines, repeats, length]) AS x FROM o WHERE NOT base_failed)),
s AS (SELECT grouping(lang) + grouping(source) AS level, lang, source, rate, b, count(*) AS n FROM u
      GROUP BY GROUPING SETS ((lang, source, rate, b), (lang, rate, b), (rate, b))),
k AS (SELECT *, CASE rate WHEN 'symbols' THEN 900 WHEN 'length' THEN 950 ELSE 990 END AS p,
             1000 * sum(n) OVER (PARTITION BY level, lang, source, rate ORDER BY b) AS cum, sum(n) OVER (PARTITION BY level, lang, source, rate) AS docs FROM s),
q AS (SELECT level, lang, source, rate, any_value(docs) AS docs, min(b) FILTER (WHERE cum >= docs * 250) AS b1, min(b) FILTER (WHERE cum >= docs * 750) AS b3,
             min(b) FILTER (WHERE cum >= docs * (1000 - p)) AS bl, min(b) FILTER (WHERE cum >= docs * p) AS bh FROM k GROUP BY 1, 2, 3, 4),
e AS (SELECT level, lang, source, rate, docs, CASE WHEN b1 < 32 THEN b1 ELSE (16 + b1 % 16) << (b1 // 16 - 1) END AS q1,
             CASE WHEN b3 < 32 THEN b3 ELSE ((16 + b3 % 16) << (b3 // 16 - 1)) + (1::BIGINT << (b3 // 16 - 1)) - 1 END AS q3,
             CASE WHEN bl < 32 THEN bl ELSE (16 + bl % 16) << (bl // 16 - 1) END AS ql,
             CASE WHEN bh < 32 THEN bh ELSE ((16 + bh % 16) << (bh // 16 - 1)) + (1::BIGINT << (bh // 16 - 1)) - 1 END AS qh FROM q),
h AS (SELECT level, lang, source, rate, docs, greatest(qh, q3 + 3 * (q3 - q1)) AS hi, least(ql, q1 - 3 * (q3 - q1)) AS lo FROM e),
f AS (SELECT level, lang, source, any_value(docs) AS docs, max(hi) FILTER (WHERE rate = 'symbols') AS symbols_hi, max(hi) FILTER (WHERE rate = 'lines') AS lines_hi,
             max(hi) FILTER (WHERE rate = 'repeats') AS repeats_hi, max(hi) FILTER (WHERE rate = 'length') AS length_hi, max(lo) FILTER (WHERE rate = 'length') AS length_lo FROM h GROUP BY 1, 2, 3),
b AS (SELECT a.lang, a.source, CASE WHEN a.docs >= 200 THEN a WHEN l.docs >= 200 THEN l ELSE x END AS f
      FROM (FROM f WHERE level = 0) a JOIN (FROM f WHERE level = 1) l ON a.lang IS NOT DISTINCT FROM l.lang JOIN (FROM f WHERE level = 2) x ON true)
SELECT o.doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed,
       NOT base_failed AND coalesce(symbols <= f.symbols_hi AND lines <= f.lines_hi AND repeats <= f.repeats_hi AND length BETWEEN f.length_lo AND f.length_hi, false) AS kept
FROM o LEFT JOIN b ON o.lang IS NOT DISTINCT FROM b.lang AND o.source IS NOT DISTINCT FROM b.source
"""
