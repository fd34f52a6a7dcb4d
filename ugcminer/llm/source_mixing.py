"""Mix sources to target weights by a time-varying curriculum.

1. Each source's weight schedule, linear between knots over training time [0, 1], is integrated to its share.
2. Targets fill up: no source gives more than ``cap`` times its size, and what it cannot give is shared out again by
   weight. The final level is one closed formula over the sources in the order in which they reach their cap.
3. A source is read in a fixed pseudo-random order, again and again, until its target is met; the last document of the
   last reading may be cut. The running size within a source is a two-level sum over hash slots, so a source with a
   third of all rows is summed by many tasks.
4. The cumulative demand of a source at time t is its target times the integrated schedule; inverting it at the running
   size gives each copy's training position. A range sort by position yields the training order.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ugcminer.plans.runtime import materialise

SPACE = "[\\x20\\x09-\\x0D]+"
CAP = 3
#: Times and factors of the weight schedules, dealt to the sources in turn: falling, even and rising. Each integrates to 1.
SHAPES = (((0.0, 1.5), (1.0, 0.5)), ((0.0, 1.0), (1.0, 1.0)), ((0.0, 0.5), (1.0, 1.5)))
WEIGHTS = (1, 2, 3)


def n_words(text: str) -> Column:
    return F.size(F.array_remove(F.split(F.coalesce(F.col(text), F.lit("")), SPACE), "")).cast("long")


def integral(knots: Sequence[tuple[float, float]]) -> float:
    return sum((t1 - t0) * (w0 + w1) / 2 for (t0, w0), (t1, w1) in zip(knots, knots[1:], strict=False))


def demand_time(knots: Sequence[tuple[float, float]], part: Column) -> Column:
    """The time at which the integrated schedule reaches ``part`` of its total."""
    total, done, out = integral(knots), 0.0, None
    for (t0, w0), (t1, w1) in zip(knots, knots[1:], strict=False):
        area = (t1 - t0) * (w0 + w1) / 2
        if not area:
            continue
        left = F.greatest(F.lit(0.0), part * total - done)
        slope = (w1 - w0) / (t1 - t0)
        root = left / w0 if not slope else (F.sqrt(F.greatest(F.lit(0.0), w0 * w0 + 2 * slope * left)) - w0) / slope
        here = F.least(F.lit(t1), t0 + root)
        done += area
        out = F.when(part * total <= done, here) if out is None else out.when(part * total <= done, here)
    return F.lit(1.0) if out is None else out.otherwise(F.lit(float(knots[-1][0])))


def targets(sizes: DataFrame, source: str, weights: Sequence[float] = WEIGHTS, shapes: Sequence = SHAPES, cap: int = CAP) -> DataFrame:
    """source_size, share, shape number and target of each source. One row a source: its windows see sources, not documents."""
    ordered = Window.orderBy(F.col(source).asc_nulls_last())
    s = sizes.groupBy(source).agg(F.sum("size").cast("long").alias("source_size")).withColumn("__k", F.row_number().over(ordered) - 1)
    share = F.element_at(F.array(*(F.lit(float(w * integral(k))) for w in weights for k in shapes)), (F.col("__k") % len(weights) * len(shapes) + F.col("__k") % len(shapes) + 1).cast("int"))
    s = s.withColumns({"share": share, "shape": (F.col("__k") % len(shapes)).cast("int")})
    full = Window.orderBy((F.col("source_size") * cap / F.col("share")).asc(), "__k")
    before, after = full.rowsBetween(Window.unboundedPreceding, -1), full.rowsBetween(0, Window.unboundedFollowing)
    left = F.sum("source_size").over(Window.partitionBy()) - cap * F.coalesce(F.sum("source_size").over(before), F.lit(0))
    s = s.withColumn("__level", left / F.sum("share").over(after)).withColumn("__open", F.col("__level") * F.col("share") <= cap * F.col("source_size"))
    level = F.min(F.when(F.col("__open"), F.struct("__rank", "__level"))).over(Window.partitionBy())["__level"]
    s = s.withColumn("__rank", F.row_number().over(full)).withColumn("__final", level)
    target = F.least(F.col("__final") * F.col("share"), (cap * F.col("source_size")).cast("double"))
    return s.select(F.col(source).alias("__source"), "source_size", "share", "shape", F.coalesce(target, F.lit(0.0)).alias("target"))


def mixed(docs: DataFrame, source: str = "source", text: str = "text", key: str = "doc_id", weights: Sequence[float] = WEIGHTS, shapes: Sequence = SHAPES, cap: int = CAP, carry: Sequence[str] = (), slots: int = 4096, tag: str = "query") -> DataFrame:
    """``key``, ``carry``, size, source_size, target, taken and __before (words of the source read before this document).

    Null texts have size 0; a null source is a source of its own, ordered last; repeated rows are separate documents
    (equal keys are ordered by size, so reruns agree); an empty table gives an empty result; columns not named are not read.
    """
    src = docs.select(F.col(key).alias("__key"), F.col(source).alias("__source"), n_words(text).alias("size"), *(F.col(c).alias(f"__c_{i}") for i, c in enumerate(carry)))
    src = materialise(src.withColumn("__order", F.md5(F.coalesce(F.col("__key").cast("string"), F.lit("")))).withColumn("__slot", F.floor(F.conv(F.substring("__order", 1, 8), 16, 10).cast("long") * slots / F.lit(1 << 32)).cast("int")), tag)
    t = targets(src, "__source", weights, shapes, cap)
    per_slot = src.groupBy("__source", "__slot").agg(F.sum("size").alias("__sum"))
    base = F.coalesce(F.sum("__sum").over(Window.partitionBy("__source").orderBy("__slot").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    per_slot = per_slot.select(F.col("__source").alias("__s"), F.col("__slot").alias("__k"), base.alias("__base"))
    inner = F.coalesce(F.sum("size").over(Window.partitionBy("__source", "__slot").orderBy("__order", F.col("__key").asc_nulls_last(), "size").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    j = src.withColumn("__inner", inner).join(per_slot, F.col("__source").eqNullSafe(F.col("__s")) & (F.col("__slot") == F.col("__k")))
    t = t.withColumnRenamed("__source", "__t")
    j = j.join(t, F.col("__source").eqNullSafe(F.col("__t")))
    before = F.col("__base") + F.col("__inner")
    words = F.round("target").cast("long")
    turns = F.when(F.col("source_size") > 0, F.floor(words / F.greatest(F.col("source_size"), F.lit(1)))).otherwise(F.lit(0)).cast("long")
    rest = words - turns * F.col("source_size")
    extra = F.least(F.col("size"), F.greatest(F.lit(0), rest - before))
    return j.select(F.col("__key").alias(key), *(F.col(f"__c_{i}").alias(c) for i, c in enumerate(carry)), "size", "source_size", "target", (turns * F.col("size") + extra).cast("long").alias("taken"), "shape", turns.alias("turns"), extra.cast("long").alias("extra"), before.cast("long").alias("__before"))


def position(turn: Column, shapes: Sequence = SHAPES) -> Column:
    """Training position in [0, 1] of a document's copy in reading ``turn`` (from 0)."""
    part = F.when(F.col("target") > 0, (turn * F.col("source_size") + F.col("__before")) / F.col("target")).otherwise(F.lit(0.0))
    out = F.lit(None).cast("double")
    for k, knots in enumerate(shapes):
        out = F.when(F.col("shape") == k, demand_time(knots, part)).otherwise(out)
    return out


def mix_report(docs: DataFrame, tag: str = "query") -> DataFrame:
    """doc_id, size, source_size, target, taken and the position of the first copy; every document, in training order."""
    m = mixed(docs, tag=tag).withColumn("position", F.when(F.col("taken") > 0, F.round(position(F.lit(0)), 6)))
    return m.select("doc_id", "size", "source_size", "target", "taken", "position").orderBy(F.col("position").asc_nulls_last(), "doc_id")


def mix_documents(docs: DataFrame, text: str = "text", key: str = "doc_id", source: str = "source", tag: str = "query", **how) -> DataFrame:
    """The training stream: the columns of ``docs``, a row for each copy that the mix takes, sorted by position.

    A document of which the last reading takes only a part comes with its first words; n_chars follows, if there is one.
    ``docs`` is written once with row numbers, so decisions are made on narrow rows and joined back.
    """
    base = materialise(docs.withColumn("__row", F.monotonically_increasing_id()), tag)
    m = mixed(base, source=source, text=text, key=key, carry=["__row"], tag=tag, **how).filter("turns > 0 OR extra > 0")
    copies = F.explode(F.sequence(F.lit(0).cast("long"), F.col("turns") - F.when(F.col("extra") > 0, 0).otherwise(1)))
    m = m.select("__row", "turns", "extra", "size", "target", "source_size", "__before", "shape", copies.alias("__turn"))
    part = (F.col("__turn") == F.col("turns")) & (F.col("extra") < F.col("size"))
    m = m.select("__row", "__turn", position(F.col("__turn"), how.get("shapes", SHAPES)).alias("__at"), F.when(part, F.col("extra")).alias("__first"))
    words = F.split(text, "(?<=[\\x20\\x09-\\x0D])(?=[^\\x20\\x09-\\x0D])")  # each with the white space behind it
    lead = F.col(text).rlike("^[\\x20\\x09-\\x0D]").cast("int")
    head = F.array_join(F.slice(words, 1, F.col("__first").cast("int") + lead), "")
    j = base.join(m, "__row")
    cut = F.col("__first").isNotNull()
    j = j.withColumn(text, F.when(cut, head).otherwise(F.col(text)))
    if "n_chars" in docs.columns:
        j = j.withColumn("n_chars", F.when(cut, F.length(text)).otherwise(F.col("n_chars")).cast(docs.schema["n_chars"].dataType))
    return j.orderBy("__at", key, "__turn").select(*docs.columns)


ORACLE = """
WITH d AS (SELECT doc_id, source, len(regexp_extract_all(coalesce(text, ''), '[^\\x20\\x09-\\x0D]+'))::BIGINT AS size FROM documents),
s AS (SELECT source, sum(size)::BIGINT AS source_size, row_number() OVER (ORDER BY source NULLS LAST) - 1 AS k FROM d GROUP BY 1),
w AS (SELECT *, (k % 3 + 1)::DOUBLE AS share, (k % 3)::INT AS shape FROM s),
o AS (SELECT *, row_number() OVER f AS r, sum(source_size) OVER () - 3 * coalesce(sum(source_size) OVER (f ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS left_,
             sum(share) OVER (f ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS rest FROM w WINDOW f AS (ORDER BY source_size * 3 / share, k)),
l AS (SELECT arg_min(left_ / rest, r) AS level FROM o WHERE left_ / rest * share <= 3 * source_size),
t AS (SELECT source, source_size, shape, least(level * share, (3 * source_size)::DOUBLE) AS target FROM o, l),
b AS (SELECT d.doc_id, d.size, t.source_size, t.target, t.shape, round(t.target)::BIGINT AS words,
             coalesce(sum(d.size) OVER (PARTITION BY d.source ORDER BY md5(coalesce(d.doc_id::VARCHAR, '')), d.doc_id, d.size ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::BIGINT AS before
      FROM d JOIN t ON d.source IS NOT DISTINCT FROM t.source),
k AS (SELECT *, CASE WHEN source_size > 0 THEN words // source_size ELSE 0 END AS turns FROM b),
x AS (SELECT *, turns * size + least(size, greatest(0, words - turns * source_size - before)) AS taken,
             CASE WHEN target > 0 THEN before / target ELSE 0 END AS p FROM k)
SELECT doc_id, size, source_size, target, taken::BIGINT AS taken,
       CASE WHEN taken > 0 THEN round(CASE shape WHEN 0 THEN (1.5 - sqrt(greatest(0, 2.25 - 2 * p))) WHEN 1 THEN least(1, p)
                                      ELSE (sqrt(0.25 + 2 * p) - 0.5) END, 6) END AS position
FROM x
"""
