"""Page queue: waits until comments have gathered, first visits and re-visits.

Times are seconds as doubles. A single server works in order of arrival. Its start times have a closed form: with service
times S and arrivals A in order, start_n = S_1 + .. + S_(n-1) + max over k <= n of (A_k - (S_1 + .. + S_(k-1))), a running
sum and a running maximum; no loop. At scale both are prefix scans over ranges, see :func:`fifo_schedule`.
"""

from __future__ import annotations

import math
from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ugcminer.plans.runtime import materialise

COMMENTS, MAX_VISITS, TARGET_HOURS = 10, 3, 3.41
SLOT_S = 86_400.0


def seconds(ts: Column) -> Column:
    """Seconds since the epoch with fractions; timestamps without zone count as UTC."""
    return F.unix_micros(ts.cast("timestamp")) / F.lit(1e6)


def digest_unit(salt: str, *keys: Column) -> Column:
    """A number in (0, 1) that depends on the keys alone."""
    text = F.concat_ws(":", F.lit(salt), *(k.cast("string") for k in keys))
    return (F.conv(F.substring(F.md5(text), 1, 8), 16, 10).cast("double") + 0.5) / float(1 << 32)


def accumulation_time(arrivals: DataFrame, article: str = "article_id", ts: str = "comment_ts", comments: int = COMMENTS) -> DataFrame:
    """Mean and deviation, in hours, of the time from an article's first comment to its ``comments``-th.

    Articles with fewer comments are left out and counted in ``short``.
    """
    # Each map task hands on the first ``comments`` rows of an article at most, so a much-commented one is no hot spot.
    order = Window.partitionBy(article).orderBy("s")
    t = arrivals.select(article, seconds(F.col(ts)).alias("s")).withColumn("k", F.row_number().over(order)).filter(F.col("k") <= comments)
    per = t.groupBy(article).agg(((F.max(F.when(F.col("k") == comments, F.col("s"))) - F.min("s")) / 3600).alias("hours"))
    return per.agg(F.avg("hours").alias("mean_hours"), F.stddev("hours").alias("sd_hours"), F.count("hours").alias("articles"), F.count_if(F.col("hours").isNull()).alias("short"))


def arrival_rate(target_wait: float, mean_service: float, second_moment: float | None = None, model: str = "mg1") -> float:
    """The arrival rate at which the mean wait in the queue is ``target_wait`` (units of one over the time unit).

    mm1: exponential service; md1: constant; mg1: any, by its second moment.
    """
    if target_wait <= 0:
        return 0.0
    moments = {"mm1": 2 * mean_service**2, "md1": mean_service**2, "mg1": second_moment}
    if model not in moments:
        raise ValueError("model must be mm1, md1 or mg1")
    m2 = moments[model]
    if m2 is None:
        raise ValueError("mg1 needs the second moment of the service time")
    return 2 * target_wait / (m2 + 2 * target_wait * mean_service)


def mean_wait(rate: float, mean_service: float, second_moment: float) -> float:
    """Mean wait of the queue at a rate; infinite where it overflows."""
    load = rate * mean_service
    return math.inf if load >= 1 else rate * second_moment / (2 * (1 - load))


def effective_rate(rate: float, retry: float, max_visits: int = MAX_VISITS) -> float:
    """Load with re-visits: each visit but the last is retried with probability ``retry``."""
    return rate * sum(retry**k for k in range(max_visits))


def _ordered(df: DataFrame, order: Sequence[str], by: Sequence[str]):
    return Window.partitionBy(*by).orderBy(*order)


def fifo_schedule(feed: DataFrame, arrival: str = "arrival_s", service: str = "service_s", order: Sequence[str] = ("arrival_s", "page_id"), by: Sequence[str] = (), slots: float | None = SLOT_S, tag: str = "query") -> DataFrame:
    """``feed`` with start_s, wait_s and depart_s of a first-come server (one for each value of ``by``, or one in all).

    Arrivals are cut into time slots of ``slots`` seconds: each slot is scanned by itself, the slots' totals (a row each) are
    scanned, and what they carry is added: max-plus prefix sums in two levels, so no task sees the whole feed. With None one
    window orders each server's feed, for small ones.
    """
    s, a = F.col(service), F.col(arrival)
    if slots is None:
        w = _ordered(feed, order, by)
        before = F.coalesce(F.sum(s).over(w.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0.0))
        f = feed.withColumn("__b", before)
        f = f.withColumn("start_s", F.col("__b") + F.max(a - F.col("__b")).over(w.rowsBetween(Window.unboundedPreceding, 0))).drop("__b")
    else:
        f = feed.withColumn("__slot", F.floor(a / slots))
        w = _ordered(f, order, [*by, "__slot"])
        f = f.withColumn("__b", F.coalesce(F.sum(s).over(w.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0.0)))
        f = f.withColumn("__m", F.max(a - F.col("__b")).over(w.rowsBetween(Window.unboundedPreceding, 0)))
        f = materialise(f, tag)
        t = f.groupBy(*by, "__slot").agg(F.sum(s).alias("__sum"), F.max("__m").alias("__peak"))
        v = Window.partitionBy(*by).orderBy("__slot")
        t = t.withColumn("__base", F.coalesce(F.sum("__sum").over(v.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0.0)))
        t = t.withColumn("__carry", F.max(F.col("__peak") - F.col("__base")).over(v.rowsBetween(Window.unboundedPreceding, -1)))
        f = f.join(t.select(*by, "__slot", "__base", "__carry"), [*by, "__slot"])
        f = f.withColumn("start_s", F.col("__base") + F.col("__b") + F.greatest(F.col("__m") - F.col("__base"), F.col("__carry"))).drop("__slot", "__b", "__m", "__base", "__carry")
    return f.withColumns({"wait_s": F.col("start_s") - a, "depart_s": F.col("start_s") + s})


def throttle(feed: DataFrame, rate: float, arrival: str = "arrival_s", order: Sequence[str] = ("arrival_s", "page_id"), by: Sequence[str] = (), slots: float | None = SLOT_S) -> DataFrame:
    """Admission at no more than ``rate`` a second: ``admit_s`` is the start at a server that takes 1 / rate for each page."""
    spaced = fifo_schedule(feed.withColumn("__gap", F.lit(1.0 / rate)), arrival, "__gap", order, by, slots)
    return spaced.withColumn("admit_s", F.col("start_s")).drop("__gap", "start_s", "wait_s", "depart_s")


def admit_share(feed: DataFrame, share: float, page: str = "page_id") -> DataFrame:
    """The part of a feed that a crawl takes on, the same pages each time: thins the arrivals, which stay as irregular as they were."""
    return feed.filter(digest_unit("admit", F.col(page)) < share)


def immediate(feed: DataFrame, arrival: str = "arrival_s") -> DataFrame:
    """Baseline: each page is visited once, when it arrives."""
    return feed.withColumns({"attempt": F.lit(1), "enqueue_s": F.col(arrival), "visit_s": F.col(arrival)})


def fixed_delay(feed: DataFrame, hours: float, arrival: str = "arrival_s") -> DataFrame:
    """Baseline: each page is visited once, a fixed time after its arrival."""
    return feed.withColumns({"attempt": F.lit(1), "enqueue_s": F.col(arrival), "visit_s": F.col(arrival) + hours * 3600})


def comments_at_visit(visits: DataFrame, arrivals: DataFrame, visit: str = "visit_s", article: str = "article_id", comment: str = "comment_s", start: str = "arrival_s", slot_s: float = 86_400.0) -> DataFrame:
    """``visits`` with ``available``: comments of the article from ``start`` up to the visit. As-of by union
    and running counts, inside time slots of an article and between them, so a much-commented article is many tasks.

    ``visits`` needs article, ``start`` and the visit time. Repeated visit rows each get their count.
    """
    key = visits.withColumn("__id", F.monotonically_increasing_id())
    key = materialise(key)
    point = lambda t, k: key.select(F.col(article).alias("__a"), F.col(t).alias("__t"), F.lit(k).alias("__kind"), "__id")
    c = arrivals.select(F.col(article).alias("__a"), F.col(comment).alias("__t"), F.lit(1).alias("__kind"), F.lit(None).cast("long").alias("__id"))
    # Comments at the very start count, as do those at the moment of the visit.
    marks = point(start, 0).union(c).union(point(visit, 2))
    marks = marks.withColumn("__slot", F.floor(F.col("__t") / slot_s))
    inside = Window.partitionBy("__a", "__slot").orderBy("__t", "__kind").rowsBetween(Window.unboundedPreceding, 0)
    is_comment = F.col("__kind") == 1
    base = F.coalesce(F.sum("__c").over(Window.partitionBy("__a").orderBy("__slot").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    before = marks.groupBy("__a", "__slot").agg(F.count_if(is_comment).alias("__c")).select(F.col("__a").alias("__x"), F.col("__slot").alias("__k"), base.alias("__base"))
    n = marks.withColumn("__in", F.count_if(is_comment).over(inside)).filter("__id IS NOT NULL")
    n = n.join(before, F.col("__a").eqNullSafe(F.col("__x")) & (F.col("__slot") == F.col("__k"))).withColumn("__n", F.col("__base") + F.col("__in"))
    seen = n.groupBy("__id").agg((F.max(F.when(F.col("__kind") == 2, F.col("__n"))) - F.max(F.when(F.col("__kind") == 0, F.col("__n")))).alias("available"))
    return key.join(seen, "__id").drop("__id")


#: Chances of external failures of a visit (ours; the method names the causes only).
FAILURES = {"login": 0.02, "popup": 0.02, "load": 0.03}


def visit_outcome(visits: DataFrame, page: str = "page_id", needed: int = COMMENTS, failures: dict[str, float] = FAILURES, loader: float = 0.95) -> DataFrame:
    """``visits`` (with attempt, available) and loader_found, failure, detected and outcome.

    Failures and found loaders depend on digests of page and attempt. A page's comments are detected if it loads, a
    loader is found and at least ``needed`` comments are there. Outcomes: found, scarce, no_loader, or the failure.
    """
    u = digest_unit("failure", F.col(page), F.col("attempt"))
    cause, floor = F.lit(None).cast("string"), 0.0
    for name, p in failures.items():
        cause = F.when((u >= floor) & (u < floor + p), F.lit(name)).otherwise(cause)
        floor += p
    v = visits.withColumns({"failure": cause, "loader_found": digest_unit("loader", F.col(page)) < loader})
    v = v.withColumn("loader_found", F.col("loader_found") & ~F.coalesce(F.col("failure").isin("load", "login"), F.lit(False)))
    outcome = F.when(F.col("failure").isNotNull(), F.col("failure")).when(~F.col("loader_found"), "no_loader").when(F.col("available") < needed, "scarce").otherwise("found")
    return v.withColumn("outcome", outcome).withColumn("detected", F.when(F.col("outcome") == "found", F.col("available")).otherwise(F.lit(0)))


def revisit_rounds(feed: DataFrame, arrivals: DataFrame, service_s: float, max_visits: int = MAX_VISITS, needed: int = COMMENTS, slots: float | None = SLOT_S, failures: dict[str, float] = FAILURES, start: str = "arrival_s") -> DataFrame:
    """All visits of the queue with re-visits, one row for each (page, attempt).

    A page is put back if no comments were detected but a loader was found, at most until its ``max_visits``-th visit.
    Rounds are unrolled: the k-th round queues the pages put back by the round before at their departure, behind each
    other; the server is taken to be free for a round, which :mod:`ugcminer.streaming` does not assume.
    """
    todo = feed.withColumns({"enqueue_s": F.col("admit_s") if "admit_s" in feed.columns else F.col("arrival_s"), "service_s": F.lit(service_s)})
    out = None
    for attempt in range(1, max_visits + 1):
        s = fifo_schedule(todo, "enqueue_s", "service_s", ("enqueue_s", "page_id"), slots=slots).withColumn("visit_s", F.col("start_s")).withColumn("attempt", F.lit(attempt))
        v = materialise(visit_outcome(comments_at_visit(s, arrivals, start=start), needed=needed, failures=failures))
        out = v if out is None else out.unionByName(v)
        back = v.filter((F.col("detected") == 0) & F.col("loader_found"))
        todo = back.select(*feed.columns, F.col("depart_s").alias("enqueue_s"), "service_s")
    return out


def last_visits(visits: DataFrame, page: str = "page_id", up_to: int = MAX_VISITS) -> DataFrame:
    """The state of each page after at most ``up_to`` visits: its last visit."""
    return visits.filter(F.col("attempt") <= up_to).groupBy(page).agg(F.max_by(F.struct(*[c for c in visits.columns if c != page]), "attempt").alias("v")).select(page, "v.*")
