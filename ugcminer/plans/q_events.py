"""Queries of the queue: accumulation, rates, first-come schedules, visits and re-visits, audits."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ugcminer.operators import measures as m
from ugcminer.operators import queueing as q
from ugcminer.operators.sampling import dedup_urls, digest_sample, stratified_daily
from ugcminer.plans.entry import registrar
from ugcminer.plans.runtime import materialise
from ugcminer.sources import fixtures as fx
from ugcminer.sources.tables import load
from ugcminer.streaming.queue import queue_visits_batch

QUERIES, query = registrar()
SERVICE_S = 200.0
_HOURS = """SELECT round(avg(h), 6) AS mean_hours, round(stddev(h), 6) AS sd_hours, count(h) AS articles, count(*) - count(h) AS short FROM (
 SELECT k, max(CASE WHEN r = 10 THEN (epoch(ts) - f) / 3600 END) AS h FROM (
 SELECT {key} AS k, ts, row_number() OVER (PARTITION BY {key} ORDER BY ts) AS r, min(epoch(ts)) OVER (PARTITION BY {key}) AS f FROM events) GROUP BY k)"""


def _hours(df: DataFrame) -> DataFrame:
    t = q.accumulation_time(df)
    return t.select(F.round("mean_hours", 6).alias("mean_hours"), F.round("sd_hours", 6).alias("sd_hours"), "articles", "short")


@query(_HOURS.format(key="user_id"))
def accumulation_hours(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _hours(fx.comment_arrivals(spark, sf_dir))


@query(_HOURS.format(key="json_extract_string(props, '$.k')"))
def accumulation_hours_by_key(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = load(spark, sf_dir, "events")
    return _hours(e.select(F.get_json_object("props", "$.k").alias("article_id"), F.col("ts").cast("timestamp").alias("comment_ts")))


@query("""WITH w AS (SELECT avg(h) AS w FROM (SELECT user_id, max(CASE WHEN r = 10 THEN epoch(ts) END) - min(epoch(ts)) AS h FROM (SELECT user_id, ts, row_number() OVER (PARTITION BY user_id ORDER BY ts) AS r FROM events) GROUP BY 1 HAVING max(r) >= 10))
 SELECT model, round(1000000 * 2 * w / (m2 + 2 * w * 200), 6) AS rate_per_million_s FROM w, (VALUES ('mm1', 80000.0), ('md1', 40000.0), ('mg1', 60000.0)) AS v(model, m2)""")
def arrival_rate_target(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Arrival rates at which the mean wait is the measured accumulation time, by model of the service time (mean 200 s)."""
    hours = q.accumulation_time(fx.comment_arrivals(spark, sf_dir)).first()["mean_hours"]
    rows = [(name, round(1e6 * q.arrival_rate(hours * 3600, SERVICE_S, m2, name), 6)) for name, m2 in (("mm1", None), ("md1", None), ("mg1", 60000.0))]
    return spark.createDataFrame(rows, "model string, rate_per_million_s double")


_FIFO = """WITH o AS (SELECT event_id, epoch(ts) AS a, 200.0::DOUBLE AS s, coalesce(sum(200.0) OVER (ORDER BY epoch(ts), event_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::DOUBLE AS b FROM events)
 SELECT event_id, round(b + max(a - b) OVER (ORDER BY a, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) - a, 3) AS wait_s FROM o"""


def _waits(spark: SparkSession, sf_dir: str, slots: float) -> DataFrame:
    e = load(spark, sf_dir, "events").select("event_id", q.seconds(F.col("ts")).alias("arrival_s"), F.lit(SERVICE_S).alias("service_s"))
    return q.fifo_schedule(e, order=("arrival_s", "event_id"), slots=slots).select("event_id", F.round("wait_s", 3).alias("wait_s"))


@query(_FIFO)
def fifo_waits(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Waits at one server with constant service, by prefix scans in two levels, one task for each day."""
    return _waits(spark, sf_dir, q.SLOT_S)


@query(_FIFO)
def fifo_waits_two_level(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same waits from slots of an hour."""
    return _waits(spark, sf_dir, 3_600)


@query("""WITH o AS (SELECT event_id, epoch(ts) AS a, coalesce(sum(400.0) OVER (ORDER BY epoch(ts), event_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::DOUBLE AS b FROM events)
 SELECT event_id, round(b + max(a - b) OVER (ORDER BY a, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW), 3) AS admit_s FROM o""")
def throttled_feed(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Admission times at no more than one item in 400 seconds."""
    e = load(spark, sf_dir, "events").select("event_id", q.seconds(F.col("ts")).alias("arrival_s"))
    return q.throttle(e, 1 / 400, order=("arrival_s", "event_id")).select("event_id", F.round("admit_s", 3).alias("admit_s"))


_FEED = """u AS (SELECT count(DISTINCT user_id) AS n FROM events),
 f AS (SELECT p.page_id, p.page_id % u.n AS article_id, epoch(e.ts) AS arrival_s, lower(regexp_extract(url, '^[A-Za-z][A-Za-z0-9+.-]*://([^/?#]*)', 1)) AS host, event_type AS category FROM pages p JOIN events e ON e.event_id = p.page_id * 20, u)"""


@query(f"""WITH {_FEED} SELECT page_id, (SELECT count(*) FROM events e WHERE e.user_id = f.article_id AND epoch(e.ts) >= f.arrival_s AND epoch(e.ts) <= f.arrival_s + 86400)::BIGINT AS available FROM f""")
def comments_after_a_day(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Comments of each page's article at a visit one day after its arrival: as-of by a running count."""
    v = q.fixed_delay(fx.simulated_feed(spark, sf_dir), 24)
    return q.comments_at_visit(v, fx.comment_arrivals(spark, sf_dir)).select("page_id", "available")


_UNIT = "((('0x' || substr(md5('failure:' || page_id || ':1'), 1, 8))::BIGINT + 0.5) / 4294967296)"
_LOADER = "((('0x' || substr(md5('loader:' || page_id), 1, 8))::BIGINT + 0.5) / 4294967296 < 0.95)"
_OUTCOME = f"""WITH {_FEED}, a AS (SELECT page_id, (SELECT count(*) FROM events e WHERE e.user_id = f.article_id AND epoch(e.ts) >= f.arrival_s AND epoch(e.ts) <= f.arrival_s + 345600) AS available, {_UNIT} AS u, {_LOADER} AS l FROM f),
 o AS (SELECT page_id, CASE WHEN u < 0.02 THEN 'login' WHEN u < 0.04 THEN 'popup' WHEN u < 0.07 THEN 'load' WHEN NOT l THEN 'no_loader' WHEN available < 10 THEN 'scarce' ELSE 'found' END AS outcome FROM a)"""


def _four_days(spark: SparkSession, sf_dir: str) -> DataFrame:
    v = q.fixed_delay(fx.simulated_feed(spark, sf_dir), 96)
    return q.visit_outcome(q.comments_at_visit(v, fx.comment_arrivals(spark, sf_dir)))


@query(f"{_OUTCOME} SELECT page_id, outcome FROM o")
def visit_outcomes_asof(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _four_days(spark, sf_dir).select("page_id", "outcome")


@query(f"{_OUTCOME} SELECT outcome AS cause, count(*) AS pages, round(count(*) / sum(count(*)) OVER (), 9) AS share FROM o WHERE outcome <> 'found' GROUP BY 1")
def miss_causes(spark: SparkSession, sf_dir: str) -> DataFrame:
    v = _four_days(spark, sf_dir).filter("outcome <> 'found'").select(F.col("outcome").alias("cause"))
    return m.miss_causes(v).select("cause", "pages", F.round("share", 9).alias("share"))


def _setups(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame, float, float]:
    """(admitted feed, comments, target wait in seconds, service time in seconds).

    A page was published up to one target wait before it enters the feed. A visit takes as long as the feed lets pass
    between two pages, so the server could visit each page once. The rate of visits at which the mean wait is the target
    comes from :func:`q.arrival_rate`; re-visits take their share of it, and the feed is thinned to what is left for pages.
    """
    comments = fx.comment_arrivals(spark, sf_dir)
    target = q.accumulation_time(comments).first()["mean_hours"] * 3600
    feed = fx.simulated_feed(spark, sf_dir).withColumn("published_s", F.col("arrival_s") - q.digest_unit("published", F.col("page_id")) * target)
    c = feed.select("page_id", "article_id", "published_s").join(comments.select("article_id", F.col("comment_s").alias("c")), "article_id").filter("c >= published_s")
    rank = Window.partitionBy("page_id").orderBy("c")
    tenth = c.withColumn("k", F.row_number().over(rank)).filter(F.col("k") == q.COMMENTS).select("page_id", F.col("c").alias("ready_s"))
    feed = feed.join(tenth, "page_id", "left").withColumn("loader", q.digest_unit("loader", F.col("page_id")) < 0.95)
    feed = materialise(feed)
    late = F.coalesce(F.col("ready_s") > F.col("arrival_s") + target, F.lit(True)) & F.col("loader")
    n, lo, hi, retry = feed.agg(F.count(F.lit(1)), F.min("arrival_s"), F.max("arrival_s"), F.avg(late.cast("double"))).first()
    rate = n / max(1.0, hi - lo)
    pages = q.arrival_rate(target, 1 / rate, model="md1") / q.effective_rate(1.0, retry)
    return q.admit_share(feed, pages / rate), comments, target, 1 / rate


def _queue(feed: DataFrame, target: float, service: float, max_visits: int = q.MAX_VISITS) -> DataFrame:
    """Visits of the running crawl: as the queue is in its steady state, work of the target's length lies before the first page."""
    f = feed.select(F.col("arrival_s").alias("enqueue_s"), "page_id", "ready_s", "loader")
    return queue_visits_batch(f, service, backlog_s=target, max_visits=max_visits, failures=q.FAILURES)


def _audited(feed: DataFrame, policies: list[DataFrame], comments: DataFrame) -> DataFrame:
    """``feed`` with ``truth``: a page's comments at its audit, which is one time for all policies, the last visit that any of them makes."""
    last = reduce(DataFrame.unionByName, [v.select("page_id", "visit_s") for v in policies]).groupBy("page_id").agg(F.max("visit_s").alias("audit_s"))
    f = feed.join(last, "page_id", "left").withColumn("audit_s", F.coalesce("audit_s", "arrival_s"))
    return q.comments_at_visit(f, comments, visit="audit_s", start="published_s").withColumnRenamed("available", "truth")


def _audit_sample(feed: DataFrame, per_day: int = 100) -> DataFrame:
    """The pages that are audited: a stratified sample of each day's, whatever becomes of them."""
    return stratified_daily(feed.withColumn("day", F.to_date(F.timestamp_seconds("arrival_s"))), "page_id", "day", "category", per_day).drop("day")


def _scored(visits: DataFrame, audited: DataFrame, comments: DataFrame) -> DataFrame:
    """Scores of every audited page: what its last visit saw of what the audit sees; 0 where the visit found no comments."""
    v = visits.select("page_id", F.col("visit_s"), (F.col("outcome") == "found").alias("found"))
    v = audited.join(v, "page_id", "left").withColumns({"found": F.coalesce("found", F.lit(False)), "visit_s": F.coalesce("visit_s", "arrival_s")})
    a = q.comments_at_visit(v, comments, start="published_s")
    r = F.when(F.col("found"), F.col("available") / F.greatest(F.lit(1), F.col("truth"))).otherwise(F.lit(0.0))
    return a.select("page_id", r.alias("recall"), (2 * r / (1 + r)).alias("f1"))


@query()
def visit_policies_table(spark: SparkSession, sf_dir: str) -> DataFrame:
    """f1 and recall without a queue, with a fixed delay, and with the queue and one, two, three and five visits: means over the audit sample.

    ``mean_wait_hours`` is measured over the visits made, ``target_hours`` is what the arrival rate was chosen for.
    """
    feed, comments, target, service = _setups(spark, sf_dir)
    feed = materialise(feed)
    once = lambda v: q.visit_outcome(v.withColumn("available", F.when(F.col("ready_s") <= F.col("visit_s"), q.COMMENTS).otherwise(0)))
    three, five = (materialise(_queue(feed, target, service, k)) for k in (q.MAX_VISITS, 5))
    out = [("immediate", 1, v := once(q.immediate(feed)), v), ("fixed_delay", 1, v := once(q.fixed_delay(feed, target / 3600)), v)]
    out += [("queue", k, q.last_visits(v, up_to=k), v.filter(F.col("attempt") <= k)) for k, v in ((1, three), (2, three), (3, three), (5, five))]
    audited = materialise(_audited(_audit_sample(feed), [v for _, _, v, _ in out], comments))
    done = []
    for name, k, last, made in out:
        wait = made.agg((F.avg(F.col("visit_s") - F.col("enqueue_s")) / 3600).alias("mean_wait_hours"), F.lit(1).alias("one"))
        scores = _scored(last, audited, comments).agg(F.lit(name).alias("setup"), F.lit(k).alias("visits"), F.avg("f1").alias("f1"), F.avg("recall").alias("recall"), F.count(F.lit(1)).alias("pages"), F.lit(1).alias("one"))
        done.append(scores.join(wait, "one").drop("one").withColumn("target_hours", F.lit(target / 3600)))
    return reduce(DataFrame.unionByName, done)


def _unit(salt: str) -> str:
    return f"((('0x' || substr(md5('{salt}:' || page_id), 1, 8))::BIGINT + 0.5) / 4294967296)"


_ADMITTED = f"""{_FEED}, w AS (SELECT avg(h) AS target FROM (SELECT max(CASE WHEN r = 10 THEN epoch(ts) END) - min(epoch(ts)) AS h FROM (SELECT user_id, ts, row_number() OVER (PARTITION BY user_id ORDER BY ts) AS r FROM events) GROUP BY user_id)),
 p AS (SELECT f.*, target, arrival_s - {_unit("published")} * target AS published_s, {_LOADER} AS loader FROM f, w),
 c AS (SELECT page_id, epoch(ts) AS s, row_number() OVER (PARTITION BY page_id ORDER BY ts) AS r FROM p JOIN events e ON e.user_id = p.article_id AND epoch(e.ts) >= published_s),
 t AS (SELECT p.*, c.s AS ready_s FROM p LEFT JOIN c ON c.page_id = p.page_id AND r = 10),
 n AS (SELECT any_value(target) AS target, greatest(1.0, max(arrival_s) - min(arrival_s)) / count(*) AS service, avg(CASE WHEN loader AND coalesce(ready_s > arrival_s + target, true) THEN 1.0 ELSE 0.0 END) AS retry FROM t),
 k AS (SELECT *, 2 * target / (service * service + 2 * target * service) / (1 + retry + retry * retry) * service AS share FROM n),
 a AS (SELECT page_id, arrival_s, ready_s, loader, k.target, service FROM t, k WHERE {_unit("admit")} < share)"""


@query(f"""WITH {_ADMITTED},
 o AS (SELECT *, coalesce(sum(service) OVER (ORDER BY arrival_s, page_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS b FROM a),
 s AS (SELECT *, b + max(arrival_s - b) OVER (ORDER BY arrival_s, page_id ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS start_s FROM o),
 g AS (SELECT count(*) AS n, avg(start_s - arrival_s) AS mean_wait, max(start_s) - min(arrival_s) AS span, sum(start_s - arrival_s) AS area, sum(service) AS busy, any_value(target) AS target FROM s)
 SELECT n, round(mean_wait, 3) AS mean_wait, round(n / span, 9) AS rate, round(least(1.0, busy / span), 6) AS utilisation, round(n / span * mean_wait, 6) AS little_length, round(area / span, 6) AS mean_length, round(target, 3) AS target_wait FROM g""")
def queue_statistics(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Waiting time, utilisation and length of the queue at the first visits, by Little's law and by integration."""
    feed, _, target, service = _setups(spark, sf_dir)
    s = q.fifo_schedule(feed.withColumn("service_s", F.lit(service)))
    t = m.queue_stats(s.withColumns({"enqueue_s": F.col("arrival_s"), "visit_s": F.col("start_s")})).withColumn("target_wait", F.lit(target))
    digits = {"mean_wait": 3, "rate": 9, "utilisation": 6, "little_length": 6, "mean_length": 6, "target_wait": 3}
    return t.withColumns({name: F.round(name, k) for name, k in digits.items()})


def _served(u: str, start: str, loader: str, ready: str) -> str:
    """Outcome of a visit, failures first."""
    return f"CASE WHEN {u} < 0.02 THEN 'login' WHEN {u} < 0.04 THEN 'popup' WHEN {u} < 0.07 THEN 'load' WHEN NOT {loader} THEN 'no_loader' WHEN {ready} <= {start} THEN 'found' ELSE 'scarce' END"


def _round(k: int) -> str:
    """SQL of the k-th round: those put back by the round before, first come first served, and what became of them."""
    todo = "SELECT page_id, arrival_s AS e, ready_s, loader, service FROM a" if k == 1 else f"SELECT page_id, start_s + service AS e, ready_s, loader, service FROM v{k - 1} WHERE loader AND outcome IN ('scarce', 'popup')"
    u = f"((('0x' || substr(md5('failure:' || page_id || ':{k}'), 1, 8))::BIGINT + 0.5) / 4294967296)"
    return f"""q{k} AS ({todo}), b{k} AS (SELECT *, coalesce(sum(service) OVER (ORDER BY e, page_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS b FROM q{k}),
 s{k} AS (SELECT *, b + max(e - b) OVER (ORDER BY e, page_id ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS start_s FROM b{k}),
 v{k} AS (SELECT *, {k} AS attempt, {_served(u, "start_s", "loader", "ready_s")} AS outcome FROM s{k})"""


@query(f"""WITH {_ADMITTED}, {_round(1)}, {_round(2)}, {_round(3)}
 SELECT attempt::INTEGER AS attempt, outcome, count(*) AS visits, round(avg(start_s - e), 3) AS mean_wait_s FROM (SELECT attempt, outcome, start_s, e FROM v1 UNION ALL SELECT attempt, outcome, start_s, e FROM v2 UNION ALL SELECT attempt, outcome, start_s, e FROM v3) GROUP BY 1, 2""")
def revisit_rounds(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Visits and outcomes by attempt."""
    feed, comments, _, service = _setups(spark, sf_dir)
    r = q.revisit_rounds(feed.drop("ready_s", "loader"), comments, service, start="published_s")
    return r.groupBy("attempt", "outcome").agg(F.count(F.lit(1)).alias("visits"), F.round(F.avg("wait_s"), 3).alias("mean_wait_s"))


_PAGE = "STRUCT(e DOUBLE, p BIGINT, k INTEGER, r DOUBLE, l BOOLEAN)"
_FAILURE = "((('0x' || substr(md5('failure:' || c.p || ':' || c.k), 1, 8))::BIGINT + 0.5) / 4294967296)"


# One visit a step. Pages are put back in order of time, so what waits is the feed's rest and a list, each with a place in it.
@query(f"""WITH RECURSIVE {_ADMITTED},
 feed AS MATERIALIZED (SELECT list(row(arrival_s, page_id, 1, ready_s, loader)::{_PAGE} ORDER BY arrival_s, page_id) AS pages, min(arrival_s) + any_value(target) AS free, any_value(service) AS service FROM a),
 v(i, j, free, back, c, start, outcome) AS (SELECT 1, 1, free, []::{_PAGE}[], NULL::{_PAGE}, NULL::DOUBLE, NULL::VARCHAR FROM feed UNION ALL
  SELECT i + own, j + 1 - own, start + service, CASE WHEN c.l AND c.k < 3 AND outcome IN ('scarce', 'popup') THEN list_append(back, row(start + service, c.p, c.k + 1, c.r, c.l)::{_PAGE}) ELSE back END, c, start, outcome FROM
   (SELECT *, {_served(_FAILURE, "start", "c.l", "c.r")} AS outcome FROM
    (SELECT *, greatest(free, c.e) AS start FROM
     (SELECT *, CASE WHEN own = 1 THEN x ELSE y END AS c FROM
      (SELECT *, CASE WHEN y IS NULL OR x.e < y.e OR (x.e = y.e AND x.p < y.p) THEN 1 ELSE 0 END AS own FROM
       (SELECT i, j, v.free, back, service, pages[i] AS x, back[j] AS y FROM v, feed) WHERE x IS NOT NULL OR y IS NOT NULL)))))
 SELECT c.k AS attempt, outcome, count(*) AS visits, round(avg((start - c.e) / 3600), 6) AS mean_wait_hours FROM v WHERE c IS NOT NULL GROUP BY 1, 2""")
def exact_queue_visits(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The queue with feedback, served exactly: visits, and their mean wait in hours, by attempt and outcome."""
    feed, _, target, service = _setups(spark, sf_dir)
    v = _queue(feed, target, service)
    return v.groupBy("attempt", "outcome").agg(F.count(F.lit(1)).alias("visits"), F.round(F.avg((F.col("visit_s") - F.col("enqueue_s")) / 3600), 6).alias("mean_wait_hours"))


_DAYS = "SELECT event_id, ts::DATE AS day, event_type FROM events WHERE ts::DATE < (SELECT min(ts)::DATE + 10 FROM events)"


@query(f"""WITH d AS ({_DAYS}), c AS (SELECT day, event_type, count(*) AS n FROM d GROUP BY 1, 2),
 x AS (SELECT *, least(100, sum(n) OVER (PARTITION BY day)) AS want, sum(n) OVER (PARTITION BY day) AS total FROM c),
 b AS (SELECT *, want * n / total AS exact, floor(want * n / total) AS base FROM x),
 k AS (SELECT *, base + (row_number() OVER (PARTITION BY day ORDER BY exact - base DESC, event_type) <= want - sum(base) OVER (PARTITION BY day))::INT AS quota FROM b),
 r AS (SELECT d.*, row_number() OVER (PARTITION BY day, event_type ORDER BY md5(event_id::VARCHAR), event_id) AS r FROM d)
 SELECT event_id, r.event_type FROM r JOIN k ON r.day = k.day AND r.event_type = k.event_type WHERE r <= quota""")
def stratified_sample_daily(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Audit sample of the first ten days: 100 rows a day, proportional over the categories."""
    e = load(spark, sf_dir, "events").select("event_id", F.to_date("ts").alias("day"), "event_type")
    first = e.agg(F.min("day").alias("first"), F.lit(1).alias("one"))
    e = e.withColumn("one", F.lit(1)).join(first, "one").filter(F.datediff("day", "first") < 10).drop("one", "first")
    return stratified_daily(e, "event_id", "day", "event_type").select("event_id", "event_type")


@query("""SELECT event_id FROM events WHERE (('0x' || substr(md5('audit' || event_id), 1, 8))::BIGINT)::DOUBLE / 4294967296 < 0.05""")
def digest_sampled_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return digest_sample(load(spark, sf_dir, "events"), "event_id", 0.05, "audit").select("event_id")


@query(f"WITH {_FEED} SELECT count(DISTINCT page_id) AS pages, count(DISTINCT host) AS sites, count(DISTINCT category) AS categories, count(DISTINCT to_timestamp(arrival_s)::DATE) AS days FROM f")
def crawl_volume(spark: SparkSession, sf_dir: str) -> DataFrame:
    f = q.immediate(fx.simulated_feed(spark, sf_dir)).withColumn("visit_ts", F.timestamp_seconds("visit_s"))
    return m.crawl_volume(f)


@query("""WITH b AS (SELECT page_id, regexp_replace(trim(url), '#.*$', '') AS b FROM pages WHERE page_id * 20 IN (SELECT event_id FROM events)),
 c AS (SELECT page_id, lower(regexp_extract(b, '^[A-Za-z][A-Za-z0-9+.-]*://([^/?]*)', 1)) || regexp_replace(regexp_extract(b, '^[A-Za-z][A-Za-z0-9+.-]*://[^/?]*([^?]*)', 1), '/+$', '') || '?' ||
   array_to_string(list_sort(list_filter(string_split(regexp_extract(b, '\\?(.*)$', 1), '&'), lambda z: z <> '' AND NOT regexp_matches(z, '^(?:utm_[a-z]+|fbclid|gclid|ref)(?:=|$)'))), '&') AS u FROM b)
 SELECT min(page_id) AS page_id FROM c GROUP BY u""")
def deduplicated_feed(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Feed items without repeated announcements under other addresses."""
    return dedup_urls(fx.article_feed(spark, sf_dir), "url", ["arrival_s", "again"]).select("page_id")
