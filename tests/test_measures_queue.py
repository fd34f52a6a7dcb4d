"""Measures and queue: hand-computed values, a plain loop, properties."""

import hashlib
import math
import random

import pytest
from pyspark.sql import functions as F

from ugcminer.operators import measures as m
from ugcminer.operators import queueing as q
from ugcminer.operators.sampling import quotas
from ugcminer.streaming.queue import queue_visits_batch, serve


def test_accuracy_takes_the_best_section(spark):
    truth = spark.createDataFrame([(1, f"k{i}") for i in range(10)] + [(2, "a")], "page_id int, key string")
    found = spark.createDataFrame([(1, 0, f"k{i}") for i in range(6)] + [(1, 1, f"k{i}") for i in range(6, 10)] + [(1, 1, "junk")], "page_id int, section_id int, key string")
    assert {r.page_id: r.acc for r in m.page_accuracy(found, truth).collect()} == {1: 0.6, 2: 0.0}
    assert {r.page_id: r.sections for r in m.fragmentation(found, truth).collect()} == {1: 2, 2: 0}


def test_page_scores_and_empty_conventions(spark):
    truth = spark.createDataFrame([(1, f"t{i}") for i in range(12)] + [(3, "x")], "page_id int, key string")
    found = spark.createDataFrame([(1, f"t{i}") for i in range(6)] + [(1, "u"), (1, "v"), (4, "y")], "page_id int, key string")
    pages = spark.createDataFrame([(1,), (2,), (3,), (4,)], "page_id int")
    r = {x.page_id: x for x in m.page_prf(found, truth, pages).collect()}
    assert (r[1].precision, r[1].recall) == (0.75, 0.5) and r[1].f1 == pytest.approx(0.6)
    assert r[2].f1 == 1.0 and r[3].f1 == 0.0 and r[4].f1 == 0.0
    assert m.page_prf(found, truth, pages, empty="skip").count() == 3
    assert {x.page_id: x.f1 for x in m.page_prf(found, truth, pages, empty="zero").collect()}[2] == 0.0


def test_binary_f1(spark):
    df = spark.createDataFrame([(1, 1)] * 3 + [(0, 1)] * 1 + [(1, 0)] * 2 + [(0, 0)] * 4, "label int, predicted int")
    r = m.binary_f1(df).first()
    assert (r.tp, r.fp, r.fn) == (3, 1, 2) and r.f1 == pytest.approx(6 / 9) and r.accuracy == 0.7
    assert m.binary_f1(df.limit(0)).first().f1 == 0.0


def test_arrival_rates():
    assert q.arrival_rate(3.41, 1 / 104.459, model="mm1") == pytest.approx(104.167, abs=1e-3)
    for model, m2 in (("mm1", 2.0), ("md1", 1.0), ("mg1", 1.5)):
        rate = q.arrival_rate(4.0, 1.0, m2, model)
        assert q.mean_wait(rate, 1.0, m2) == pytest.approx(4.0)
    assert q.mean_wait(2, 1, 1) == math.inf and q.effective_rate(10, 0.5) == 17.5
    with pytest.raises(ValueError):
        q.arrival_rate(1, 1, None, "mg1")


@pytest.mark.parametrize("slots", [None, 7, 50])
def test_fifo_against_a_loop(spark, slots):
    rng = random.Random(3)
    rows = sorted((round(rng.uniform(0, 300), 3), i, round(rng.expovariate(0.5), 3)) for i in range(200))
    free, want = 0.0, {}
    for a, i, s in rows:
        start = max(free, a)
        free, want[i] = start + s, start - a
    df = spark.createDataFrame([(i, a, s) for a, i, s in rows], "page_id int, arrival_s double, service_s double")
    got = {r.page_id: r.wait_s for r in q.fifo_schedule(df, slots=slots).collect()}
    assert all(got[i] == pytest.approx(want[i], abs=1e-6) for i in want)
    small = spark.createDataFrame([(0, 0.0, 2.0), (1, 1.0, 2.0), (2, 2.0, 2.0)], df.schema)
    assert [r.wait_s for r in q.fifo_schedule(small, slots=slots).orderBy("page_id").collect()] == [0.0, 1.0, 2.0]


def test_wait_of_a_simulated_queue_meets_the_closed_form():
    rng = random.Random(1)
    t, free, waits = 0.0, 0.0, []
    for _ in range(60_000):
        t += rng.expovariate(0.7)
        start = max(free, t)
        free = start + 1.0
        waits.append(start - t)
    assert sum(waits) / len(waits) == pytest.approx(q.mean_wait(0.7, 1.0, 1.0), rel=0.1)


def test_served_queue_obeys_its_rules(spark):
    rng = random.Random(5)
    rows = [(float(i), i, 1, rng.choice([None, float(i) + 5, float(i) + 400]), rng.random() < 0.9) for i in range(100)]
    visits, left, _ = serve(list(rows), 0.0, math.inf, 1.5)
    assert not left and [v[3] for v in visits] == sorted(v[3] for v in visits) and all(v[3] >= v[2] for v in visits)
    tries = {}
    for page, attempt, _, _, outcome in visits:
        tries.setdefault(page, []).append((attempt, outcome))
    for page, seen in tries.items():
        assert len(seen) <= 3 and all(o == "scarce" for _, o in seen[:-1])
        assert len(seen) == 1 or rows[page][4]
    feed = spark.createDataFrame([(r[0], r[1], r[3], r[4]) for r in rows], "enqueue_s double, page_id bigint, ready_s double, loader boolean")
    got = queue_visits_batch(feed, 1.5).select("page_id", "attempt", "visit_s", "outcome").collect()
    assert sorted(map(tuple, got)) == sorted((p, a, s, o) for p, a, _, s, o in visits)


def test_exact_queue_with_failures_against_a_loop(spark):
    rng = random.Random(8)
    rows = [(i * 2.0, i, rng.choice([None, i * 2.0 + rng.uniform(0, 900)]), rng.random() < 0.9) for i in range(200)]
    u = lambda page, attempt: (int(hashlib.md5(f"failure:{page}:{attempt}".encode()).hexdigest()[:8], 16) + 0.5) / 2**32
    chances = {"login": 0.1, "popup": 0.2, "load": 0.1}
    line, free, want = [(t, i, 1) for t, i, _, _ in rows], 50.0, []
    while line:
        line.sort()
        enqueue, page, attempt = line.pop(0)
        start = max(free, enqueue)
        free = start + 3.0
        x, (_, _, ready, loader) = u(page, attempt), rows[page]
        outcome = "login" if x < 0.1 else "popup" if x < 0.1 + 0.2 else "load" if x < 0.1 + 0.2 + 0.1 else "no_loader" if not loader else "found" if ready is not None and ready <= start else "scarce"
        want.append((page, attempt, start, outcome))
        if loader and outcome in ("scarce", "popup") and attempt < 5:
            line.append((free, page, attempt + 1))
    feed = spark.createDataFrame(rows, "enqueue_s double, page_id bigint, ready_s double, loader boolean")
    got = queue_visits_batch(feed, 3.0, max_visits=5, backlog_s=50.0, failures=chances).select("page_id", "attempt", "visit_s", "outcome").collect()
    assert sorted(map(tuple, got)) == sorted(want) and {x[1] for x in want} == {1, 2, 3, 4, 5}


def test_rounds_equal_the_exact_queue_at_low_load(spark):
    rng = random.Random(2)
    feed = spark.createDataFrame([(i, i % 7, i * 100.0) for i in range(60)], "page_id bigint, article_id bigint, arrival_s double")
    comments = spark.createDataFrame([(a, rng.uniform(0, 9000)) for a in range(7) for _ in range(60)], "article_id bigint, comment_s double")
    loader = {r.page_id: r.l for r in feed.select("page_id", (q.digest_unit("loader", F.col("page_id")) < 0.95).alias("l")).collect()}
    times = {}
    for r in comments.collect():
        times.setdefault(r.article_id, []).append(r.comment_s)
    rows = []
    for r in feed.collect():
        later = sorted(t for t in times[r.article_id] if t >= r.arrival_s)
        rows.append((r.arrival_s, r.page_id, later[9] if len(later) > 9 else None, loader[r.page_id]))
    exact = queue_visits_batch(spark.createDataFrame(rows, "enqueue_s double, page_id bigint, ready_s double, loader boolean"), 1e-6, failures=q.FAILURES).collect()
    rounds = q.revisit_rounds(feed, comments, 1e-6).collect()
    assert sorted((r.page_id, r.attempt, r.outcome) for r in rounds) == sorted((r.page_id, r.attempt, r.outcome) for r in exact)


def test_more_visits_find_more():
    rows = [(float(i), i, 1, float(i) + (i % 7) * 30, True) for i in range(300)]
    found = [sum(v[4] == "found" for v in serve(list(rows), 40.0, math.inf, 0.6, n)[0]) for n in (1, 2, 3)]
    assert found[0] < found[1] <= found[2]


def test_largest_remainders(spark):
    c = spark.createDataFrame([("d", "a", 50), ("d", "b", 30), ("d", "c", 20), ("e", "a", 2), ("e", "b", 1)], "day string, s string, n bigint")
    got = {(r.day, r.s): r.quota for r in quotas(c, "day", "s", 7).collect()}
    assert got == {("d", "a"): 4, ("d", "b"): 2, ("d", "c"): 1, ("e", "a"): 2, ("e", "b"): 1}


def test_queue_statistics(spark):
    v = spark.createDataFrame([(0.0, 2.0, 1.0), (1.0, 4.0, 1.0), (10.0, 10.0, 1.0)], "enqueue_s double, visit_s double, service_s double")
    r = m.queue_stats(v).first()
    assert r.mean_wait == pytest.approx(5 / 3) and r.little_length == pytest.approx(r.mean_length) == pytest.approx(0.5)


def test_misses_and_volume(spark):
    c = m.miss_causes(spark.createDataFrame([("scarce",)] * 6 + [("popup",)], "cause string"))
    assert {r.cause: round(r.share, 4) for r in c.collect()} == {"scarce": 0.8571, "popup": 0.1429}
    v = spark.createDataFrame([(1, "a", "x", 0), (2, "a", "y", 90_000)], "page_id int, host string, category string, t int").withColumn("visit_ts", F.timestamp_seconds("t"))
    assert tuple(m.crawl_volume(v).first()) == (2, 1, 2, 2)
