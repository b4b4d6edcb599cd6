"""Worked cases and invariants of the methods."""

import random

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from evalpipe.config import DAY, HOUR, SECOND
from evalpipe.functions.fingerprint import canonical_context, fingerprint
from evalpipe.operators.archive import classify_trace, lookup, purge, replay_counts
from evalpipe.operators.backoff import backoff_delay
from evalpipe.operators.joins import asof_join, range_join, salted_join
from evalpipe.operators.lifecycle import completions
from evalpipe.operators.modes import replay
from evalpipe.operators.quality import delta_score, per_query_score, total_delta
from evalpipe.operators.queueing import drain, drain_priority, make_batches, task_departures
from evalpipe.operators.quota import fair_share
from evalpipe.operators.hosting import rebalance, scaling_trace
from evalpipe.operators.raters import KeyRater, fulfil
from evalpipe.operators.telemetry import duty_cycle

W = 90 * DAY


def trace(spark, times, key="a"):
    return spark.createDataFrame([(i, key, t) for i, t in enumerate(times)], "request_id long, k string, t long")


@pytest.mark.parametrize("method", ["scan", "fold"])
@pytest.mark.parametrize(("times", "hits"), [([0, W, W + 1], [False, True, False]), ([0, int(0.6 * W), int(1.2 * W)], [False, True, False]), ([5, 5, 5], [False, True, True])])
def test_anchored_window(spark, method, times, hits):
    rows = classify_trace(trace(spark, times), ["k"], W, method).orderBy("t", "request_id").collect()
    assert [r["hit"] for r in rows] == hits


def test_scan_equals_fold_on_hot_and_cold_keys(spark):
    rng = random.Random(3)
    rows = [(i, "hot" if rng.random() < 0.7 else f"k{rng.randrange(40)}", rng.randrange(10_000)) for i in range(30_000)]
    x = spark.createDataFrame(rows, "request_id long, k string, t long")
    for w in (0, 13, 5000):
        a = {r["request_id"]: r["hit"] for r in classify_trace(x, ["k"], w).collect()}
        assert a == {r["request_id"]: r["hit"] for r in classify_trace(x, ["k"], w, "fold").collect()}


def test_delay_against_simulation(spark):
    rng = random.Random(1)
    times, w, d = sorted(rng.randrange(400) for _ in range(120)), 60, 25
    entries, want = [], []
    for t in times:
        ready = [e for e in entries if e <= t]
        hit = bool(ready) and t <= max(ready) + w
        want.append(hit)
        if not hit:
            entries.append(t + d)
    got = [r["hit"] for r in classify_trace(trace(spark, times), ["k"], w, delay_us=d).orderBy("t", "request_id").collect()]
    assert got == want


def test_lookup_takes_the_newest_within_the_window(spark):
    a = spark.createDataFrame([("k", 0, 1.0), ("k", 50, 2.0)], "lookup_key string, created_at long, rating double")
    q = spark.createDataFrame([("r1", "k", 49), ("r2", "k", 50), ("r3", "k", 150), ("r4", "k", 151), ("r5", "z", 1)], "request_id string, lookup_key string, t long")
    got = {r["request_id"]: r["rating"] for r in lookup(q, a, 100).collect()}
    assert got == {"r1": 1.0, "r2": 2.0, "r3": 2.0, "r4": None, "r5": None}


def test_purge_keeps_what_can_hit(spark):
    a = spark.createDataFrame([(0,), (3,), (10,)], "created_at long")
    kept, gone = purge(a, now_us=100, ttl_us=90, buffer_us=7)
    assert sorted(r[0] for r in kept.collect()) == [3, 10] and [r[0] for r in gone.collect()] == [0]


def test_fingerprints(spark):
    x = spark.createDataFrame([("ab", "c"), ("a", "bc"), (None, "x"), ("", "x")], "a string, b string")
    k = [r[0] for r in x.select(fingerprint([F.col("a"), F.col("b")], F.lit("m"), F.lit("r"))).collect()]
    assert len(set(k)) == 4
    c = spark.sql("SELECT array(named_struct('key','b','value','1'), named_struct('key','a','value','2')) AS p, array(named_struct('key','a','value','2'), named_struct('key','b','value','1')) AS q")
    assert c.select(canonical_context(F.col("p")) == canonical_context(F.col("q"))).first()[0]


def test_backoff(spark):
    assert [r[0] for r in spark.range(8).select(backoff_delay(F.col("id"))).collect()] == [30, 60, 120, 240, 480, 960, 1800, 1800]


def test_batches(spark):
    x = spark.range(25).select(F.col("id").alias("request_id"), F.lit(1).alias("workflow_id"), F.lit("r").alias("rater_id"), F.col("id").alias("t"))
    assert sorted(r["count"] for r in make_batches(x, 12).groupBy("batch_no").count().collect()) == [1, 12, 12]


def test_drain_and_departures(spark):
    ticks = spark.createDataFrame([("r", 0, 10), ("r", 1, 0), ("r", 2, 0), ("r", 3, 0)], "rater_id string, tick long, n long")
    d = drain(ticks, 3)
    assert [r["backlog"] for r in d.orderBy("tick").collect()] == [7, 4, 1, 0]
    tasks = spark.range(10).select(F.col("id").alias("request_id"), F.lit("r").alias("rater_id"), F.col("id").alias("t"))
    left = [r["left"] for r in task_departures(tasks, d).orderBy("request_id").collect()]
    assert left == [0, 0, 0, 1, 1, 1, 2, 2, 2, 3]


def test_priority_against_loop(spark):
    rng = random.Random(2)
    arr = [(c, t, rng.randrange(6)) for t in range(60) for c in ("high", "low")]
    x = spark.createDataFrame([("r", c, t, n) for c, t, n in arr], "rater_id string, priority_class string, tick long, n long")
    got = {(r["priority_class"], r["tick"]): (r["backlog"], r["departed"]) for r in drain_priority(x, 4, ["high", "low"]).collect()}
    q, want = {"high": 0, "low": 0}, {}
    for t in range(60):
        room = 4
        for c in ("high", "low"):
            q[c] += next(n for a, b, n in arr if (a, b) == (c, t))
            out = min(room, q[c])
            q[c] -= out
            room -= out
            want[c, t] = (q[c], out)
    assert got == want


def fill(d, w, c):
    got, open_ = [0.0] * len(d), set(range(len(d)))
    while open_ and c > 1e-12:
        step = min((d[i] - got[i]) / w[i] for i in open_)
        step = min(step, c / sum(w[i] for i in open_))
        for i in open_:
            got[i] += step * w[i]
        c -= step * sum(w[i] for i in open_)
        open_ = {i for i in open_ if d[i] - got[i] > 1e-9}
    return got


def test_fair_share_against_filling(spark):
    rng = random.Random(5)
    for _ in range(5):
        d, w = [rng.randrange(1, 30) * 1.0 for _ in range(12)], [rng.choice([1.0, 2.0, 4.0]) for _ in range(12)]
        x = spark.createDataFrame([("r", i, d[i], w[i]) for i in range(12)], "rater_id string, workflow_id long, demand double, weight double")
        got = [r["allowed"] for r in fair_share(x, 50.0).orderBy("workflow_id").collect()]
        assert got == pytest.approx(fill(d, w, 50.0), abs=1e-6)
        assert sum(got) <= 50 + 1e-6


@settings(max_examples=60, deadline=None)
@given(st.lists(st.integers(0, 20), min_size=1, max_size=40), st.integers(1, 8))
def test_modes_conserve_and_integrated_is_ahead(arrived, capacity):
    a, b = (replay(arrived, capacity, m, 30.0, attempts=10**6) for m in ("integrated", "isolated"))
    for rows in (a, b):
        total = 0
        for arr, _sent, ok, _err, _ref, failed, waiting in rows:
            total += arr - ok - failed
            assert total == waiting and ok <= capacity
    done_a = done_b = 0
    for i in range(min(len(a), len(b))):
        done_a += a[i][2]
        done_b += b[i][2]
        assert done_a >= done_b


def test_a_stuck_task_holds_its_workflow_open(spark):
    log = [(1, 1, "PENDING", 0), (1, 2, "PENDING", 0), (1, 1, "COMPLETED", 10), (2, 3, "PENDING", 5), (2, 3, "FAILED", 20), (2, 3, "FAILED", 30), (3, 4, "PENDING", 0), (3, 4, "COMPLETED", 9000), (4, 5, "COMPLETED", 0), (None, 6, "PENDING", 1)]
    x = spark.createDataFrame([(w, r, s, t * SECOND) for w, r, s, t in log], "workflow_id long, request_id long, status string, at long")
    got = {r["workflow_id"]: (r["done_at"], r["timed_out"], r["notified_at"], r["tasks"]) for r in completions(x, F.lit(7200.0)).collect()}
    s = SECOND
    assert got == {1: (None, True, 7200 * s, 2), 2: (20 * s, False, 60 * s, 1), 3: (9000 * s, True, 7200 * s, 1), 4: (0, False, 0, 1)}
    assert completions(x.limit(0)).count() == 0


def test_the_run_queues_refuses_and_archives(spark):
    """Five misses in one hour, two an hour delivered and one let through; a sixth request hits."""
    rows = [(i, 1, 1, "r", i if i < 5 else 0, 100 * HOUR + i, 1.0) for i in range(6)]
    x = spark.createDataFrame(rows, "request_id long, workflow_id long, requester_id long, rater_id string, result_key long, t long, service_seconds double")
    run = fulfil(x, ["rater_id", "result_key"], p_fail=0.0, delivery=2, quota=1, raters=[KeyRater("r")])
    t = {r["request_id"]: r for r in run.tasks.collect()}
    assert [t[i]["delivered"] for i in range(5)] == [100, 100, 101, 101, 102] and [t[i]["sent"] for i in range(5)] == [100, 101, 102, 103, 104]
    assert sum(r["refusals"] for r in t.values()) == 6 and t[5]["hit"] and t[5]["ended_at"] == t[5]["t"]
    assert run.archive.count() == 5 and run.archive.where("rating IS NULL").count() == 0
    n = run.notices.collect()
    assert len(n) == 1 and n[0]["done_at"] == 104 * HOUR + SECOND and not n[0]["timed_out"] and n[0]["tasks"] == 6


def test_replay_of_counts_equals_replay_of_rows(spark):
    rng = random.Random(8)
    x = spark.createDataFrame([(i, rng.choice("abc"), rng.randrange(300)) for i in range(500)], "request_id long, k string, t long")
    a = {(r["k"], r["t"]): (r["requests"], r["hits"]) for r in replay_counts(x, ["k"], 20).collect()}
    b = {}
    for r in classify_trace(x, ["k"], 20).collect():
        n, h = b.get((r["k"], r["t"]), (0, 0))
        b[r["k"], r["t"]] = (n + 1, h + r["hit"])
    assert a == b


def test_requests_without_a_time_or_key(spark):
    x = spark.createDataFrame([(1, None, 5), (2, None, 6), (3, "a", None), (4, "a", 9), (5, "a", 10)], "request_id long, k string, t long")
    assert {r["request_id"]: r["hit"] for r in classify_trace(x, ["k"], 10).collect()} == {1: False, 2: True, 3: False, 4: False, 5: True}
    assert classify_trace(x.limit(0), ["k"], 10).count() == 0


def test_rebalance(spark):
    x = spark.createDataFrame([("p", "a", 8.0), ("p", "b", 1.0), ("p", "c", 0.0)], "pool string, rater_id string, load double")
    got = {r["rater_id"]: r["replicas"] for r in rebalance(x, 12, "pool").collect()}
    assert got == {"a": 9, "b": 2, "c": 1}
    none = spark.createDataFrame([("p", "a", 0.0), ("p", "b", 0.0)], "pool string, rater_id string, load double")
    assert sum(r["replicas"] for r in rebalance(none, 7, "pool").collect()) == 7


def test_duty_dips_on_scale_up(spark):
    x = spark.createDataFrame([("r", t, 2 if t < 10 else 40) for t in range(20)], "rater_id string, tick long, n long")
    rows = scaling_trace(x, 2.0).orderBy("tick").collect()
    assert all(0 <= r["duty"] <= 1 for r in rows)
    assert rows[-1]["replicas"] > rows[0]["replicas"]


def test_duty_cycle(spark):
    rows = [("d", 0, 10), ("d", 2, 5), ("d", 10, 12), ("d", 11, 15), ("d", 95, 105), ("e", 0, 100)]
    got = {(r[0], r[1]): r[2] for r in duty_cycle(spark.createDataFrame(rows, "dev string, start_at long, end_at long"), 100, "dev").collect()}
    assert got == {("d", 0): 0.2, ("d", 1): 0.05, ("e", 0): 1.0}


def test_deltas_change_sign_with_the_stacks(spark):
    res = [("q", s, r, k) for s, order in (("base", [1, 2, 3]), ("test", [3, 1, 2])) for k, r in enumerate(order, 1)]
    rat = spark.createDataFrame([(1, 1.0), (2, 0.5), (3, 0.0)], "result_id long, rating double")
    x = spark.createDataFrame(res, "query_id string, stack string, result_id long, rank int")
    d = total_delta(delta_score(per_query_score(x, rat))).first()["total_sum"]
    y = x.withColumn("stack", F.when(F.col("stack") == "base", "test").otherwise("base"))
    assert total_delta(delta_score(per_query_score(y, rat))).first()["total_sum"] == pytest.approx(-d) and d < 0


def test_joins_against_loops(spark):
    rng = random.Random(7)
    left = [(i, rng.randrange(3), rng.randrange(100)) for i in range(60)]
    right = [(rng.randrange(3), rng.randrange(100), i) for i in range(40)]
    a, b = spark.createDataFrame(left, "id long, k long, t long"), spark.createDataFrame(right, "k long, u long, v long")
    b = b.groupBy("k", "u").agg(F.max("v").alias("v"))
    rows = [tuple(r) for r in b.collect()]
    got = {r["id"]: r["v"] for r in asof_join(a, b, ["k"], "t", "u", ["v"]).collect()}
    assert got == {i: max(((u, v) for kk, u, v in rows if kk == k and u <= t), default=(None, None))[1] for i, k, t in left}
    spans = spark.createDataFrame([(i, s, s + rng.randrange(0, 30)) for i, s in enumerate(range(0, 90, 7))], "s long, a long, z long")
    pairs = {(r["id"], r["s"]) for r in range_join(a, spans, "t", "a", "z", 10).collect()}
    assert pairs == {(i, r["s"]) for i, _, t in left for r in spans.collect() if r["a"] <= t < r["z"]}
    assert salted_join(a, b.select("k", "v"), "k").count() == a.join(b.select("k", "v"), "k").count()
