"""Nothing is left out at sizes where a fixed limit would bite."""

import random

import duckdb
import pytest
from pyspark.sql import functions as F

from evalpipe.operators.modes import replay
from evalpipe.operators.queueing import arrivals, drain, task_departures
from evalpipe.plans.catalogue import QUERIES
from evalpipe.sources.traces import E_SQL

BIG = "/root/testdata/sf0.1"


@pytest.fixture(scope="module")
def big():
    con = duckdb.connect()
    for t in ("events", "pages", "benchmark"):
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{BIG}/{t}.parquet'")
    return con


def fifo(rows, cap):
    """Departure hours by a loop over one rater's tasks."""
    at, room, out = 0, 0, []
    for arrived in rows:
        if arrived > at:
            at, room = arrived, cap
        elif not room:
            at, room = at + 1, cap
        room -= 1
        out.append(at)
    return out


def test_departures_after_the_last_tick(spark):
    rng = random.Random(4)
    for cap in (1, 3):
        times = sorted(rng.randrange(1, 12) for _ in range(80))
        x = spark.createDataFrame([(i, "r", t * 10) for i, t in enumerate(times)], "request_id long, rater_id string, t long")
        d = task_departures(x, drain(arrivals(x, 10), cap), tick_us=10, capacity=cap)
        assert [r["left"] for r in d.orderBy("request_id").collect()] == fifo(times, cap)


def test_latency_counts_the_tasks_that_wait_longest(spark, big):
    rows = big.sql(f"SELECT rater_id, t // 3600000000, priority_class FROM ({E_SQL}) ORDER BY t, request_id").fetchall()
    days, classes = {}, {}
    for rater in {r[0] for r in rows}:
        mine = [r for r in rows if r[0] == rater]
        for (_, a, c), left in zip(mine, fifo([r[1] for r in mine], 3), strict=True):
            classes.setdefault((rater, c), []).append(left - a)
        if rater in ("click", "view"):
            for (_, a, _), left in zip(mine, fifo([r[1] for r in mine], 60 if rater == "click" else 3), strict=True):
                days.setdefault((rater, a // 24), []).append(left - a)
    got = {(r["rater_id"], r["day"]): (r["n"], r["p75_hours"]) for r in QUERIES["wl_latency"](spark, BIG).collect()}
    want = {}
    for k, w in days.items():
        w.sort()
        p = 0.75 * (len(w) - 1)
        want[k] = (len(w), round(w[int(p)] + (p - int(p)) * (w[min(int(p) + 1, len(w) - 1)] - w[int(p)]), 4))
    assert got == want and sum(n for n, _ in got.values()) == 19_863 + 19_941
    fifos = {(r["rater_id"], r["priority_class"]): (r["n"], r["mean_wait"]) for r in QUERIES["queue_fifo"](spark, BIG).collect()}
    assert {k: v[0] for k, v in fifos.items()} == {k: len(v) for k, v in classes.items()} and sum(v[0] for v in fifos.values()) == 100_000
    assert all(fifos[k][1] == pytest.approx(sum(v) / len(v), abs=1e-5) for k, v in classes.items())


def test_pool_latency_equals_its_twin_where_capacity_is_scaled(spark, big):
    from evalpipe.plans.catalogue import ORACLES

    cols = ["kind", "rater_id", "day", "n", "p75_hours"]
    got = sorted(tuple(r) for r in QUERIES["wl_latency_pool"](spark, BIG).select(cols).collect())
    want = sorted(big.sql(f"SELECT {', '.join(cols)} FROM ({ORACLES['wl_latency_pool']})").fetchall())
    assert got == want and sum(r[3] for r in got) == 2 * (19_863 + 19_941)


@pytest.mark.parametrize("mode", ["integrated", "isolated"])
def test_replay_ends_every_task(mode):
    rows = replay([5] * 1000, 1, mode, 300.0)
    assert rows[-1][6] == 0 and sum(r[2] + r[5] for r in rows) == 5000
    assert all(r[6] for r in rows[1000:-1])


def test_modes_account_for_a_rater_with_most_requests(spark, tmp_path):
    """One rater holds a third and more of 100,000 requests."""
    x = spark.read.parquet(f"{BIG}/events.parquet")
    x.withColumn("event_type", F.when(F.col("event_id") % 6 == 0, "click").otherwise(F.col("event_type"))).write.parquet(f"{tmp_path}/events.parquet")
    for name in ("wl_modes", "base_isolated"):
        rows = QUERIES[name](spark, str(tmp_path)).collect()
        assert sum(r["arrived"] for r in rows if r["mode"] == "isolated") == 100_000
        assert all(r["arrived"] == r["succeeded"] + r["failed"] for r in rows)


def test_stages_are_replayed_with_carry_over(spark):
    """Forty misses in an hour and a quota of one: every try reaches the model, an hour each, and latency grows with the queue."""
    from evalpipe.config import DAY
    from evalpipe.operators.backoff import run_retries
    from evalpipe.operators.telemetry import stages_replayed

    x = spark.createDataFrame([(i, "r", 10 * DAY + i, i >= 40) for i in range(50)], "request_id long, rater_id string, t long, hit boolean")
    tries = run_retries(x.where("NOT hit"), F.lit(1 / 3)).agg(F.sum("attempts")).first()[0]
    rows = sorted(stages_replayed(x).collect(), key=lambda r: r["day"])
    sent = [round(r["to_model"] * 12 * 86400) for r in rows]
    assert sum(sent) == tries and sent[:-1] == [24] * (len(sent) - 1) and len(rows) == -(-tries // 24)
    assert round(sum(r["post_cache"] for r in rows) * 12 * 86400) == tries != 60
    assert rows[0]["hit_rate"] == 0.2 and rows[0]["p75_hours"] > 24


def test_every_item_is_paired_whatever_its_id(spark):
    from evalpipe.operators.archive import pair_items

    pages = spark.range(10).withColumnRenamed("id", "page_id")
    items = spark.createDataFrame([(i, f"t{i}") for i in (900, 3, 41)], "item_id long, text string")
    got = [r["query_text"] for r in pair_items(pages, items).orderBy("page_id").collect()]
    assert got == ["t3", "t41", "t900"] * 3 + ["t3"]
    assert pair_items(pages, items.limit(0)).count() == 10


def test_keys_and_prompts_use_the_whole_benchmark(spark, big):
    texts = {r[0] for r in big.sql("SELECT text FROM benchmark").fetchall()}
    assert QUERIES["fp_query"](spark, BIG).select("lookup_key").distinct().count() == len(texts)
    p = QUERIES["prompt_build"](spark, BIG)
    want = big.sql("SELECT page_id, 'Does ' || url || ' answer ' || text || '?' AS prompt FROM pages JOIN (SELECT text, row_number() OVER (ORDER BY item_id) - 1 AS r FROM benchmark) ON page_id % (SELECT count(*) FROM benchmark) = r WHERE page_id % 3 = 0").fetchall()
    assert sorted(tuple(r) for r in p.where("rater_id = 'needs_met'").select("page_id", "prompt").collect()) == sorted(want)
    assert p.count() == 2500


def test_ranges_are_counted_without_pairs(spark):
    """Repeated points and keys, ranges that end on a point, are empty or lie in bins without points, null ends; 100,000 equal points under
    20,000 equal ranges would be two billion pairs."""
    from evalpipe.operators.joins import range_counts, range_join

    rng = random.Random(5)
    p = spark.createDataFrame([(rng.choice([None, *range(-20, 60), 500]),) for _ in range(400)], "t long")
    spans = [(rng.choice([None, *range(30)]), a, a and a + rng.choice([-3, 0, 1, 7, 40, 900])) for a in (rng.choice([None, *range(-30, 700)]) for _ in range(200))] + [(None, 3, 9)]
    r = spark.createDataFrame(spans, "k long, a long, z long")
    want = {x["k"]: x["n"] for x in range_join(p, r, "t", "a", "z", 10).groupBy("k").agg(F.count("*").alias("n")).collect()}
    assert {x["k"]: x["n"] for x in range_counts(p, r, "k", "t", "a", "z", 10).collect()} == want and None in want
    many = range_counts(spark.range(100_000).select(F.lit(5).cast("long").alias("t")), spark.range(20_000).selectExpr("id AS k", "0L AS a", "6L AS z"), "k", "t", "a", "z", 10)
    assert many.agg(F.count("*"), F.min("n"), F.max("n")).first()[:] == (20_000, 100_000, 100_000)
