"""Streams against their batch twins."""

from pyspark.sql import functions as F

from evalpipe.config import DAY
from evalpipe.plans.catalogue import QUERIES
from evalpipe.sources.replay import RequestReplay
from evalpipe.sources.traces import events_trace

SF = "/root/testdata/sf0.001"


def test_watermarked_days_are_those_of_the_batch(spark):
    got = {(r["start_us"], r["rater_id"]): r["n"] for r in QUERIES["op_stream_watermark"](spark, SF).collect()}
    e = events_trace(spark, SF)
    want = {(r[0], r[1]): r[2] for r in e.groupBy((F.floor(F.col("t") / DAY) * DAY).cast("long"), "rater_id").count().collect()}
    assert got and all(want[k] == n for k, n in got.items())
    last = max(k[0] for k in want)
    assert {k for k in want if k[0] < last - 2 * DAY} <= set(got)


def test_sessions_are_the_islands(spark):
    a = sorted(r["n"] for r in QUERIES["op_stream_session"](spark, SF).collect())
    b = sorted(r["n"] for r in QUERIES["op_win_islands"](spark, SF).collect())
    assert a == b


def test_dedup_keeps_a_row_of_each_key(spark):
    got = {(r["rater_id"], r["result_key"]) for r in QUERIES["op_stream_dedup"](spark, SF).collect()}
    assert got == {tuple(r) for r in events_trace(spark, SF).select("rater_id", "result_key").distinct().collect()}


def test_replay_source_streams(spark):
    spark.dataSource.register(RequestReplay)
    s = spark.readStream.format("request_replay").option("rows", "250").option("batch", "100").load()
    q = s.writeStream.format("memory").queryName("replay_test").outputMode("append").start()
    try:
        q.processAllAvailable()
        assert spark.table("replay_test").count() == 250
    finally:
        q.stop()


def test_metrics_come_once_however_finely_the_stream_is_cut(spark):
    """Rows that come after a workflow was closed give no second row; a shard holds many workflows, and a call is not made for each."""
    import random

    from evalpipe.streaming.streams import Replay, completed_metrics, drained

    rng, rows, want, limit = random.Random(2), [], {}, 3600_000_000
    for w in range(3000):
        begun = rng.randrange(200) * 600_000_000 + 10**12
        ends = [(begun + rng.randrange(1, 3 * limit), rng.choice([None, 1.0, 2.0, 5.5])) for _ in range(rng.randrange(1, 4))]
        own = [v for t, v in ends if t <= begun + limit]
        v = [x for x in own if x is not None]
        want[w] = (sum(v) / len(v) if v else None, len(own), len(own) < len(ends), begun + limit)
        rows += [(w, begun, False, None, begun, len(ends))] * len(ends) + [(w, t, True, v, begun, len(ends)) for t, v in ends]
    x = spark.createDataFrame(rows, "workflow_id long, t long, ended boolean, service_seconds double, submitted long, tasks long")
    out = drained(completed_metrics(Replay(spark, x, slices=12).write().read(), limit, 7), spark).collect()
    last = max(r[1] for r in rows) - 60_000_000
    assert {r["workflow_id"]: tuple(r)[1:] for r in out} == {w: m[:3] for w, m in want.items() if not m[2] or m[3] < last}
    assert len(out) == len({r["workflow_id"] for r in out})
