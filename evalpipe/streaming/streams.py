"""Structured Streaming forms: windows, late rows, deduplication, joins, the archive as keyed state, completion.

Each takes a streaming DataFrame; the queries run them over a replay of the event trace to its end and return what the
sink holds, so that they can be held against their batch twins.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from evalpipe.config import DAY, DEFAULT, SECOND
from evalpipe.operators.backoff import attempts_sql
from evalpipe.operators.lifecycle import STUCK_SQL, state_log
from evalpipe.plans.basics import scratch_path
from evalpipe.plans.registry import query
from evalpipe.sources.traces import E_SQL, events_trace

SLICES = 5
#: Rows of a file of the replay.
FILE_ROWS = 2_000_000
#: Slices by which a late row is late: rows are judged by the watermark of the batch before the last one.
LATE_BY = 3


class Replay:
    """The event trace as files in time order, in `slices` equal spans of time, each `files` files; ts is a timestamp. `late`
    picks rows that come LATE_BY slices after their own."""

    def __init__(self, spark: SparkSession, rows: DataFrame, slices: int = SLICES, late: str = "false"):
        self.spark, self.path, self.slices, self.late = spark, scratch_path(spark, "replay"), slices, late
        self.rows = rows.where("t IS NOT NULL").withColumn("ts", F.timestamp_micros("t"))
        lo, hi, n = self.rows.agg(F.min("t"), F.max("t"), F.count("*")).first()
        self.lo, self.step, self.files, self.n = lo or 0, ((hi - lo) // slices + 1) if n else 1, max(1, -(-n // (slices * FILE_ROWS))), n

    def write(self, first: int = 0, last: int | None = None) -> Replay:
        own = F.floor((F.col("t") - self.lo) / F.lit(self.step)).cast("int")
        late = F.expr(self.late) & (own + LATE_BY < self.slices)
        for i in range(first, self.slices if last is None else last):
            self.rows.where(F.when(late, own + LATE_BY).otherwise(own) == i).repartition(self.files).write.mode("append").parquet(self.path)
        return self

    def read(self) -> DataFrame:
        """A micro-batch takes a slice."""
        return self.spark.readStream.schema(self.rows.schema).option("maxFilesPerTrigger", self.files).parquet(self.path)


def replayed(spark: SparkSession, sf_dir: str) -> DataFrame:
    return Replay(spark, events_trace(spark, sf_dir)).write().read()


def drained(stream: DataFrame, spark: SparkSession, mode: str = "append", checkpoint: str | None = None, sink: str | None = None) -> DataFrame:
    """Runs the stream over all there is and returns its sink, Parquet files: appended to, or in complete mode replaced by each
    batch's whole result."""
    check, out = checkpoint or scratch_path(spark, "check"), sink or scratch_path(spark, "sink")
    w = stream.writeStream.option("checkpointLocation", check).outputMode(mode).trigger(availableNow=True)
    if mode == "append":
        w.format("parquet").start(out).awaitTermination()
    else:
        w.foreachBatch(lambda df, i: df.write.mode("overwrite").parquet(out)).start().awaitTermination()
    return spark.read.schema(stream.schema).parquet(out)


def _edge(w: str = "window"):
    return F.unix_micros(f"{w}.start").alias("start_us")


@query("op_stream_tumbling", f"WITH e AS ({E_SQL}) SELECT (t // {DAY}) * {DAY} AS start_us, rater_id, count(*) AS n FROM e GROUP BY ALL")
def op_stream_tumbling(spark, sf_dir):
    s = replayed(spark, sf_dir).groupBy(F.window("ts", "1 day"), "rater_id").agg(F.count("*").alias("n"))
    return drained(s, spark, "complete").select(_edge(), "rater_id", "n")


@query("op_stream_sliding", f"WITH e AS ({E_SQL}) SELECT (t // {DAY // 2} - k) * {DAY // 2} AS start_us, count(*) AS n FROM e, (SELECT unnest(range(2)) AS k) GROUP BY ALL")
def op_stream_sliding(spark, sf_dir):
    s = replayed(spark, sf_dir).groupBy(F.window("ts", "1 day", "12 hours")).agg(F.count("*").alias("n"))
    return drained(s, spark, "complete").select(_edge(), "n")


@query("op_stream_session", f"WITH e AS ({E_SQL}), x AS (SELECT *, CASE WHEN t - lag(t) OVER w >= {DAY // 4} OR lag(t) OVER w IS NULL THEN 1 ELSE 0 END AS new FROM e WINDOW w AS (PARTITION BY requester_id ORDER BY t, request_id)), s AS (SELECT *, sum(new) OVER (PARTITION BY requester_id ORDER BY t, request_id ROWS UNBOUNDED PRECEDING) AS session FROM x) SELECT requester_id, min(t) AS start_us, count(*) AS n FROM s GROUP BY requester_id, session")
def op_stream_session(spark, sf_dir):
    """Sessions of a user with gaps under six hours; the batch twin is op_win_islands."""
    s = replayed(spark, sf_dir).groupBy(F.session_window("ts", "6 hours"), "requester_id").agg(F.count("*").alias("n"))
    return drained(s, spark, "complete").select("requester_id", F.unix_micros("session_window.start").alias("start_us"), "n")


def _closed_days(stream: DataFrame) -> DataFrame:
    return stream.withWatermark("ts", "1 day").groupBy(F.window("ts", "1 day"), "rater_id").agg(F.count("*").alias("n"))


_DAYS = "SELECT (t // {day}) * {day} AS start_us, rater_id, count(*) AS n FROM x, b WHERE (t // {day} + 1) * {day} <= hi - {day} GROUP BY ALL".format(day=DAY)


@query("op_stream_watermark", f"WITH x AS ({E_SQL}), b AS (SELECT max(t) AS hi FROM x) {_DAYS}")
def op_stream_watermark(spark, sf_dir):
    """Closed days only, under a watermark of one day."""
    return drained(_closed_days(replayed(spark, sf_dir)), spark).select(_edge(), "rater_id", "n")


@query("op_stream_late", f"WITH e AS ({E_SQL}), b AS (SELECT min(t) AS lo, max(t) AS hi, (max(t) - min(t)) // {SLICES} + 1 AS step FROM e), x AS (SELECT e.* FROM e, b WHERE NOT (request_id % 97 = 0 AND (t - lo) // step + {LATE_BY} < {SLICES})) {_DAYS}")
def op_stream_late(spark, sf_dir):
    """The same where every 97th row comes late, finds its day closed and is dropped."""
    s = Replay(spark, events_trace(spark, sf_dir), late="request_id % 97 = 0").write().read()
    return drained(_closed_days(s), spark).select(_edge(), "rater_id", "n")


@query("op_stream_dedup")
def op_stream_dedup(spark, sf_dir):
    """Requests in flight: a key's repeats within the watermark are dropped."""
    s = replayed(spark, sf_dir).withWatermark("ts", "1 hour").dropDuplicatesWithinWatermark(["rater_id", "result_key"])
    return drained(s, spark).select("request_id", "rater_id", "result_key")


@query("op_stream_static_join", f"WITH e AS ({E_SQL}) SELECT c_mktsegment, count(*) AS n FROM e JOIN customer ON requester_id = c_custkey GROUP BY ALL")
def op_stream_static_join(spark, sf_dir):
    c = spark.read.parquet(f"{sf_dir}/customer.parquet").select("c_custkey", "c_mktsegment")
    s = replayed(spark, sf_dir)
    return drained(s.join(c, s["requester_id"] == c["c_custkey"]).select("request_id", "c_mktsegment"), spark).groupBy("c_mktsegment").agg(F.count("*").alias("n"))


@query("op_stream_stream_join", f"WITH e AS ({E_SQL}) SELECT a.request_id AS view_id, b.request_id AS buy_id FROM e a JOIN e b ON a.requester_id = b.requester_id AND a.rater_id = 'view' AND b.rater_id = 'purchase' AND b.t >= a.t AND b.t <= a.t + 3600000000")
def op_stream_stream_join(spark, sf_dir):
    """Views and the purchases of the same user within the hour after."""
    s = replayed(spark, sf_dir)
    a = s.where("rater_id = 'view'").select(F.col("request_id").alias("view_id"), F.col("requester_id").alias("u"), F.col("ts").alias("a_ts")).withWatermark("a_ts", "2 hours")
    b = s.where("rater_id = 'purchase'").select(F.col("request_id").alias("buy_id"), F.col("requester_id").alias("v"), F.col("ts").alias("b_ts")).withWatermark("b_ts", "2 hours")
    j = a.join(b, (F.col("u") == F.col("v")) & (F.col("b_ts") >= F.col("a_ts")) & (F.col("b_ts") <= F.col("a_ts") + F.expr("INTERVAL 1 HOUR")))
    return drained(j.select("view_id", "buy_id"), spark)


def cached(stream: DataFrame, freshness_us: int) -> DataFrame:
    """Online replay of the archive: a key's state is its anchor; rows are (request_id, rater_id, result_key, t, hit). An
    entry's time to live is a timer: once the watermark is past its window it can serve nothing and its state is dropped."""

    def step(key: tuple, pdfs: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            return
        x = pd.concat(list(pdfs)).sort_values(["t", "request_id"])
        anchor = state.get[0] if state.exists else None
        hits = []
        for t in x["t"]:
            hit = anchor is not None and t <= anchor + freshness_us
            anchor = anchor if hit else int(t)
            hits.append(hit)
        state.update((anchor,))
        state.setTimeoutTimestamp(max((anchor + freshness_us) // 1000 + 1, state.getCurrentWatermarkMs() + 1))
        yield x.assign(hit=hits)[["request_id", "rater_id", "result_key", "t", "hit"]]

    s = stream.withWatermark("ts", "1 hour").groupBy("rater_id", "result_key")
    return s.applyInPandasWithState(step, "request_id long, rater_id string, result_key long, t long, hit boolean", "anchor long", "append", GroupStateTimeout.EventTimeTimeout)


_HITS = f"""WITH RECURSIVE r AS (SELECT *, rater_id || '/' || result_key AS k FROM ({E_SQL})), miss AS (SELECT k, min(t) AS a FROM r GROUP BY k UNION ALL SELECT m.k, min(r.t) FROM miss m JOIN r ON r.k = m.k AND r.t > m.a + {DAY} GROUP BY m.k, m.a),
  q AS (SELECT rater_id, count(*) AS requests FROM r GROUP BY ALL), p AS (SELECT split_part(k, '/', 1) AS rater_id, count(*) AS misses FROM miss GROUP BY ALL) SELECT rater_id, requests, requests - misses AS hits FROM q JOIN p USING (rater_id)"""


@query("op_stream_state", _HITS)
def op_stream_state(spark, sf_dir):
    out = drained(cached(replayed(spark, sf_dir), DAY), spark)
    return out.groupBy("rater_id").agg(F.count("*").alias("requests"), F.count_if("hit").alias("hits"))


@query("op_stream_restart", f"WITH e AS ({E_SQL}) SELECT rater_id, count(*) AS n FROM e GROUP BY ALL")
def op_stream_restart(spark, sf_dir):
    """Stopped after two slices and resumed from its checkpoint when the others are there: the sink holds every row once."""
    r = Replay(spark, events_trace(spark, sf_dir))
    check, sink = scratch_path(spark, "check"), scratch_path(spark, "sink")
    drained(r.write(0, 2).read().select("request_id", "rater_id"), spark, "append", check, sink)
    return drained(r.write(2).read().select("request_id", "rater_id"), spark, "append", check, sink).groupBy("rater_id").agg(F.count("*").alias("n"))


#: What is held of a workflow: how many tasks have ended, how many of them have a value and their sum, how many it has, when it began,
#: and whether its metric has been given.
_HELD = np.dtype([("workflow_id", "i8"), ("n", "i8"), ("rated", "i8"), ("total", "f8"), ("tasks", "i8"), ("submitted", "i8"), ("told", "?")])
#: Rows of the trace for which the stateful step has one shard more.
SHARD_ROWS = 50_000


def completed_metrics(states: DataFrame, limit_us: int, shards: int = 64) -> DataFrame:
    """A workflow's metric, once: when the last of its tasks has ended, or at its limit over those that have. states: a stream
    of workflow_id, t (microseconds), ts, tasks (how many the workflow has), submitted, ended, service_seconds. Workflows are dealt
    to shards, as a call costs more than its rows: a shard's state is a row of each workflow that isn't past its limit, and its timer
    the earliest limit. A workflow past its limit is closed and dropped; its later rows are known by missing its first."""

    def step(key: tuple, pdfs: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        held = np.frombuffer(state.get[0], _HELD) if state.exists else np.zeros(0, _HELD)
        mark = state.getCurrentWatermarkMs()
        x = None if state.hasTimedOut else pd.concat(list(pdfs)).sort_values(["workflow_id", "t"])
        if x is not None and len(x):
            t, v = x["t"].to_numpy(), x["service_seconds"].to_numpy(np.float64)
            ids, first, at = np.unique(x["workflow_id"].to_numpy(), return_index=True, return_inverse=True)
            submitted = x["submitted"].to_numpy()[first]
            new = ~np.isin(ids, held["workflow_id"]) & ((t[first] <= submitted) | (submitted + limit_us >= mark * 1000))
            add = np.zeros(int(new.sum()), _HELD)
            add["workflow_id"], add["tasks"], add["submitted"] = ids[new], x["tasks"].to_numpy()[first][new], submitted[new]
            held = np.concatenate([held, add])
            held = held[np.argsort(held["workflow_id"])]
            place = np.searchsorted(held["workflow_id"], ids)
            open_ = np.isin(ids, held["workflow_id"][~held["told"]])
            own = x["ended"].to_numpy(bool) & open_[at] & (t <= submitted[at] + limit_us)
            rated = own & ~np.isnan(v)
            count = lambda rows, weights=None: np.bincount(place[at[rows]], weights, len(held))
            held["n"] += count(own)
            held["rated"] += count(rated)
            held["total"] += count(rated, v[rated])
        limit = held["submitted"] + limit_us
        full, past = ~held["told"] & (held["n"] >= held["tasks"]), limit < mark * 1000
        out = held[full | (past & ~held["told"])]
        left = held[~past]
        left["told"] |= full[~past]
        if len(left):
            state.update((left.tobytes(),))
            state.setTimeoutTimestamp(max(int(limit[~past].min()) // 1000, mark + 1))
        elif state.exists:
            state.remove()
        if len(out):
            mean = [x / n if n else None for x, n in zip(out["total"].tolist(), out["rated"].tolist(), strict=True)]
            yield pd.DataFrame({"workflow_id": out["workflow_id"], "metric": mean, "n": out["n"], "timed_out": out["n"] < out["tasks"]})

    s = states.withWatermark("ts", "1 minute").withColumn("shard", F.pmod(F.xxhash64("workflow_id"), F.lit(shards))).groupBy("shard")
    return s.applyInPandasWithState(step, "workflow_id long, metric double, n long, timed_out boolean", "held binary", "append", GroupStateTimeout.EventTimeTimeout)


_METRIC = f"""WITH e AS ({E_SQL}), {attempts_sql('e', '0.4')}, lg AS (SELECT workflow_id, request_id, service_seconds, t, t + CAST(round((waited_s + service_seconds) * 1000000) AS BIGINT) AS ended_at FROM oc WHERE {STUCK_SQL} >= 0.05),
  w AS (SELECT workflow_id, min(t) AS submitted, count(*) AS tasks FROM e GROUP BY ALL), hi AS (SELECT max(x) - 60000000 AS hi FROM (SELECT max(t) AS x FROM e UNION ALL SELECT max(ended_at) FROM lg)),
  m AS (SELECT w.workflow_id, any_value(tasks) AS tasks, any_value(submitted) AS submitted, count(ended_at) AS n, avg(service_seconds) AS metric FROM w LEFT JOIN lg ON w.workflow_id = lg.workflow_id AND lg.ended_at <= w.submitted + 21600000000 GROUP BY w.workflow_id)
  SELECT workflow_id, round(metric, 4) AS metric, n, n < tasks AS timed_out FROM m, hi WHERE n = tasks OR submitted + 21600000000 < hi"""


@query("workflow_metric", _METRIC)
def workflow_metric(spark, sf_dir):
    """Metrics of the event trace's workflows as their tasks end; one task in twenty never does, so its workflow is closed at
    the limit of six hours. Workflows that are neither complete nor out of time when the stream ends have no row yet."""
    e = events_trace(spark, sf_dir)
    log = state_log(e, p_stuck=0.05, keep=("service_seconds",))
    w = e.groupBy("workflow_id").agg(F.min("t").alias("submitted"), F.count("*").alias("tasks"))
    states = log.select("workflow_id", F.col("at").alias("t"), (F.col("status") != "PENDING").alias("ended"), "service_seconds").join(w, "workflow_id")
    path = scratch_path(spark, "states")
    states.write.parquet(path)  # worked out once, not for every slice
    r = Replay(spark, spark.read.parquet(path))
    out = drained(completed_metrics(r.write().read(), int(DEFAULT.default_duration_s) * SECOND, max(64, r.n // SHARD_ROWS)), spark)
    return out.withColumn("metric", F.round("metric", 4))


@query("op_pyds_replay", f"WITH e AS ({E_SQL}) SELECT rater_id, count(*) AS n, max(t) AS last_us FROM e GROUP BY ALL")
def op_pyds_replay(spark, sf_dir):
    """The data source reads a trace's Parquet files and replays all of it."""
    from evalpipe.sources.replay import RequestReplay

    r = scratch_path(spark, "trace")
    events_trace(spark, sf_dir).select("request_id", "t", "rater_id").write.parquet(r)
    spark.dataSource.register(RequestReplay)
    files = [x[0] for x in spark.read.parquet(r).select(F.input_file_name()).distinct().collect()]  # a row a file
    return spark.read.format("request_replay").option("files", ",".join(sorted(files))).load().groupBy("rater_id").agg(F.count("*").alias("n"), F.max("t").alias("last_us"))


@query("op_sql_functions", "SELECT page_id, sha256('2:m1' || '2:pq' || length(url) || ':' || url) AS k, 1.0 / CAST(page_id % 5 + 1 AS DOUBLE) AS w, CAST(least(30 * pow(2, page_id % 8), 1800) AS DOUBLE) AS d FROM pages")
def op_sql_functions(spark, sf_dir):
    from evalpipe.functions.sql_surface import register

    register(spark)
    p = spark.read.parquet(f"{sf_dir}/pages.parquet")
    return spark.sql("SELECT page_id, rating_fingerprint('m1', 'pq', url) AS k, position_weight(CAST(page_id % 5 + 1 AS INT)) AS w, backoff_delay(CAST(page_id % 8 AS INT)) AS d FROM {p}", p=p)
