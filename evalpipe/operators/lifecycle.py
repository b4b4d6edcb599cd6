"""Task and workflow states: latest state, roll-up, completion by a periodic checker, duration limits, priorities."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from evalpipe.config import DEFAULT, SECOND
from evalpipe.operators.backoff import attempts_sql, run_retries, uniform
from evalpipe.plans.registry import query
from evalpipe.sources.tables import table
from evalpipe.sources.traces import E_SQL, events_trace


def state_log(tasks: DataFrame, p_fail: float = 0.4, p_stuck: float = 0.0, keep: tuple[str, ...] = ()) -> DataFrame:
    """Append-only rows: PENDING at the request, then the outcome when its retries end; a share of tasks gets stuck and never
    ends. keep: further columns of tasks to carry."""
    o = run_retries(tasks, F.lit(p_fail))
    end = F.col("t") + F.round((F.col("waited_s") + F.col("service_seconds")) * SECOND).cast("long")
    rows = F.array(F.struct(F.lit("PENDING").alias("status"), F.col("t").alias("at")), F.struct(F.col("status").alias("status"), end.alias("at")))
    if p_stuck:
        rows = F.when(uniform(F.col("request_id"), F.lit(0), "stuck") < p_stuck, F.slice(rows, 1, 1)).otherwise(rows)
    names = ["request_id", "workflow_id", "requester_id", "rater_id", *keep]
    return o.select(*names, F.explode(rows).alias("s")).select(*names, "s.status", "s.at")


def latest_state(log: DataFrame) -> DataFrame:
    """The newest row of each task; combines before the shuffle."""
    return log.groupBy("request_id").agg(F.max_by(F.struct("workflow_id", "rater_id", "status", "at"), F.struct("at", "status")).alias("s")).select("request_id", "s.*")


def workflow_status(state: DataFrame) -> DataFrame:
    n = F.count("*")
    done = F.count_if(F.col("status") != "PENDING")
    return state.groupBy("workflow_id").agg(n.alias("tasks"), F.count_if(F.col("status") == "COMPLETED").alias("completed"), F.count_if(F.col("status") == "FAILED").alias("failed"), F.count_if(F.col("status") == "PENDING").alias("pending"), F.round(100 * done / n, 4).alias("percent_done"), F.max("at").alias("last_at"))


def completions(log: DataFrame, limit_s: Column | None = None, tick_s: int = DEFAULT.checker_tick_s) -> DataFrame:
    """When the checker notifies each workflow: the first tick at or after its last task's end, or after its duration limit,
    when unfinished tasks count as done. A task is finished by its first row that isn't PENDING; while any is unfinished the
    workflow has no done_at and waits for its limit. Rows without a workflow or a time are left out."""
    ended = F.min(F.when(F.col("status") != "PENDING", F.col("at")))
    task = log.where("workflow_id IS NOT NULL AND at IS NOT NULL").groupBy("workflow_id", "request_id").agg(F.min("at").alias("asked_at"), ended.alias("ended_at"))
    w = task.groupBy("workflow_id").agg(F.min("asked_at").alias("submitted"), F.max("ended_at").alias("last"), F.count("ended_at").alias("ended"), F.count("*").alias("tasks"))
    w = w.select("workflow_id", "submitted", F.when(F.col("ended") == F.col("tasks"), F.col("last")).alias("done_at"), "tasks")
    limit = F.lit(DEFAULT.default_duration_s) if limit_s is None else F.coalesce(limit_s, F.lit(DEFAULT.default_duration_s))
    limit_at = F.col("submitted") + (limit * SECOND).cast("long")
    closed = F.least("done_at", limit_at)  # least leaves nulls out
    tick = tick_s * SECOND
    return w.withColumn("timed_out", F.coalesce(F.col("done_at") > limit_at, F.lit(True))).withColumn("notified_at", (F.ceil(closed / F.lit(tick)) * tick).cast("long"))


_LOG = f"""e AS ({E_SQL}), {attempts_sql('e', '0.4')}, lg AS (SELECT request_id, workflow_id, rater_id, 'PENDING' AS status, t AS "at" FROM oc UNION ALL SELECT request_id, workflow_id, rater_id, status, t + CAST(round((waited_s + service_seconds) * 1000000) AS BIGINT) FROM oc), ls AS (SELECT request_id, arg_max(workflow_id, "at") AS workflow_id, arg_max(rater_id, "at") AS rater_id, arg_max(status, "at") AS status, max("at") AS "at" FROM lg GROUP BY ALL)"""
DONE_SQL = """td AS (SELECT workflow_id, request_id, min("at") AS asked_at, min("at") FILTER (status <> 'PENDING') AS ended_at FROM lg GROUP BY ALL), wd AS (SELECT workflow_id, min(asked_at) AS submitted, CASE WHEN count(ended_at) = count(*) THEN max(ended_at) END AS done_at, count(*) AS tasks FROM td GROUP BY ALL), nt AS (SELECT *, coalesce(done_at > submitted + lim, true) AS timed_out, CAST(ceil(least(done_at, submitted + lim) / 60000000) AS BIGINT) * 60000000 AS notified_at FROM (SELECT *, {lim} AS lim FROM wd))"""
STUCK_SQL = "CAST('0x' || substr(md5(concat_ws('|', CAST(request_id AS VARCHAR), '0', 'stuck')), 1, 8) AS BIGINT) / 4294967296.0"


@query("task_latest_state", f"""WITH {_LOG} SELECT request_id, workflow_id, rater_id, status, "at" FROM ls""")
def task_latest_state(spark, sf_dir):
    return latest_state(state_log(events_trace(spark, sf_dir)))


@query("workflow_status", f"""WITH {_LOG} SELECT workflow_id, count(*) AS tasks, CAST(count(*) FILTER (status = 'COMPLETED') AS BIGINT) AS completed, CAST(count(*) FILTER (status = 'FAILED') AS BIGINT) AS failed, CAST(count(*) FILTER (status = 'PENDING') AS BIGINT) AS pending, round(100 * count(*) FILTER (status <> 'PENDING') / count(*), 4) AS percent_done, max("at") AS last_at FROM ls GROUP BY ALL""")
def q_workflow_status(spark, sf_dir):
    return workflow_status(latest_state(state_log(events_trace(spark, sf_dir))))


@query("workflow_completion", f"WITH {_LOG}, {DONE_SQL.format(lim='21600000000')} SELECT workflow_id, tasks, submitted, done_at, notified_at FROM nt")
def workflow_completion(spark, sf_dir):
    return completions(state_log(events_trace(spark, sf_dir))).select("workflow_id", "tasks", "submitted", "done_at", "notified_at")


@query("workflow_timeout", f"WITH {_LOG}, {DONE_SQL.format(lim='CASE WHEN workflow_id % 2 = 0 THEN 1800000000 ELSE 21600000000 END')} SELECT timed_out, count(*) AS workflows, round(avg((notified_at - submitted) / 1e6), 4) AS mean_latency_s FROM nt GROUP BY ALL")
def workflow_timeout(spark, sf_dir):
    c = completions(state_log(events_trace(spark, sf_dir)), F.when(F.col("workflow_id") % 2 == 0, F.lit(1800.0)))
    return c.groupBy("timed_out").agg(F.count("*").alias("workflows"), F.round(F.avg((F.col("notified_at") - F.col("submitted")) / 1e6), 4).alias("mean_latency_s"))


@query("workflow_stuck", f"WITH {_LOG.replace('lg AS', 'l0 AS', 1).replace('FROM lg', 'FROM l0')}, lg AS (SELECT * FROM l0 WHERE status = 'PENDING' OR {STUCK_SQL} >= 0.05), {DONE_SQL.format(lim='21600000000')} SELECT workflow_id, tasks, submitted, done_at, timed_out, notified_at FROM nt")
def workflow_stuck(spark, sf_dir):
    """One task in twenty never ends: its workflow is notified at its limit."""
    return completions(state_log(events_trace(spark, sf_dir), p_stuck=0.05)).select("workflow_id", "tasks", "submitted", "done_at", "timed_out", "notified_at")


_LAT = f"WITH {_LOG}, {DONE_SQL.format(lim='21600000000')}, wr AS (SELECT DISTINCT workflow_id, rater_id FROM lg) SELECT rater_id, submitted // 86400000000 AS day, count(*) AS workflows, round(quantile_cont((notified_at - submitted) / 1e6, 0.75), 4) AS p75_s FROM nt JOIN wr USING (workflow_id) GROUP BY ALL"


@query("latency_p75", _LAT)
def latency_p75(spark, sf_dir):
    """75th percentile of metric latency by rater and day of submission."""
    log = state_log(events_trace(spark, sf_dir))
    c = completions(log).join(log.select("workflow_id", "rater_id").distinct(), "workflow_id")
    return c.groupBy("rater_id", F.floor(F.col("submitted") / F.lit(86_400_000_000)).cast("long").alias("day")).agg(F.count("*").alias("workflows"), F.round(F.expr("percentile((notified_at - submitted) / 1e6, 0.75)"), 4).alias("p75_s"))


def workflows(spark, sf_dir) -> DataFrame:
    """Orders as evaluation workflows, with what the priority heuristics look at."""
    o = table(spark, sf_dir, "orders", "o_orderkey", "o_custkey", "o_orderdate", "o_orderpriority")
    c = table(spark, sf_dir, "customer", "c_custkey", "c_acctbal", "c_mktsegment")
    top = c.agg(F.expr("percentile(c_acctbal, 0.9)").alias("cut"))
    n = table(spark, sf_dir, "lineitem", "l_orderkey").groupBy("l_orderkey").agg(F.count("*").alias("n_queries"))
    x = o.join(n, o["o_orderkey"] == n["l_orderkey"], "left").join(c, o["o_custkey"] == c["c_custkey"]).join(F.broadcast(top))
    return x.select(F.col("o_orderkey").alias("workflow_id"), F.col("o_custkey").alias("requester_id"), F.col("o_orderpriority").alias("priority"), F.coalesce("n_queries", F.lit(0)).alias("n_queries"), (F.col("c_acctbal") >= F.col("cut")).alias("privileged"), (F.col("c_mktsegment") == "MACHINERY").alias("automated"))


def priority_score(w: DataFrame, large: int = 8) -> DataFrame:
    """4 critical metric, 3 checkpoint release, 2 privileged requester, 1 human, -2 too many queries; class by score."""
    one = lambda c: c.cast("int")
    s = 4 * one(F.col("priority") == "1-URGENT") + 3 * one(F.col("priority") == "2-HIGH") + 2 * one(F.col("privileged")) + one(~F.col("automated")) - 2 * one(F.col("n_queries") > large)
    return w.withColumn("score", s.cast("long")).withColumn("class", F.when(F.col("score") >= 4, "high").when(F.col("score") >= 1, "normal").otherwise("low"))


W_SQL = "wf AS (SELECT o_orderkey AS workflow_id, o_custkey AS requester_id, o_orderpriority AS priority, coalesce(n, 0) AS n_queries, c_acctbal >= (SELECT quantile_cont(c_acctbal, 0.9) FROM customer) AS privileged, c_mktsegment = 'MACHINERY' AS automated FROM orders LEFT JOIN (SELECT l_orderkey, count(*) AS n FROM lineitem GROUP BY ALL) ON o_orderkey = l_orderkey JOIN customer ON o_custkey = c_custkey), ps AS (SELECT *, CASE WHEN score >= 4 THEN 'high' WHEN score >= 1 THEN 'normal' ELSE 'low' END AS class FROM (SELECT *, 4 * CAST(priority = '1-URGENT' AS BIGINT) + 3 * CAST(priority = '2-HIGH' AS BIGINT) + 2 * CAST(privileged AS BIGINT) + CAST(NOT automated AS BIGINT) - 2 * CAST(n_queries > 8 AS BIGINT) AS score FROM wf))"


@query("priority_score", f"WITH {W_SQL} SELECT workflow_id, n_queries, score, class FROM ps")
def q_priority_score(spark, sf_dir):
    return priority_score(workflows(spark, sf_dir)).select("workflow_id", "n_queries", "score", "class")
