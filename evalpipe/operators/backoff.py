"""Retries: exponential back-off under a cap, deterministic attempt failures, deadlines, and the quota check."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from evalpipe.config import DEFAULT, HOUR
from evalpipe.plans.registry import query
from evalpipe.sources.traces import E_SQL, events_trace


def backoff_delay(attempt: Column, base_s: float = DEFAULT.backoff_base_s, factor: float = DEFAULT.backoff_factor, cap_s: float = DEFAULT.backoff_cap_s) -> Column:
    return F.least(F.lit(base_s) * F.pow(F.lit(factor), attempt), F.lit(cap_s))


def uniform(task: Column, attempt: Column, salt: str = "r") -> Column:
    """A number in [0, 1) that depends on the task, the attempt and the salt alone, alike in every engine."""
    return F.conv(F.substring(F.md5(F.concat_ws("|", task.cast("string"), attempt.cast("string"), F.lit(salt))), 1, 8), 16, 10).cast("double") / 4294967296.0


def run_retries(tasks: DataFrame, p_fail: Column, base_s: float = DEFAULT.backoff_base_s, factor: float = DEFAULT.backoff_factor, cap_s: float = DEFAULT.backoff_cap_s, attempts: int = DEFAULT.max_attempts, salt: str = "r") -> DataFrame:
    """The tasks with attempts used, waited_s and status, after the first attempt that succeeds or all that are allowed.
    The attempts are a bounded array inside the row: nothing is exploded or shuffled, and it is a column of its own, which the
    planner doesn't repeat in what reads it."""
    tries = F.transform(F.sequence(F.lit(0), F.lit(attempts - 1)), lambda i: uniform(F.col("request_id"), i, salt) >= p_fail)
    tasks = tasks.withColumn("__first", F.array_position(tries, True))  # 0: none
    first = F.col("__first")
    done = first > 0
    used = F.when(done, first).otherwise(attempts).cast("long")
    fails = F.when(done, first - 1).otherwise(attempts - 1).cast("int")
    waits = F.aggregate(F.when(fails > 0, F.sequence(F.lit(0), fails - 1)).otherwise(F.array().cast("array<int>")), F.lit(0.0), lambda a, i: a + backoff_delay(i, base_s, factor, cap_s))
    return tasks.withColumn("attempts", used).withColumn("waited_s", waits).withColumn("status", F.when(done, "COMPLETED").otherwise("FAILED")).drop("__first")


def apply_deadline(outcomes: DataFrame, deadline_s: float = DEFAULT.deadline_s) -> DataFrame:
    return outcomes.withColumn("status", F.when(F.col("waited_s") + F.col("service_seconds") > deadline_s, "FAILED").otherwise(F.col("status")))


def p_by_load(requests: DataFrame) -> DataFrame:
    """Failure share of a request from its day's load: 0.25 plus 0.6 times how far the day is above the least busy one."""
    day = F.floor(F.col("t") / F.lit(24 * HOUR)).cast("long")
    load = requests.groupBy(day.alias("day")).agg(F.count("*").alias("c"))
    ends = load.agg(F.min("c").alias("lo"), F.max("c").alias("hi"))
    p = load.join(F.broadcast(ends)).select("day", (0.25 + 0.6 * (F.col("c") - F.col("lo")) / F.greatest(F.col("hi") - F.col("lo"), F.lit(1))).alias("p"))
    return requests.withColumn("day", day).join(F.broadcast(p), "day")  # a row a day


def attempts_sql(source: str, p: str, base: float = 30, factor: float = 2, cap: float = 1800, n: int = 8) -> str:
    u = "CAST('0x' || substr(md5(concat_ws('|', CAST(request_id AS VARCHAR), CAST(i AS VARCHAR), 'r')), 1, 8) AS BIGINT) / 4294967296.0"
    return f"""tr AS (SELECT request_id, i, {u} >= {p} AS ok FROM {source}, (SELECT unnest(range({n})) AS i)), fs AS (SELECT request_id, min(i) FILTER (ok) AS f FROM tr GROUP BY ALL),
     oc AS (SELECT s.*, coalesce(f + 1, {n}) AS attempts, (SELECT coalesce(sum(least({base} * pow({factor}, i), {cap})), 0) FROM (SELECT unnest(range({n})) AS i) WHERE i < coalesce(f, {n - 1})) AS waited_s, CASE WHEN f IS NULL THEN 'FAILED' ELSE 'COMPLETED' END AS status FROM {source} s JOIN fs USING (request_id))"""


_SMALL = f"e AS ({E_SQL}), "


def retry_schedule(tasks: DataFrame, p_fail: Column, base_s: float = DEFAULT.backoff_base_s, factor: float = DEFAULT.backoff_factor, cap_s: float = DEFAULT.backoff_cap_s, attempts: int = DEFAULT.max_attempts) -> DataFrame:
    """A row an attempt that a task takes, numbered from 0: the delay that would follow it, and that with all before it."""
    x = run_retries(tasks, p_fail, base_s, factor, cap_s, attempts).select("request_id", F.explode(F.sequence(F.lit(0).cast("long"), F.col("attempts") - 1)).alias("attempt"))
    w = Window.partitionBy("request_id").orderBy("attempt")
    return x.withColumn("delay_s", backoff_delay(F.col("attempt"), base_s, factor, cap_s)).withColumn("waited_s", F.sum("delay_s").over(w))


@query("backoff_schedule", f"WITH {_SMALL}{attempts_sql('e', '0.4')} SELECT request_id, CAST(i AS BIGINT) AS attempt, least(30 * pow(2, i), 1800) AS delay_s, sum(least(30 * pow(2, i), 1800)) OVER (PARTITION BY request_id ORDER BY i) AS waited_s FROM oc, (SELECT unnest(range(8)) AS i) WHERE i < attempts")
def backoff_schedule(spark, sf_dir):
    return retry_schedule(events_trace(spark, sf_dir), F.lit(0.4))


def _outcome_sql(tail: str, **kw) -> str:
    return f"WITH {_SMALL}{attempts_sql('e', '0.4', **kw)} {tail}"


_BY_RATER = "SELECT rater_id, status, count(*) AS n, CAST(sum(attempts) AS BIGINT) AS attempts, round(sum(waited_s), 3) AS waited_s FROM oc GROUP BY ALL"


def _by_rater(x: DataFrame) -> DataFrame:
    return x.groupBy("rater_id", "status").agg(F.count("*").alias("n"), F.sum("attempts").alias("attempts"), F.round(F.sum("waited_s"), 3).alias("waited_s"))


@query("backoff_outcome", _outcome_sql(_BY_RATER))
def backoff_outcome(spark, sf_dir):
    return _by_rater(run_retries(events_trace(spark, sf_dir), F.lit(0.4)))


@query("backoff_quota", _outcome_sql(_BY_RATER, base=5, factor=1, cap=5))
def backoff_quota(spark, sf_dir):
    """After a quota refusal: a short fixed wait."""
    s = DEFAULT.quota_backoff_s
    return _by_rater(run_retries(events_trace(spark, sf_dir), F.lit(0.4), s, 1.0, s))


@query("base_nobackoff", _outcome_sql(_BY_RATER, base=0, factor=1, cap=0))
def base_nobackoff(spark, sf_dir):
    return _by_rater(run_retries(events_trace(spark, sf_dir), F.lit(0.4), 0.0, 1.0, 0.0))


@query("retry_counts", _outcome_sql("SELECT priority_class, round(avg(attempts), 6) AS mean_attempts, max(attempts) AS most_attempts FROM oc GROUP BY ALL"))
def retry_counts(spark, sf_dir):
    return run_retries(events_trace(spark, sf_dir), F.lit(0.4)).groupBy("priority_class").agg(F.round(F.avg("attempts"), 6).alias("mean_attempts"), F.max("attempts").alias("most_attempts"))


_LOAD = f"e0 AS ({E_SQL}), ld AS (SELECT t // 86400000000 AS day, count(*) AS c FROM e0 GROUP BY ALL), e AS (SELECT e0.*, ld.day, 0.25 + 0.6 * (c - (SELECT min(c) FROM ld)) / greatest((SELECT max(c) - min(c) FROM ld), 1) AS p FROM e0 JOIN ld ON e0.t // 86400000000 = ld.day), "
_DEAD = f"WITH {_LOAD}{attempts_sql('e', 'p')}, dl AS (SELECT *, CASE WHEN waited_s + service_seconds > 7200 THEN 'FAILED' ELSE status END AS final FROM oc), fr AS (SELECT day, count(*) AS requests, CAST(count(*) FILTER (final = 'FAILED') AS BIGINT) AS failed, count(*) FILTER (final = 'FAILED') / count(*) AS rate FROM dl GROUP BY ALL)"


def failures_by_day(spark, sf_dir) -> DataFrame:
    x = apply_deadline(run_retries(p_by_load(events_trace(spark, sf_dir)), F.col("p")))
    return x.groupBy("day").agg(F.count("*").alias("requests"), F.count_if(F.col("status") == "FAILED").alias("failed")).withColumn("rate", F.col("failed") / F.col("requests"))


@query("deadline_failures", f"{_DEAD} SELECT day, requests, failed, round(rate, 6) AS rate FROM fr")
def deadline_failures(spark, sf_dir):
    return failures_by_day(spark, sf_dir).withColumn("rate", F.round("rate", 6))


_PCT = f"{_DEAD} SELECT round(quantile_cont(rate, 0.5), 6) AS p50, round(quantile_cont(rate, 0.8), 6) AS p80, round(quantile_cont(rate, 0.9), 6) AS p90, round(quantile_cont(1 - rate, 0.8), 6) AS success_p80 FROM fr"


@query("failure_percentiles", _PCT)
def failure_percentiles(spark, sf_dir):
    r = lambda e: F.round(F.expr(e), 6)
    return failures_by_day(spark, sf_dir).agg(r("percentile(rate, 0.5)").alias("p50"), r("percentile(rate, 0.8)").alias("p80"), r("percentile(rate, 0.9)").alias("p90"), r("percentile(1 - rate, 0.8)").alias("success_p80"))


@query("wl_failures", _PCT)
def wl_failures(spark, sf_dir):
    return failure_percentiles(spark, sf_dir)


def quota_gate(tasks: DataFrame, rules: DataFrame, tick_us: int = HOUR) -> DataFrame:
    """Admits of each workflow and tick the first floor(t a) - floor((t-1) a) tasks, which spreads fractional rates evenly.
    rules: workflow_id, rater_id, allowed (tasks a tick)."""
    tick = F.floor(F.col("t") / F.lit(tick_us)).cast("long")
    x = tasks.withColumn("tick", tick).join(rules, ["workflow_id", "rater_id"], "left")
    k = F.row_number().over(Window.partitionBy("workflow_id", "rater_id", "tick").orderBy("t", "request_id"))
    room = F.floor(F.col("tick") * F.col("allowed")) - F.floor((F.col("tick") - 1) * F.col("allowed"))
    return x.withColumn("admitted", F.coalesce(k <= room, F.lit(False)))


@query("quota_gate", f"WITH e AS (SELECT request_id, requester_id AS workflow_id, rater_id, t FROM ({E_SQL})), r AS (SELECT workflow_id, rater_id, 0.05 + 0.05 * (workflow_id % 3) AS allowed FROM (SELECT DISTINCT workflow_id, rater_id FROM e)), x AS (SELECT *, t // {HOUR} AS tick, row_number() OVER (PARTITION BY workflow_id, rater_id, t // {HOUR} ORDER BY t, request_id) AS k FROM e JOIN r USING (workflow_id, rater_id)) SELECT rater_id, k <= floor(tick * CAST(allowed AS DOUBLE)) - floor((tick - 1) * CAST(allowed AS DOUBLE)) AS admitted, count(*) AS n FROM x GROUP BY ALL")
def q_quota_gate(spark, sf_dir):
    e = events_trace(spark, sf_dir).select("request_id", F.col("requester_id").alias("workflow_id"), "rater_id", "t")
    rules = e.select("workflow_id", "rater_id").distinct().withColumn("allowed", (F.lit(0.05).cast("decimal(10,2)") + F.lit(0.05).cast("decimal(10,2)") * (F.col("workflow_id") % 3)).cast("double"))
    return quota_gate(e, rules).groupBy("rater_id", "admitted").agg(F.count("*").alias("n"))


def model_admission(ticks: DataFrame, capacity: int, classes: list[str]) -> DataFrame:
    """Of each tick's demand the model takes high classes first, up to its capacity; the rest is refused."""
    place = F.array_position(F.array(*[F.lit(c) for c in classes]), F.col("priority_class"))
    w = Window.partitionBy("rater_id", "tick").orderBy("place").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    x = ticks.withColumn("place", place).withColumn("before", F.sum("n").over(w) - F.col("n"))
    return x.withColumn("admitted", F.greatest(F.lit(0), F.least(F.col("n"), F.lit(capacity) - F.col("before"))).cast("long")).drop("place", "before")


@query("model_admission", f"WITH e AS ({E_SQL}), c AS (SELECT rater_id, priority_class, t // {HOUR} AS tick, count(*) AS n FROM e GROUP BY ALL), x AS (SELECT *, sum(n) OVER (PARTITION BY rater_id, tick ORDER BY priority_class) - n AS bf FROM c) SELECT rater_id, priority_class, CAST(sum(n) AS BIGINT) AS n, CAST(sum(greatest(0, least(n, 3 - bf))) AS BIGINT) AS admitted FROM x GROUP BY ALL")
def q_model_admission(spark, sf_dir):
    from evalpipe.operators.queueing import CLASSES, arrivals

    x = model_admission(arrivals(events_trace(spark, sf_dir), by=("rater_id", "priority_class")), 3, CLASSES)
    return x.groupBy("rater_id", "priority_class").agg(F.sum("n").alias("n"), F.sum("admitted").alias("admitted"))
