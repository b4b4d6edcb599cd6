"""The rater interface and the whole fulfilment run.

A rater names its inputs, builds its prompt as a Column, may join external data, and predicts; requests are dispatched by
rater id. The raters here are deterministic stand-ins for models.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from evalpipe.config import DAY, DEFAULT, HOUR, SECOND
from evalpipe.operators.archive import chain_sql, classify_trace, pair_items
from evalpipe.operators.backoff import apply_deadline, attempts_sql, run_retries
from evalpipe.operators.lifecycle import DONE_SQL, completions
from evalpipe.operators.queueing import arrivals, drain, make_batches, task_departures
from evalpipe.plans.registry import query
from evalpipe.sources.tables import table
from evalpipe.sources.traces import E_SQL, events_trace


class Rater:
    """output_schema is the rater's own; the common archive keeps it as JSON."""

    rater_id = "base"
    output_schema = "rating double"

    def enrich(self, requests: DataFrame) -> DataFrame:
        return requests

    def prompt(self, requests: DataFrame) -> Column:
        raise NotImplementedError

    def predict(self, prompted: DataFrame) -> DataFrame:
        raise NotImplementedError

    def run(self, requests: DataFrame) -> DataFrame:
        x = self.enrich(requests)
        return self.predict(x.withColumn("prompt", self.prompt(x))).withColumn("rater_id", F.lit(self.rater_id))


class PageQuality(Rater):
    """Rates by a digest of the prompt, in SQL functions."""

    rater_id, output_schema = "page_quality", "rating double"

    def prompt(self, requests: DataFrame) -> Column:
        return F.concat(F.lit("How good is the page "), "url", F.lit("?"))

    def predict(self, prompted: DataFrame) -> DataFrame:
        return prompted.withColumn("rating", F.conv(F.substring(F.md5("prompt"), 1, 2), 16, 10).cast("double") / 255)


class NeedsMet(Rater):
    """Rates in Arrow batches, as a model on an accelerator would; the model is loaded once a task."""

    rater_id, output_schema = "needs_met", "rating double"

    def __init__(self, queries: DataFrame):
        self.queries = queries

    def enrich(self, requests: DataFrame) -> DataFrame:
        return pair_items(requests, self.queries)

    def prompt(self, requests: DataFrame) -> Column:
        return F.concat(F.lit("Does "), "url", F.lit(" answer "), "query_text", F.lit("?"))

    def predict(self, prompted: DataFrame) -> DataFrame:
        @F.pandas_udf("double")
        def model(prompts: Iterator[pd.Series]) -> Iterator[pd.Series]:
            scale = 1 / 100
            for p in prompts:
                yield (p.str.len() % 101) * scale

        return prompted.withColumn("rating", model("prompt"))


def dispatch(requests: DataFrame, raters: list[Rater]) -> DataFrame:
    """Every request through its rater; raters' own columns are filled with null for the others."""
    out = None
    for r in raters:
        x = r.run(requests.where(F.col("rater_id") == r.rater_id).drop("rater_id"))
        out = x if out is None else out.unionByName(x, allowMissingColumns=True)
    return out


def _requests(spark, sf_dir) -> DataFrame:
    return table(spark, sf_dir, "pages", "page_id", "url").withColumn("rater_id", F.when(F.col("page_id") % 3 == 0, "needs_met").otherwise("page_quality"))


_PROMPTED = "x AS (SELECT page_id, CASE WHEN page_id % 3 = 0 THEN 'needs_met' ELSE 'page_quality' END AS rater_id, CASE WHEN page_id % 3 = 0 THEN 'Does ' || url || ' answer ' || b.text || '?' ELSE 'How good is the page ' || url || '?' END AS prompt FROM pages LEFT JOIN (SELECT text, row_number() OVER (ORDER BY item_id) - 1 AS r FROM benchmark) b ON page_id % (SELECT count(*) FROM benchmark) = r)"


def _dispatched(spark, sf_dir) -> DataFrame:
    q = table(spark, sf_dir, "benchmark", "item_id", "text")
    return dispatch(_requests(spark, sf_dir), [PageQuality(), NeedsMet(q)])


@query("rater_dispatch", f"WITH {_PROMPTED} SELECT page_id, rater_id, round(CASE WHEN rater_id = 'needs_met' THEN (length(prompt) % 101) / 100 ELSE CAST('0x' || substr(md5(prompt), 1, 2) AS BIGINT) / 255 END, 6) AS rating FROM x")
def rater_dispatch(spark, sf_dir):
    return _dispatched(spark, sf_dir).select("page_id", "rater_id", F.round("rating", 6).alias("rating"))


@query("prompt_build", f"WITH {_PROMPTED} SELECT page_id, rater_id, prompt FROM x")
def prompt_build(spark, sf_dir):
    return _dispatched(spark, sf_dir).select("page_id", "rater_id", "prompt")


class KeyRater(Rater):
    """A stand-in for the traces: rates a result by a digest of its key."""

    def __init__(self, rater_id: str, key: str = "result_key"):
        self.rater_id, self.key = rater_id, key

    def prompt(self, requests: DataFrame) -> Column:
        return F.concat_ws(" ", F.lit("Rate"), F.col(self.key).cast("string"), F.lit("as"), F.lit(self.rater_id))

    def predict(self, prompted: DataFrame) -> DataFrame:
        return prompted.withColumn("rating", F.conv(F.substring(F.md5("prompt"), 1, 2), 16, 10).cast("double") / 255)


@dataclass(frozen=True)
class Fulfilment:
    """tasks: a row a request with hit, anchor, batch_no, delivered, sent, refusals, attempts, status and ended_at. log: their
    states. notices: a row a workflow when the checker sees it complete or out of time. archive: the new entries, rated."""

    tasks: DataFrame
    log: DataFrame
    notices: DataFrame
    archive: DataFrame


def fulfil(requests: DataFrame, key: list[str], freshness_us: int = DEFAULT.freshness_us, cache: bool = True, batch: int = DEFAULT.batch_size, p_fail: float = 0.3, delivery: int | None = None, quota: DataFrame | int | None = None, raters: list[Rater] | None = None, tick_us: int = HOUR) -> Fulfilment:
    """The whole run. Intake: requests that the archive serves are COMPLETED at once, the others become PENDING tasks in batches
    of a workflow and rater. Queue: a rater's tasks are delivered at most `delivery` a tick. Quota check: of those the quota
    lets a number a tick through (one for all raters, or rater_id and quota); the others are refused, wait, and come again
    in order. Rating: attempts with back-off under a deadline; what succeeds is rated by its rater and archived. States are
    logged, and the checker notifies each workflow. Without `delivery` or `quota` that stage holds nothing up."""
    asked = requests.where("t IS NOT NULL")
    c = classify_trace(asked, key, freshness_us) if cache else asked.withColumn("hit", F.lit(False)).withColumn("anchor", F.col("t"))
    no = lambda k: F.lit(None).cast(k)
    done = c.where("hit").select("*", no("long").alias("batch_no"), no("long").alias("delivered"), no("long").alias("sent"), F.lit(0).cast("long").alias("refusals"), F.lit(0).cast("long").alias("attempts"), F.lit("COMPLETED").alias("status"), F.col("t").alias("ended_at"))
    todo = make_batches(c.where("NOT hit"), batch).drop("pos").withColumn("delivered", F.floor(F.col("t") / F.lit(tick_us)).cast("long"))
    if delivery is not None:
        out = task_departures(todo, drain(arrivals(todo, tick_us), delivery), tick_us=tick_us, capacity=delivery)
        todo = todo.drop("delivered").join(out.select("request_id", F.col("left").alias("delivered")), "request_id")
    todo = todo.withColumn("sent", F.col("delivered"))
    if quota is not None:
        due = todo.select("request_id", "rater_id", (F.col("delivered") * tick_us).alias("t"))
        ticks = arrivals(due, tick_us)
        if isinstance(quota, int):
            out = task_departures(due, drain(ticks, quota), tick_us=tick_us, capacity=quota)
        else:
            q = F.broadcast(quota.select("rater_id", F.greatest(F.lit(1), F.floor("quota")).cast("long").alias("quota")))  # a row a rater
            out = task_departures(due.join(q, "rater_id"), drain(ticks.join(q, "rater_id"), F.col("quota"), ("rater_id", "quota")), ("rater_id", "quota"), tick_us, F.col("quota"))
        todo = todo.drop("sent").join(out.select("request_id", F.col("left").alias("sent")), "request_id")
    todo = todo.withColumn("refusals", F.col("sent") - F.col("delivered"))
    start = F.greatest(F.col("t"), F.col("sent") * tick_us)
    todo = apply_deadline(run_retries(todo, F.lit(p_fail)))
    todo = todo.withColumn("ended_at", start + F.round((F.col("waited_s") + F.col("service_seconds")) * SECOND).cast("long")).drop("waited_s")
    tasks = done.unionByName(todo)
    states = F.array(F.struct(F.lit("PENDING").alias("status"), F.col("t").alias("at")), F.struct(F.col("status").alias("status"), F.col("ended_at").alias("at")))
    log = tasks.select("request_id", "workflow_id", "requester_id", "rater_id", F.explode(states).alias("s")).select("request_id", "workflow_id", "requester_id", "rater_id", "s.status", "s.at")
    rated = todo.where("status = 'COMPLETED'")
    archive = (dispatch(rated, raters) if raters else KeyRater("", key[0]).predict(rated.withColumn("prompt", F.concat_ws(" ", *key)))).select(*dict.fromkeys([*key, "rater_id"]), F.col("ended_at").alias("created_at"), "rating")
    return Fulfilment(tasks, log, completions(log), archive)


_FUL = f"""WITH {chain_sql(E_SQL, "concat(rater_id, '/', result_key)", DAY)}, ff AS (SELECT r.*, row_number() OVER (PARTITION BY k, tt ORDER BY request_id) = 1 AND EXISTS (SELECT 1 FROM miss WHERE miss.k = r.k AND miss.a = r.tt) AS is_miss FROM r), mi AS (SELECT * FROM ff WHERE is_miss), {attempts_sql('mi', '0.3')},
  fin AS (SELECT rater_id, CASE WHEN waited_s + service_seconds > 7200 THEN 'FAILED' ELSE status END AS status, attempts, false AS hit FROM oc UNION ALL SELECT rater_id, 'COMPLETED', 0, true FROM ff WHERE NOT is_miss)
  SELECT rater_id, hit, status, count(*) AS n, CAST(sum(attempts) AS BIGINT) AS attempts FROM fin GROUP BY ALL"""


@query("fulfil_summary", _FUL)
def fulfil_summary(spark, sf_dir):
    return fulfil(events_trace(spark, sf_dir), ["rater_id", "result_key"], DAY).tasks.groupBy("rater_id", "hit", "status").agg(F.count("*").alias("n"), F.sum("attempts").alias("attempts"))


# two queues in a row, each by its closed form: task k (from 0) of a rater leaves in hour floor((k + max of c * due - k up to it) / c)
_RUN = f"""WITH {chain_sql(E_SQL, "concat(rater_id, '/', result_key)", DAY)}, ff AS (SELECT r.*, row_number() OVER (PARTITION BY k, tt ORDER BY request_id) = 1 AND EXISTS (SELECT 1 FROM miss WHERE miss.k = r.k AND miss.a = r.tt) AS is_miss FROM r), mi AS (SELECT * EXCLUDE (k) FROM ff WHERE is_miss), {attempts_sql('mi', '0.3')},
  cp AS (SELECT greatest(1, CAST(round(3 * count(*) / 10000) AS BIGINT)) AS c FROM r), q1 AS (SELECT oc.*, c, t // {HOUR} AS h, row_number() OVER (PARTITION BY rater_id ORDER BY t, request_id) - 1 AS k FROM oc, cp),
  q2 AS (SELECT *, (k + max(2 * c * h - k) OVER (PARTITION BY rater_id ORDER BY k)) // (2 * c) AS delivered FROM q1), q3 AS (SELECT *, row_number() OVER (PARTITION BY rater_id ORDER BY delivered, request_id) - 1 AS j FROM q2), q4 AS (SELECT *, (j + max(c * delivered - j) OVER (PARTITION BY rater_id ORDER BY j)) // c AS sent FROM q3),
  ts AS (SELECT workflow_id, rater_id, request_id, false AS hit, sent - delivered AS refusals, attempts, CASE WHEN waited_s + service_seconds > 7200 THEN 'FAILED' ELSE status END AS status, t, greatest(t, sent * {HOUR}) + CAST(round((waited_s + service_seconds) * 1000000) AS BIGINT) AS ended_at FROM q4
   UNION ALL SELECT workflow_id, rater_id, request_id, true, 0, 0, 'COMPLETED', t, t FROM ff WHERE NOT is_miss),
  lg AS (SELECT workflow_id, request_id, 'PENDING' AS status, t AS "at" FROM ts UNION ALL SELECT workflow_id, request_id, status, ended_at FROM ts), {DONE_SQL.format(lim='21600000000')}, wr AS (SELECT workflow_id, min(rater_id) AS rater_id FROM ts GROUP BY ALL), nn AS (SELECT rater_id, count(*) AS workflows, CAST(count(*) FILTER (timed_out) AS BIGINT) AS timed_out, round(quantile_cont((notified_at - submitted) / 1e6, 0.75), 4) AS p75_s FROM nt JOIN wr USING (workflow_id) GROUP BY ALL),
  tt AS (SELECT rater_id, count(*) AS requests, CAST(count(*) FILTER (hit) AS BIGINT) AS hits, CAST(sum(refusals) AS BIGINT) AS refusals, CAST(sum(attempts) AS BIGINT) AS attempts, CAST(count(*) FILTER (status = 'FAILED') AS BIGINT) AS failed, CAST(count(*) FILTER (NOT hit AND status = 'COMPLETED') AS BIGINT) AS archived FROM ts GROUP BY ALL)
  SELECT * FROM tt JOIN nn USING (rater_id)"""


@query("fulfil_run", _RUN)
def fulfil_run(spark, sf_dir):
    """The run over the event trace with both limits scaled with it: delivery at twice the quota, the quota three an hour for
    10,000 requests. A row a rater; a workflow counts under its first rater."""
    e = events_trace(spark, sf_dir)
    c = max(1, int(3 * e.count() / 10_000 + 0.5))
    names = [r[0] for r in e.select("rater_id").distinct().collect()]  # a row a rater
    run = fulfil(e, ["rater_id", "result_key"], DAY, delivery=2 * c, quota=c, raters=[KeyRater(x) for x in names])
    t = run.tasks.groupBy("rater_id").agg(F.count("*").alias("requests"), F.count_if("hit").alias("hits"), F.sum("refusals").alias("refusals"), F.sum("attempts").alias("attempts"), F.count_if(F.col("status") == "FAILED").alias("failed"))
    first = run.tasks.groupBy("workflow_id").agg(F.min("rater_id").alias("rater_id"))
    n = run.notices.join(first, "workflow_id").groupBy("rater_id").agg(F.count("*").alias("workflows"), F.count_if("timed_out").alias("timed_out"), F.round(F.expr("percentile((notified_at - submitted) / 1e6, 0.75)"), 4).alias("p75_s"))
    return t.join(run.archive.groupBy("rater_id").agg(F.count("rating").alias("archived")), "rater_id").join(n, "rater_id")
