"""Quota management: traffic rules by workflow, weighted max-min shares, rules as of a request, usage, active workflows."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from evalpipe.config import DAY
from evalpipe.operators.lifecycle import W_SQL, priority_score, workflows
from evalpipe.plans.registry import query
from evalpipe.sources.tables import micros, table
from evalpipe.sources.traces import E_SQL, L_SQL, events_trace, orders_trace

WEIGHTS = {"high": 4.0, "normal": 2.0, "low": 1.0}


def class_weight(c: Column) -> Column:
    return F.when(c == "high", 4.0).when(c == "normal", 2.0).otherwise(1.0)


def fair_share(demands: DataFrame, capacity: Column | float, by: tuple[str, ...] = ("rater_id",)) -> DataFrame:
    """Weighted max-min share in closed form: in order of demand over weight, theta_i = (C - demands before i) / weights from i
    on; all get their demand if it fits, otherwise at most max(theta) times their weight. Demands are first summed by their
    ratio (a tie moves theta in one direction, so its ends suffice); the sort is over ratios, and a row a `by` goes back to
    the workflows by broadcast. Demands or weights that are null or not positive get nothing."""
    c = F.lit(capacity) if isinstance(capacity, float) else capacity
    x = demands.withColumn("__c", c)
    live = (F.col("demand") > 0) & (F.col("weight") > 0)
    g = x.where(live).groupBy(*by, (F.col("demand") / F.col("weight")).alias("__r")).agg(F.sum("demand").alias("__d"), F.sum("weight").alias("__w"), F.max("__c").alias("__c"))
    w = Window.partitionBy(*by).orderBy("__r")
    every = Window.partitionBy(*by)
    before = lambda v: F.sum(v).over(w.rowsBetween(Window.unboundedPreceding, 0)) - F.col(v)
    g = g.withColumn("__t", (F.col("__c") - before("__d")) / (F.sum("__w").over(every) - before("__w")))
    level = g.groupBy(*by).agg(F.max("__t").alias("__theta"), (F.sum("__d") <= F.max("__c")).alias("__fits"))
    x = x.join(F.broadcast(level), [*by], "left")
    share = F.when(F.col("__fits"), F.col("demand")).otherwise(F.least(F.col("demand"), F.col("__theta") * F.col("weight")))
    return x.withColumn("allowed", F.when(live, share).otherwise(0.0)).drop("__c", "__theta", "__fits")


def traffic_rules(w: DataFrame, demand: DataFrame, load: DataFrame, target: float = 0.9) -> DataFrame:
    """Allowed rate of each workflow: its class's weight, damped by its requester's other workflows, shares the model's
    capacity, which an overloaded model has less of. demand: workflow_id, rater_id, demand. load: rater_id, capacity, util."""
    x = demand.join(w.select("workflow_id", "requester_id", "class"), "workflow_id").join(F.broadcast(load), "rater_id")
    active = F.count("*").over(Window.partitionBy("requester_id", "rater_id"))
    x = x.withColumn("weight", class_weight(F.col("class")) / active)
    return fair_share(x, F.col("capacity") * F.least(F.lit(1.0), F.lit(target) / F.col("util")))


def fair_sql(source: str, cap: str, out: str, by: str = "rater_id", key: str = "workflow_id") -> str:
    return f"""{out}0 AS (SELECT *, {cap} AS cc, demand / weight AS rr FROM {source}), {out}1 AS (SELECT *, (cc - (sum(demand) OVER (PARTITION BY {by} ORDER BY rr, {key} ROWS UNBOUNDED PRECEDING) - demand)) / (sum(weight) OVER (PARTITION BY {by}) - (sum(weight) OVER (PARTITION BY {by} ORDER BY rr, {key} ROWS UNBOUNDED PRECEDING) - weight)) AS tt FROM {out}0),
     {out} AS (SELECT *, CASE WHEN sum(demand) OVER (PARTITION BY {by}) <= cc THEN demand ELSE least(demand, max(tt) OVER (PARTITION BY {by}) * weight) END AS allowed FROM {out}1)"""


_DEMAND = f"r AS ({L_SQL}), dm AS (SELECT workflow_id, rater_id, CAST(count(*) AS DOUBLE) AS demand FROM r GROUP BY ALL), ld AS (SELECT rater_id, sum(demand) * 0.5 AS capacity, 0.6 + 0.2 * row_number() OVER (ORDER BY rater_id) AS util FROM dm GROUP BY rater_id)"
_RULES = f"{W_SQL}, {_DEMAND}, rx AS (SELECT dm.*, ps.requester_id, ps.class, ld.capacity, ld.util, CASE class WHEN 'high' THEN 4.0 WHEN 'normal' THEN 2.0 ELSE 1.0 END / CAST(count(*) OVER (PARTITION BY requester_id, rater_id) AS DOUBLE) AS weight FROM dm JOIN ps USING (workflow_id) JOIN ld USING (rater_id)), {fair_sql('rx', 'capacity * least(1.0, 0.9 / util)', 'fs')}"


def _demand(spark, sf_dir) -> tuple[DataFrame, DataFrame]:
    d = orders_trace(spark, sf_dir).groupBy("workflow_id", "rater_id").agg(F.count("*").cast("double").alias("demand"))
    load = d.groupBy("rater_id").agg((F.sum("demand") * 0.5).alias("capacity")).withColumn("util", 0.6 + 0.2 * F.row_number().over(Window.orderBy("rater_id")))  # a row a rater
    return d, load


def _even(spark, sf_dir) -> DataFrame:
    """Every workflow's share of two fifths of its rater's demand, all weighing alike."""
    d, load = _demand(spark, sf_dir)
    c = F.broadcast(load.select("rater_id", (F.col("capacity") * 0.8).alias("c")))
    return fair_share(d.withColumn("weight", F.lit(1.0)).join(c, "rater_id"), F.col("c"))


def _rules(spark, sf_dir) -> DataFrame:
    return traffic_rules(priority_score(workflows(spark, sf_dir)), *_demand(spark, sf_dir))


@query("traffic_rules", f"WITH {_RULES} SELECT workflow_id, rater_id, round(allowed, 4) AS allowed FROM fs")
def q_traffic_rules(spark, sf_dir):
    return _rules(spark, sf_dir).select("workflow_id", "rater_id", F.round("allowed", 4).alias("allowed"))


@query("rules_priority", f"WITH {_RULES} SELECT class, count(*) AS n, round(sum(allowed) / sum(demand), 4) AS served_share FROM fs GROUP BY ALL")
def rules_priority(spark, sf_dir):
    return _rules(spark, sf_dir).groupBy("class").agg(F.count("*").alias("n"), F.round(F.sum("allowed") / F.sum("demand"), 4).alias("served_share"))


@query("rules_overload", f"WITH {_RULES} SELECT rater_id, round(CAST(max(util) AS DOUBLE), 4) AS util, round(sum(allowed), 3) AS allowed, round(max(capacity), 3) AS capacity FROM fs GROUP BY ALL")
def rules_overload(spark, sf_dir):
    return _rules(spark, sf_dir).groupBy("rater_id").agg(F.round(F.max("util"), 4).alias("util"), F.round(F.sum("allowed"), 3).alias("allowed"), F.round(F.max("capacity"), 3).alias("capacity"))


@query("rules_user", f"WITH {_RULES} SELECT requester_id, count(*) AS entries, round(sum(allowed), 4) AS allowed FROM fs GROUP BY ALL")
def rules_user(spark, sf_dir):
    return _rules(spark, sf_dir).groupBy("requester_id").agg(F.count("*").alias("entries"), F.round(F.sum("allowed"), 4).alias("allowed"))


_FAIR = f"{_DEMAND}, fx AS (SELECT *, CAST(1 AS DOUBLE) AS weight FROM dm), cp AS (SELECT rater_id, sum(demand) * 0.5 * 0.8 AS c FROM dm GROUP BY ALL), fy AS (SELECT fx.*, c FROM fx JOIN cp USING (rater_id)), {fair_sql('fy', 'c', 'fs')}"


@query("fair_share", f"WITH {_FAIR} SELECT rater_id, workflow_id, demand, round(allowed, 5) AS allowed FROM fs")
def q_fair_share(spark, sf_dir):
    return _even(spark, sf_dir).select("rater_id", "workflow_id", "demand", F.round("allowed", 5).alias("allowed"))


@query("wl_quota_1", f"WITH {_RULES}, au AS (SELECT fs.*, wf.automated FROM fs JOIN wf USING (workflow_id)) SELECT automated, count(*) AS n, round(sum(allowed) / sum(demand), 4) AS served_share FROM au GROUP BY ALL")
def wl_quota_1(spark, sf_dir):
    """Human against automated workflows."""
    w = workflows(spark, sf_dir).select("workflow_id", "automated")
    return _rules(spark, sf_dir).join(w, "workflow_id").groupBy("automated").agg(F.count("*").alias("n"), F.round(F.sum("allowed") / F.sum("demand"), 4).alias("served_share"))


@query("wl_quota_2", f"WITH {_FAIR}, big AS (SELECT workflow_id FROM dm GROUP BY ALL ORDER BY sum(demand) DESC, workflow_id LIMIT 1) SELECT workflow_id = (SELECT workflow_id FROM big) AS largest, count(*) AS n, round(sum(allowed) / sum(demand), 4) AS served_share FROM fs GROUP BY ALL")
def wl_quota_2(spark, sf_dir):
    """The largest workflow against all others: it can't hold them up."""
    d = _even(spark, sf_dir)
    top = d.groupBy("workflow_id").agg(F.sum("demand").alias("s")).orderBy(F.desc("s"), "workflow_id").limit(1).select(F.col("workflow_id").alias("big"))
    return d.join(F.broadcast(top)).groupBy((F.col("workflow_id") == F.col("big")).alias("largest")).agg(F.count("*").alias("n"), F.round(F.sum("allowed") / F.sum("demand"), 4).alias("served_share"))


@query("wl_quota_3", f"WITH {_RULES}, us AS (SELECT requester_id, count(DISTINCT workflow_id) AS workflows, sum(allowed) AS a, sum(demand) AS d FROM fs GROUP BY ALL) SELECT workflows, count(*) AS requesters, round(sum(a) / sum(d), 4) AS served_share FROM us GROUP BY ALL")
def wl_quota_3(spark, sf_dir):
    """Requesters by how many workflows they have: each further one adds less."""
    u = _rules(spark, sf_dir).groupBy("requester_id").agg(F.countDistinct("workflow_id").alias("workflows"), F.sum("allowed").alias("a"), F.sum("demand").alias("d"))
    return u.groupBy("workflows").agg(F.count("*").alias("requesters"), F.round(F.sum("a") / F.sum("d"), 4).alias("served_share"))


def rules_as_of(requests: DataFrame, rules: DataFrame) -> DataFrame:
    """Each request with the newest rule of its workflow and rater at its time, by one window over both."""
    key = ["workflow_id", "rater_id"]
    a = rules.select(*key, F.col("as_of").alias("t"), F.lit(0).alias("what"), F.struct("as_of", "allowed").alias("rule"), F.lit(None).cast(requests.schema["request_id"].dataType).alias("request_id"))
    b = requests.select(*key, "t", F.lit(1).alias("what"), F.lit(None).cast(a.schema["rule"].dataType).alias("rule"), "request_id")
    w = Window.partitionBy(*key).orderBy("t", "what").rowsBetween(Window.unboundedPreceding, 0)
    x = a.union(b).withColumn("r", F.last("rule", ignorenulls=True).over(w)).where("what = 1")
    return x.select("request_id", *key, "t", F.col("r.allowed").alias("allowed"), (F.col("t") - F.col("r.as_of")).alias("stale_us"))


@query("rules_asof", f"WITH e AS ({E_SQL}), q AS (SELECT request_id, requester_id AS workflow_id, rater_id, t FROM e), g AS (SELECT requester_id AS workflow_id, rater_id, (t // {DAY} + 1) * {DAY} AS as_of, count(*) AS allowed FROM e GROUP BY ALL) SELECT q.*, g.allowed, q.t - g.as_of AS stale_us FROM q ASOF LEFT JOIN g ON q.workflow_id = g.workflow_id AND q.rater_id = g.rater_id AND q.t >= g.as_of")
def rules_asof(spark, sf_dir):
    """Rules are refreshed at the end of each day from that day's requests."""
    e = events_trace(spark, sf_dir).select("request_id", F.col("requester_id").alias("workflow_id"), "rater_id", "t")
    rules = e.groupBy("workflow_id", "rater_id", ((F.floor(F.col("t") / F.lit(DAY)) + 1) * DAY).cast("long").alias("as_of")).agg(F.count("*").alias("allowed"))
    return rules_as_of(e, rules)


@query("quota_usage", f"WITH {_RULES} SELECT rater_id, class, CAST(sum(demand) AS BIGINT) AS used, round(sum(allowed), 4) AS allocated, CAST(count(*) FILTER (demand > allowed + 1e-6) AS BIGINT) AS over FROM fs GROUP BY ALL")
def quota_usage(spark, sf_dir):
    """Observed requests against what the traffic rules allocate, and how many workflows ask for more than they are given."""
    r = _rules(spark, sf_dir)
    return r.groupBy("rater_id", "class").agg(F.sum("demand").cast("long").alias("used"), F.round(F.sum("allowed"), 4).alias("allocated"), F.count_if(F.col("demand") > F.col("allowed") + 1e-6).alias("over"))


def active_workflows(w: DataFrame, tick_us: int, *by: str) -> DataFrame:
    """Running workflows at each tick that anything changes at, by a sweep over starts (+1) and ends (-1)."""
    ends = w.select(*by, F.explode(F.array(F.struct(F.col("start_at").alias("at"), F.lit(1).alias("d")), F.struct(F.col("end_at").alias("at"), F.lit(-1).alias("d")))).alias("e"))
    x = ends.groupBy(*by, F.floor(F.col("e.at") / F.lit(tick_us)).cast("long").alias("tick")).agg(F.sum("e.d").alias("d"))
    return x.select(*by, "tick", F.sum("d").over(Window.partitionBy(*by).orderBy("tick")).alias("active"))


@query("active_workflows", f"WITH x AS (SELECT o_orderpriority AS priority, epoch_us(o_orderdate) AS a, epoch_us(o_orderdate) + (o_orderkey % 10 + 1) * {DAY} AS b FROM orders), e AS (SELECT priority, a AS p, 1 AS d FROM x UNION ALL SELECT priority, b, -1 FROM x), g AS (SELECT priority, p // {7 * DAY} AS tick, sum(d) AS d FROM e GROUP BY ALL) SELECT priority, tick, CAST(sum(d) OVER (PARTITION BY priority ORDER BY tick) AS BIGINT) AS active FROM g")
def q_active_workflows(spark, sf_dir):
    o = table(spark, sf_dir, "orders", "o_orderkey", "o_orderdate", "o_orderpriority")
    w = o.select(F.col("o_orderpriority").alias("priority"), micros("o_orderdate").alias("start_at")).withColumn("end_at", F.col("start_at"))
    w = o.select(F.col("o_orderpriority").alias("priority"), micros("o_orderdate").alias("start_at"), (micros("o_orderdate") + (F.col("o_orderkey") % 10 + 1) * DAY).alias("end_at"))
    return active_workflows(w, 7 * DAY, "priority")


@query("quota_ledger", f"WITH {_RULES}, al AS (SELECT rater_id, sum(allowed) AS a FROM fs GROUP BY ALL), u AS (SELECT rater_id, model_id, count(*) AS used FROM r GROUP BY ALL) SELECT rater_id, model_id, 'svc://' || rater_id || '/' || model_id AS url, used, round(a / count(*) OVER (PARTITION BY rater_id), 3) AS quota, round(a / count(*) OVER (PARTITION BY rater_id) - used, 3) AS remaining FROM u JOIN al USING (rater_id)")
def quota_ledger(spark, sf_dir):
    """What the traffic rules let through to a rater is the quota of its hosted models, in equal parts; below zero: refused."""
    u = orders_trace(spark, sf_dir).groupBy("rater_id", "model_id").agg(F.count("*").alias("used"))  # a row a model
    a = F.broadcast(_rules(spark, sf_dir).groupBy("rater_id").agg(F.sum("allowed").alias("a")))
    quota = F.col("a") / F.count("*").over(Window.partitionBy("rater_id"))
    return u.join(a, "rater_id").select("rater_id", "model_id", F.concat(F.lit("svc://"), "rater_id", F.lit("/"), "model_id").alias("url"), "used", F.round(quota, 3).alias("quota"), F.round(quota - F.col("used"), 3).alias("remaining"))
