"""Model hosting and scaling: registry, health spells, live addresses, replica counts for single models and shared pools."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from evalpipe.config import DAY, DEFAULT, HOUR
from evalpipe.operators.queueing import arrivals, drain, drain_sql, ticks_sql
from evalpipe.plans.registry import query
from evalpipe.sources.tables import small, table
from evalpipe.sources.traces import E_SQL, L_SQL, events_trace, orders_trace


def registry(spark, sf_dir) -> DataFrame:
    """Suppliers as model servers, nations as pools."""
    s = table(spark, sf_dir, "supplier", "s_suppkey", "s_nationkey")
    return s.select(F.col("s_suppkey").alias("server"), F.col("s_nationkey").alias("pool_id"), F.concat(F.lit("svc://"), F.col("s_nationkey").cast("string"), F.lit("/"), F.col("s_suppkey").cast("string")).alias("url"))


@query("model_registry", f"WITH r AS ({L_SQL}) SELECT s_nationkey AS pool_id, 'svc://' || s_nationkey || '/' || s_suppkey AS url, count(*) AS requests FROM r JOIN supplier ON supplier = s_suppkey GROUP BY ALL")
def model_registry(spark, sf_dir):
    """Requests resolved to addresses; the registry is broadcast if a count shows that it is small."""
    reg = small(registry(spark, sf_dir), DEFAULT.broadcast_bytes)
    x = orders_trace(spark, sf_dir)
    return x.join(reg, x["supplier"] == reg["server"]).groupBy("pool_id", "url").agg(F.count("*").alias("requests"))


def health_spells(beats: DataFrame, gap_us: int) -> DataFrame:
    """Spells of a server without a heartbeat for longer than the gap; a spell's end is a restart."""
    w = Window.partitionBy("server").orderBy("t")
    x = beats.withColumn("down_from", F.lag("t").over(w)).where(F.col("t") - F.col("down_from") > gap_us)
    return x.select("server", "down_from", F.col("t").alias("up_at"), (F.col("t") - F.col("down_from")).alias("down_us"))


@query("health_spells", f"WITH e AS ({E_SQL}) SELECT requester_id AS server, p AS down_from, t AS up_at, t - p AS down_us FROM (SELECT requester_id, t, lag(t) OVER (PARTITION BY requester_id ORDER BY t) AS p FROM e) WHERE t - p > {DAY}")
def q_health_spells(spark, sf_dir):
    return health_spells(events_trace(spark, sf_dir).select(F.col("requester_id").alias("server"), "t"), DAY)


@query("live_addresses", f"WITH e AS ({E_SQL}), m AS (SELECT max(t) AS n FROM e) SELECT requester_id AS server, max(t) AS last_beat, arg_max(rater_id, t) AS model_id FROM e, m WHERE t <= n - {5 * DAY} GROUP BY requester_id, n HAVING max(t) >= n - {6 * DAY}")
def live_addresses(spark, sf_dir):
    """Servers with a heartbeat in the day before a given time (five days before the last beat of all)."""
    e = events_trace(spark, sf_dir)
    now = e.agg((F.max("t") - 5 * DAY).alias("now"))
    x = e.join(F.broadcast(now)).where(F.col("t") <= F.col("now")).groupBy(F.col("requester_id").alias("server")).agg(F.max("t").alias("last_beat"), F.max_by("rater_id", "t").alias("model_id"), F.first("now").alias("now"))
    return x.where(F.col("last_beat") >= F.col("now") - DAY).drop("now")


def scale_model(busy: Column, target: float = DEFAULT.target_duty, least: int = 1, most: int = 64) -> Column:
    """Replicas that bring the busy share down to the target."""
    return F.greatest(F.lit(least), F.least(F.lit(most), F.ceil(busy / target))).cast("long")


_BUSY = f"e AS ({E_SQL}), b AS (SELECT rater_id, t // {DAY} AS day, sum(service_seconds) * 60 / 86400 AS busy FROM e GROUP BY ALL)"


def _busy(spark, sf_dir) -> DataFrame:
    return events_trace(spark, sf_dir).groupBy("rater_id", F.floor(F.col("t") / F.lit(DAY)).cast("long").alias("day")).agg((F.sum("service_seconds") * 60 / 86400).alias("busy"))


@query("scale_single", f"WITH {_BUSY} SELECT rater_id, day, round(busy, 4) AS busy, CAST(greatest(1, least(64, ceil(round(busy, 4) / 0.9))) AS BIGINT) AS replicas FROM b")
def scale_single(spark, sf_dir):
    return _busy(spark, sf_dir).withColumn("busy", F.round("busy", 4)).withColumn("replicas", scale_model(F.col("busy")))


def rebalance(loads: DataFrame, pool_size: int, *by: str, model: str = "rater_id", load: str = "load") -> DataFrame:
    """Shares a pool of fixed size: one replica a model, the rest in proportion to load by largest remainder, ties by model."""
    w = Window.partitionBy(*by)
    x = loads.withColumn("__m", F.count("*").over(w)).withColumn("__s", F.sum(load).over(w))
    share = (pool_size - F.col("__m")) * F.when(F.col("__s") > 0, F.col(load) / F.col("__s")).otherwise(1 / F.col("__m"))
    x = x.withColumn("__q", share).withColumn("__f", F.floor("__q"))
    spare = (pool_size - F.col("__m") - F.sum("__f").over(w)).alias("spare")
    x = x.withColumn("__spare", spare).withColumn("__k", F.row_number().over(Window.partitionBy(*by).orderBy(F.desc(F.round(F.col("__q") - F.col("__f"), 9)), model)))
    return x.withColumn("replicas", (1 + F.col("__f") + (F.col("__k") <= F.col("__spare")).cast("int")).cast("long")).drop("__m", "__s", "__q", "__f", "__spare", "__k")


def rebalance_sql(source: str, size: int, by: str, out: str) -> str:
    return f"{out}0 AS (SELECT *, ({size} - count(*) OVER w) * load / sum(load) OVER w AS qq, count(*) OVER w AS mm FROM {source} WINDOW w AS (PARTITION BY {by})), {out} AS (SELECT *, CAST(1 + floor(qq) + CAST(row_number() OVER (PARTITION BY {by} ORDER BY round(qq - floor(qq), 9) DESC, rater_id) <= {size} - mm - sum(floor(qq)) OVER (PARTITION BY {by}) AS INTEGER) AS BIGINT) AS replicas FROM {out}0)"


_LOADS = f"e AS ({E_SQL}), lo AS (SELECT rater_id, t // {DAY} AS day, CAST(count(*) AS DOUBLE) AS load FROM e GROUP BY ALL)"


def _loads(spark, sf_dir) -> DataFrame:
    return events_trace(spark, sf_dir).groupBy("rater_id", F.floor(F.col("t") / F.lit(DAY)).cast("long").alias("day")).agg(F.count("*").cast("double").alias("load"))


@query("scale_shared", f"WITH {_LOADS}, {rebalance_sql('lo', 20, 'day', 'rb')} SELECT rater_id, day, load, replicas FROM rb")
def scale_shared(spark, sf_dir):
    return rebalance(_loads(spark, sf_dir), 20, "day")


_POOL = f"WITH {ticks_sql('rater_id')}, lo AS (SELECT rater_id, CAST(avg(n) AS DOUBLE) AS load FROM tk GROUP BY ALL), one AS (SELECT *, 1 AS g FROM lo), {rebalance_sql('one', 15, 'g', 'rb')}, pc AS (SELECT 'dedicated' AS kind, tk.rater_id, tick, n, CAST(3 AS BIGINT) AS cap FROM tk UNION ALL SELECT 'shared', tk.rater_id, tick, n, replicas FROM tk JOIN rb USING (rater_id)), {drain_sql('cap', 'kind, rater_id', 'pc')}"


@query("pool_compare", _POOL + " SELECT kind, CAST(sum(departed) AS BIGINT) AS served, max(backlog) AS most_backlog, round(avg(backlog), 6) AS mean_backlog FROM dr GROUP BY ALL")
def pool_compare(spark, sf_dir):
    """Fifteen replicas, three a rater or shared by load."""
    t = arrivals(events_trace(spark, sf_dir))
    load = t.groupBy("rater_id").agg(F.avg("n").alias("load")).withColumn("g", F.lit(1))
    reps = rebalance(load, 15, "g").select("rater_id", "replicas")
    both = t.select(F.lit("dedicated").alias("kind"), "rater_id", "tick", "n", F.lit(3).cast("long").alias("cap")).union(t.join(F.broadcast(reps), "rater_id").select(F.lit("shared"), "rater_id", "tick", "n", "replicas"))
    return drain(both, F.col("cap"), ("kind", "rater_id")).groupBy("kind").agg(F.sum("departed").alias("served"), F.max("backlog").alias("most_backlog"), F.round(F.avg("backlog"), 6).alias("mean_backlog"))


@query("base_static", f"WITH {ticks_sql('rater_id')}, {drain_sql('2')} SELECT rater_id, CAST(sum(departed) AS BIGINT) AS served, max(backlog) AS most_backlog FROM dr GROUP BY ALL")
def base_static(spark, sf_dir):
    """A fixed allocation of two an hour, never adjusted."""
    return drain(arrivals(events_trace(spark, sf_dir)), 2).groupBy("rater_id").agg(F.sum("departed").alias("served"), F.max("backlog").alias("most_backlog"))


def scaling_trace(ticks: DataFrame, per_replica: float, target: float = DEFAULT.target_duty, cooldown: int = 3, most: int = 64) -> DataFrame:
    """Replicas and duty of each tick, adjusted to the load of the tick before with a cool-down: right after a scale-up the
    duty dips. One task a rater, over its ticks."""

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("tick")
        rep, last, queue, out = 1, -cooldown, 0.0, []
        for i, (tick, n) in enumerate(zip(pdf["tick"], pdf["n"], strict=True)):
            work = queue + n
            served = min(work, rep * per_replica)
            queue = work - served
            out.append((pdf["rater_id"].iloc[0], int(tick), rep, served / (rep * per_replica), queue))
            want = int(min(most, max(1, -(-work // (per_replica * target)))))
            if want != rep and i - last >= cooldown:
                rep, last = want, i
        return pd.DataFrame(out, columns=["rater_id", "tick", "replicas", "duty", "backlog"])

    return ticks.groupBy("rater_id").applyInPandas(run, "rater_id string, tick long, replicas long, duty double, backlog double")


@query("scaling_trace")
def q_scaling_trace(spark, sf_dir):
    return scaling_trace(arrivals(events_trace(spark, sf_dir)), 1.0)


_CAPS = f"{ticks_sql('rater_id')}, cc AS (SELECT *, CASE rater_id WHEN 'click' THEN 60 ELSE 3 END AS cap FROM tk WHERE rater_id IN ('click', 'view')), {drain_sql('cap', 'rater_id', 'cc')}"


@query("latency_allocation", f"WITH {_CAPS} SELECT rater_id, round(sum(backlog) / sum(n), 6) AS mean_wait, max(backlog) AS most_backlog FROM dr GROUP BY ALL")
def latency_allocation(spark, sf_dir):
    """Two raters, one with twenty times the other's allocation."""
    t = arrivals(events_trace(spark, sf_dir).where("rater_id IN ('click', 'view')"))
    cap = F.when(F.col("rater_id") == "click", 60).otherwise(3)
    return drain(t, cap).groupBy("rater_id").agg(F.round(F.sum("backlog") / F.sum("n"), 6).alias("mean_wait"), F.max("backlog").alias("most_backlog"))


# first come, first served at c a tick: task k (from 0) leaves in tick floor((k + max of c * arrived - k up to it) / c)
_D = f"WITH e AS ({E_SQL}), k AS (SELECT rater_id, CASE rater_id WHEN 'click' THEN 60 ELSE 3 END AS cap, t // {HOUR} AS arrived, row_number() OVER (PARTITION BY rater_id ORDER BY t, request_id) - 1 AS k FROM e WHERE rater_id IN ('click', 'view')), d AS (SELECT *, (k + max(cap * arrived - k) OVER (PARTITION BY rater_id ORDER BY k)) // cap AS lt FROM k)"


@query("wl_latency", _D + " SELECT rater_id, arrived // 24 AS day, count(*) AS n, round(quantile_cont(lt - arrived, 0.75), 4) AS p75_hours FROM d GROUP BY ALL")
def wl_latency(spark, sf_dir):
    """75th percentile of the wait by day of two raters with a twentyfold difference in allocation, a fixed one at every size.
    Tasks that wait at the last arrival are followed to their end."""
    from evalpipe.operators.queueing import task_departures

    e = events_trace(spark, sf_dir).where("rater_id IN ('click', 'view')")
    cap = F.when(F.col("rater_id") == "click", 60).otherwise(3)
    return latency_p75(task_departures(e, drain(arrivals(e), cap), capacity=cap), "rater_id")


def latency_p75(departures: DataFrame, *by: str) -> DataFrame:
    return departures.groupBy(*by, F.floor(F.col("arrived") / 24).cast("long").alias("day")).agg(F.count("*").alias("n"), F.round(F.expr("percentile(wait, 0.75)"), 4).alias("p75_hours"))


_W6 = f"WITH e AS ({E_SQL}), c AS (SELECT greatest(1, CAST(round(3 * count(*) / 10000) AS BIGINT)) AS c FROM e), lo AS (SELECT 1 AS g, rater_id, CAST(count(*) AS DOUBLE) AS load FROM e WHERE rater_id IN ('click', 'view') GROUP BY ALL), {rebalance_sql('lo', '(SELECT 21 * c FROM c)', 'g', 'rb')}, cp AS (SELECT 'dedicated' AS kind, rater_id, CASE rater_id WHEN 'click' THEN 20 * c ELSE c END AS cap FROM lo, c UNION ALL SELECT 'shared', rater_id, replicas FROM rb), k AS (SELECT kind, rater_id, cap, t // {HOUR} AS arrived, row_number() OVER (PARTITION BY kind, rater_id ORDER BY t, request_id) - 1 AS k FROM e JOIN cp USING (rater_id)), d AS (SELECT *, (k + max(cap * arrived - k) OVER (PARTITION BY kind, rater_id ORDER BY k)) // cap AS lt FROM k)"


@query("wl_latency_pool", _W6 + " SELECT kind, rater_id, arrived // 24 AS day, count(*) AS n, round(quantile_cont(lt - arrived, 0.75), 4) AS p75_hours FROM d GROUP BY ALL")
def wl_latency_pool(spark, sf_dir):
    """The same with the capacity scaled to the trace (three an hour for 10,000 requests): dedicated, and as a pool of the
    same total shared by load."""
    from evalpipe.operators.queueing import task_departures

    trace = events_trace(spark, sf_dir)
    c = max(1, int(3 * trace.count() / 10_000 + 0.5))
    e = trace.where("rater_id IN ('click', 'view')")
    t = arrivals(e)
    load = t.groupBy("rater_id").agg(F.sum("n").cast("double").alias("load")).withColumn("g", F.lit(1))
    reps = rebalance(load, 21 * c, "g").select(F.lit("shared").alias("kind"), "rater_id", F.col("replicas").alias("cap"))
    own = load.select(F.lit("dedicated").alias("kind"), "rater_id", F.when(F.col("rater_id") == "click", 20 * c).otherwise(c).cast("long").alias("cap"))
    caps = F.broadcast(own.union(reps))  # two rows a rater
    d = task_departures(e.join(caps, "rater_id"), drain(t.join(caps, "rater_id"), F.col("cap"), ("kind", "rater_id", "cap")), ("kind", "rater_id", "cap"), capacity=F.col("cap"))
    return latency_p75(d, "kind", "rater_id")
