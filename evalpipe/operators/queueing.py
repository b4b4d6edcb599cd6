"""Batching, the unbounded queue drained at a capped rate, and traffic shaping, over ticks.

Requests are first counted by rater, class and tick; every window below runs over those counts, never over requests.
"""

from __future__ import annotations

import math

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from evalpipe.config import DEFAULT, HOUR
from evalpipe.plans.registry import query
from evalpipe.sources.traces import E_SQL, L_SQL, events_trace, orders_trace


def make_batches(tasks: DataFrame, size: int | Column = DEFAULT.batch_size) -> DataFrame:
    """The tasks with batch_no and pos: tasks of a workflow and rater in order of request, `size` a batch."""
    size = F.lit(size) if isinstance(size, int) else size
    i = F.row_number().over(Window.partitionBy("workflow_id", "rater_id").orderBy("t", "request_id")) - 1
    return tasks.withColumn("batch_no", F.floor(i / size).cast("long")).withColumn("pos", (i % size).cast("long"))


def batch_stats(tasks: DataFrame, size: int = DEFAULT.batch_size, group: tuple[str, ...] = ("workflow_id", "rater_id")) -> DataFrame:
    """Calls with and without batching, and how full batches are; needs counts alone."""
    g = tasks.groupBy(*group).agg(F.count("*").alias("n")).withColumn("calls", F.ceil(F.col("n") / size))
    return g.agg(F.sum("n").alias("tasks"), F.sum("calls").alias("calls"), F.round(F.sum("n") / (size * F.sum("calls")), 6).alias("fill"))


def arrivals(requests: DataFrame, tick_us: int = HOUR, by: tuple[str, ...] = ("rater_id",), horizon: int | None = None) -> DataFrame:
    """(by, tick, n) with empty ticks filled in, from the first tick of all to the last (or for `horizon` ticks)."""
    x = requests.groupBy(*by, F.floor(F.col("t") / F.lit(tick_us)).cast("long").alias("tick")).agg(F.count("*").alias("n"))
    lo, hi = x.agg(F.min("tick"), F.max("tick")).first()  # two numbers
    if lo is None:
        return x
    grid = x.select(*by).distinct().withColumn("tick", F.explode(F.sequence(F.lit(lo).cast("long"), F.lit(hi if horizon is None else lo + horizon - 1).cast("long"))))
    return grid.join(x, [*by, "tick"], "left").withColumn("n", F.coalesce("n", F.lit(0)).cast("long"))


def drain(ticks: DataFrame, capacity: Column | int, by: tuple[str, ...] = ("rater_id",)) -> DataFrame:
    """Backlog and departures of each tick by reflection: X is the running sum of arrivals less capacity, the backlog is X
    less its running minimum (or less 0)."""
    c = F.lit(capacity) if isinstance(capacity, int) else capacity
    w = Window.partitionBy(*by).orderBy("tick")
    run = w.rowsBetween(Window.unboundedPreceding, 0)
    x = ticks.withColumn("x", F.sum(F.col("n") - c).over(run)).withColumn("backlog", (F.col("x") - F.least(F.lit(0), F.min("x").over(run))).cast("long"))
    return x.withColumn("departed", (F.col("n") + F.coalesce(F.lag("backlog").over(w), F.lit(0)) - F.col("backlog")).cast("long")).drop("x")


def drain_priority(ticks: DataFrame, capacity: int, classes: list[str]) -> DataFrame:
    """Higher classes first: the queue of all classes up to one, less that of the classes before it. ticks: rater_id,
    priority_class, tick, n."""
    place = F.array_position(F.array(*[F.lit(c) for c in classes]), F.col("priority_class"))
    wide = ticks.groupBy("rater_id", "tick").agg(*[F.sum(F.when(place <= i + 1, F.col("n")).otherwise(0)).alias(f"n{i}") for i in range(len(classes))], *[F.sum(F.when(place == i + 1, F.col("n")).otherwise(0)).alias(f"own{i}") for i in range(len(classes))])
    w = Window.partitionBy("rater_id").orderBy("tick")
    run = w.rowsBetween(Window.unboundedPreceding, 0)
    for i in range(len(classes)):
        wide = wide.withColumn(f"x{i}", F.sum(F.col(f"n{i}") - capacity).over(run)).withColumn(f"q{i}", F.col(f"x{i}") - F.least(F.lit(0), F.min(f"x{i}").over(run)))
    rows = F.array(*[F.struct(F.lit(c).alias("priority_class"), F.col(f"own{i}").cast("long").alias("n"), (F.col(f"q{i}") - (F.col(f"q{i - 1}") if i else F.lit(0))).cast("long").alias("backlog")) for i, c in enumerate(classes)])
    out = wide.select("rater_id", "tick", F.explode(rows).alias("r")).select("rater_id", "tick", "r.*")
    by = Window.partitionBy("rater_id", "priority_class").orderBy("tick")
    return out.withColumn("departed", (F.col("n") + F.coalesce(F.lag("backlog").over(by), F.lit(0)) - F.col("backlog")).cast("long"))


def task_departures(tasks: DataFrame, drained: DataFrame, by: tuple[str, ...] = ("rater_id",), tick_us: int = HOUR, capacity: Column | int | None = None) -> DataFrame:
    """Each task's arrival and departure tick: a task leaves after the backlog that it meets and the tasks before it in its
    own tick, `capacity` a tick. Tasks are numbered within their tick alone, so no task of Spark's holds more than a tick.
    What still waits after the last tick has null, or is followed to its departure if `capacity`, a Column of `by`, is given;
    otherwise it is what left in the busiest tick, which is the capacity wherever anything waits."""
    last = Window.partitionBy(*by).orderBy("tick")
    every = Window.partitionBy(*by)  # a row a tick
    marks = drained.select(*by, F.col("tick").alias("arrived"), F.coalesce(F.lag("backlog").over(last), F.lit(0)).alias("ahead"), F.max("departed").over(every).alias("rate"), F.max("tick").over(every).alias("end"))
    x = tasks.select(*by, "request_id", "t", F.floor(F.col("t") / F.lit(tick_us)).cast("long").alias("arrived")).join(marks, [*by, "arrived"])
    place = F.row_number().over(Window.partitionBy(*by, "arrived").orderBy("t", "request_id")) - 1
    rate = F.col("rate") if capacity is None else F.lit(capacity) if isinstance(capacity, int) else capacity
    left = F.col("arrived") + F.floor((F.col("ahead") + place) / rate).cast("long")
    x = x.withColumn("left", left)
    if capacity is None:
        x = x.withColumn("left", F.when(F.col("left") <= F.col("end"), F.col("left")))
    return x.select(*by, "request_id", "arrived", "left", (F.col("left") - F.col("arrived")).alias("wait"))


def burstiness(ticks: DataFrame, value: str, *by: str) -> DataFrame:
    return ticks.groupBy(*by).agg(F.round(F.try_divide(F.max(value), F.avg(value)), 6).alias("peak_to_mean"), F.round(F.try_divide(F.stddev_pop(value), F.avg(value)), 6).alias("variation"))


@query("batch_assign", f"WITH r AS ({L_SQL}) SELECT request_id, workflow_id, rater_id, (i - 1) // 12 AS batch_no, (i - 1) % 12 AS pos FROM (SELECT *, row_number() OVER (PARTITION BY requester_id, rater_id ORDER BY t, request_id) AS i FROM r)")
def batch_assign(spark, sf_dir):
    r = orders_trace(spark, sf_dir).select("request_id", F.col("requester_id").alias("workflow_id"), "rater_id", "t", F.col("workflow_id").alias("wf"))
    return make_batches(r).select("request_id", F.col("wf").alias("workflow_id"), "rater_id", "batch_no", "pos")


@query("batch_assign_custom", f"WITH r AS ({L_SQL}) SELECT workflow_id % 5 + 2 AS batch_size, count(*) AS tasks, count(DISTINCT (workflow_id, rater_id, b)) AS batches FROM (SELECT *, (row_number() OVER (PARTITION BY workflow_id, rater_id ORDER BY t, request_id) - 1) // (workflow_id % 5 + 2) AS b FROM r) GROUP BY ALL")
def batch_assign_custom(spark, sf_dir):
    r = orders_trace(spark, sf_dir).withColumn("batch_size", F.col("workflow_id") % 5 + 2)
    return make_batches(r, F.col("batch_size")).groupBy("batch_size").agg(F.count("*").alias("tasks"), F.count_distinct("workflow_id", "rater_id", "batch_no").alias("batches"))


_STATS = "SELECT CAST(sum(n) AS BIGINT) AS tasks, CAST(sum(ceil(n / {b})) AS BIGINT) AS calls, round(sum(n) / ({b} * sum(ceil(n / {b}))), 6) AS fill FROM (SELECT count(*) AS n FROM r GROUP BY {g})"


@query("batch_stats", f"WITH r AS ({L_SQL}) " + _STATS.format(b=12, g="requester_id, rater_id"))
def q_batch_stats(spark, sf_dir):
    return batch_stats(orders_trace(spark, sf_dir), 12, ("requester_id", "rater_id"))


@query("wl_batch_sweep", f"WITH r AS ({L_SQL}) " + " UNION ALL ".join(f"SELECT CAST({b} AS BIGINT) AS size, * FROM ({_STATS.format(b=b, g='requester_id, rater_id')})" for b in (1, 4, 12, 32)))
def wl_batch_sweep(spark, sf_dir):
    """One count of the groups serves every size."""
    g = orders_trace(spark, sf_dir).groupBy("requester_id", "rater_id").agg(F.count("*").alias("n"))
    x = g.select("n", F.explode(F.array(*[F.lit(b).cast("long") for b in (1, 4, 12, 32)])).alias("size")).withColumn("calls", F.ceil(F.col("n") / F.col("size")))
    return x.groupBy("size").agg(F.sum("n").alias("tasks"), F.sum("calls").alias("calls"), F.round(F.sum("n") / (F.first("size") * F.sum("calls")), 6).alias("fill"))


@query("base_nobatch", f"WITH r AS ({L_SQL}) " + _STATS.format(b=1, g="requester_id, rater_id"))
def base_nobatch(spark, sf_dir):
    return batch_stats(orders_trace(spark, sf_dir), 1, ("requester_id", "rater_id"))


def ticks_sql(by: str, hour: int = HOUR) -> str:
    return f"e AS ({E_SQL}), cnt AS (SELECT {by}, t // {hour} AS tick, count(*) AS c FROM e GROUP BY ALL), grid AS (SELECT * FROM (SELECT DISTINCT {by} FROM cnt), (SELECT unnest(range((SELECT min(tick) FROM cnt), (SELECT max(tick) FROM cnt) + 1)) AS tick)), tk AS (SELECT {', '.join('grid.' + x.strip() for x in by.split(','))}, grid.tick, coalesce(c, 0) AS n FROM grid LEFT JOIN cnt USING ({by}, tick))"


def drain_sql(cap: str, by: str = "rater_id", source: str = "tk") -> str:
    return f"dx AS (SELECT *, sum(n - {cap}) OVER (PARTITION BY {by} ORDER BY tick ROWS UNBOUNDED PRECEDING) AS x FROM {source}), dq AS (SELECT *, CAST(x - least(0, min(x) OVER (PARTITION BY {by} ORDER BY tick ROWS UNBOUNDED PRECEDING)) AS BIGINT) AS backlog FROM dx), dr AS (SELECT {by}, tick, n, backlog, CAST(n + coalesce(lag(backlog) OVER (PARTITION BY {by} ORDER BY tick), 0) - backlog AS BIGINT) AS departed FROM dq)"


@query("queue_backlog", f"WITH {ticks_sql('rater_id')}, {drain_sql('3')} SELECT * FROM dr")
def queue_backlog(spark, sf_dir):
    return drain(arrivals(events_trace(spark, sf_dir)), 3).select("rater_id", "tick", "n", "backlog", "departed")


_DEPART = "k AS (SELECT rater_id, request_id, t // 3600000000 AS arrived, row_number() OVER (PARTITION BY rater_id ORDER BY t, request_id) AS k FROM e), cum AS (SELECT rater_id, tick, sum(departed) OVER (PARTITION BY rater_id ORDER BY tick) AS hi, sum(departed) OVER (PARTITION BY rater_id ORDER BY tick) - departed AS lo FROM dr)"


@query("queue_task_wait", f"WITH {ticks_sql('rater_id')}, {drain_sql('3')}, {_DEPART} SELECT k.rater_id, k.request_id, k.arrived, cum.tick AS \"left\", cum.tick - k.arrived AS wait FROM k LEFT JOIN cum ON k.rater_id = cum.rater_id AND k.k > cum.lo AND k.k <= cum.hi")
def queue_task_wait(spark, sf_dir):
    e = events_trace(spark, sf_dir)
    return task_departures(e, drain(arrivals(e), 3))


CLASSES = ["high", "low"]
_PRIO = f"{ticks_sql('rater_id, priority_class')}, pt AS (SELECT rater_id, tick, sum(n) FILTER (priority_class = 'high') AS hi, sum(n) AS al FROM tk GROUP BY ALL), pa AS (SELECT 'h' AS g, rater_id, tick, coalesce(hi, 0) AS n FROM pt UNION ALL SELECT 'a', rater_id, tick, al FROM pt), {drain_sql('3', 'g, rater_id', 'pa')}, pr AS (SELECT a.rater_id, a.tick, h.n AS hn, h.backlog AS hb, h.departed AS hd, a.n - h.n AS ln, a.backlog - h.backlog AS lb, a.departed - h.departed AS ld FROM dr a JOIN dr h ON a.g = 'a' AND h.g = 'h' AND a.rater_id = h.rater_id AND a.tick = h.tick), prio AS (SELECT rater_id, tick, 'high' AS priority_class, CAST(hn AS BIGINT) AS n, hb AS backlog, hd AS departed FROM pr UNION ALL SELECT rater_id, tick, 'low', CAST(ln AS BIGINT), lb, ld FROM pr)"


@query("queue_priority", f"WITH {_PRIO} SELECT * FROM prio")
def queue_priority(spark, sf_dir):
    return drain_priority(arrivals(events_trace(spark, sf_dir), by=("rater_id", "priority_class")), 3, CLASSES).select("rater_id", "tick", "priority_class", "n", "backlog", "departed")


# first come, first served at c a tick: task k (from 0) leaves in tick floor((k + max of c * arrived - k up to it) / c)
@query("queue_fifo", f"WITH e AS ({E_SQL}), k AS (SELECT rater_id, priority_class, t // 3600000000 AS arrived, row_number() OVER (PARTITION BY rater_id ORDER BY t, request_id) - 1 AS k FROM e), d AS (SELECT *, (k + max(3 * arrived - k) OVER (PARTITION BY rater_id ORDER BY k)) // 3 AS lt FROM k) SELECT rater_id, priority_class, count(*) AS n, round(avg(lt - arrived), 6) AS mean_wait FROM d GROUP BY ALL")
def queue_fifo(spark, sf_dir):
    """Served in order of arrival: both classes wait alike. Tasks that wait at the last arrival are followed to their end."""
    e = events_trace(spark, sf_dir)
    x = task_departures(e, drain(arrivals(e), 3), capacity=3).join(e.select("request_id", "priority_class"), "request_id")
    return x.groupBy("rater_id", "priority_class").agg(F.count("*").alias("n"), F.round(F.avg("wait"), 6).alias("mean_wait"))


@query("base_noquota", f"WITH e AS ({E_SQL}), k AS (SELECT rater_id, priority_class, t // 86400000000 AS day, row_number() OVER (PARTITION BY rater_id, t // 86400000000 ORDER BY sha256(CAST(request_id AS VARCHAR)), request_id) AS k FROM e) SELECT rater_id, priority_class, count(*) AS n, round(avg((k - 1) // 3), 6) AS mean_wait FROM k GROUP BY ALL")
def base_noquota(spark, sf_dir):
    """Without quota rules the order of service is arbitrary: by hash within the day, three an hour."""
    w = Window.partitionBy("rater_id", "day").orderBy(F.sha2(F.col("request_id").cast("string"), 256), "request_id")
    k = events_trace(spark, sf_dir).withColumn("day", F.floor(F.col("t") / F.lit(24 * HOUR))).withColumn("k", F.row_number().over(w))
    return k.groupBy("rater_id", "priority_class").agg(F.count("*").alias("n"), F.round(F.avg(F.floor((F.col("k") - 1) / 3)), 6).alias("mean_wait"))


@query("traffic_shaping", f"WITH {ticks_sql('rater_id')}, {drain_sql('3')} SELECT rater_id, 'before' AS stage, round(max(n) / avg(n), 6) AS peak_to_mean, round(stddev_pop(n) / avg(n), 6) AS variation FROM dr GROUP BY ALL UNION ALL SELECT rater_id, 'after', round(max(departed) / avg(departed), 6), round(stddev_pop(departed) / avg(departed), 6) FROM dr GROUP BY ALL")
def traffic_shaping(spark, sf_dir):
    d = drain(arrivals(events_trace(spark, sf_dir)), 3)
    mark = lambda c, s: burstiness(d, c, "rater_id").select("rater_id", F.lit(s).alias("stage"), "peak_to_mean", "variation")
    return mark("n", "before").union(mark("departed", "after"))


@query("wl_capacity", f"WITH {ticks_sql('rater_id')}, sw AS (SELECT tk.*, cap FROM tk, (SELECT unnest(range(1, 6)) AS cap)), {drain_sql('cap', 'cap, rater_id', 'sw')} SELECT cap AS capacity, max(backlog) AS most_backlog, CAST(sum(departed) AS BIGINT) AS served FROM dr GROUP BY ALL")
def wl_capacity(spark, sf_dir):
    t = arrivals(events_trace(spark, sf_dir)).withColumn("capacity", F.explode(F.sequence(F.lit(1).cast("long"), F.lit(5).cast("long"))))
    return drain(t, F.col("capacity"), ("capacity", "rater_id")).groupBy("capacity").agg(F.max("backlog").alias("most_backlog"), F.sum("departed").alias("served"))


@query("wl_priority", f"WITH {_PRIO} SELECT priority_class, CAST(sum(n) AS BIGINT) AS n, round(sum(n) / (SELECT sum(n) FROM prio), 6) AS share, round(sum(backlog) / nullif(sum(n), 0), 6) AS mean_wait FROM prio GROUP BY ALL")
def wl_priority(spark, sf_dir):
    p = queue_priority(spark, sf_dir).groupBy("priority_class").agg(F.sum("n").alias("n"), F.sum("backlog").alias("q"))
    return p.select("priority_class", "n", F.round(F.try_divide(F.col("n"), F.sum("n").over(Window.partitionBy())), 6).alias("share"), F.round(F.try_divide("q", "n"), 6).alias("mean_wait"))


@query("priority_slowdown", f"WITH {_PRIO}, g AS (SELECT rater_id, sum(backlog) FILTER (priority_class = 'high') / sum(n) FILTER (priority_class = 'high') AS high_wait, sum(backlog) FILTER (priority_class = 'low') / sum(n) FILTER (priority_class = 'low') AS low_wait FROM prio GROUP BY ALL) SELECT rater_id, round(high_wait, 6) AS high_wait, round(low_wait, 6) AS low_wait, round(low_wait / nullif(high_wait, 0), 6) AS slowdown FROM g")
def priority_slowdown(spark, sf_dir):
    """Mean waits in ticks by Little's law, and how many times longer the low class waits."""
    of = lambda c: F.try_divide(F.sum(F.when(F.col("priority_class") == c, F.col("backlog"))), F.sum(F.when(F.col("priority_class") == c, F.col("n"))))
    g = queue_priority(spark, sf_dir).groupBy("rater_id").agg(of("high").alias("h"), of("low").alias("l"))
    return g.select("rater_id", F.round("h", 6).alias("high_wait"), F.round("l", 6).alias("low_wait"), F.round(F.try_divide("l", "h"), 6).alias("slowdown"))


def backpressure(ticks: DataFrame, capacity: int, initial: float = 2.0, probe: float = 0.25, floor: float = 1.0, ceiling: float = 64.0) -> DataFrame:
    """The delivery rate of each tick: after errors the rate that succeeded, otherwise the last one, raised by the probe. A
    loop over the ticks of a rater; ticks number far fewer than requests."""

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        rate, wait, out = initial, 0.0, []
        for tick, n in pdf.sort_values("tick")[["tick", "n"]].itertuples(index=False):
            ready = wait + n
            sent = min(ready, float(math.floor(rate)))
            ok = min(sent, float(capacity))
            out.append((pdf["rater_id"].iloc[0], int(tick), rate, sent, ok))
            rate = max(floor, ok * (1 + probe)) if sent > ok else min(ceiling, rate * (1 + probe))
            wait = ready - ok
        return pd.DataFrame(out, columns=["rater_id", "tick", "rate", "sent", "ok"])

    return ticks.groupBy("rater_id").applyInPandas(run, "rater_id string, tick long, rate double, sent double, ok double")


@query("backpressure_rate", f"""WITH RECURSIVE {ticks_sql('rater_id')}, o AS (SELECT *, row_number() OVER (PARTITION BY rater_id ORDER BY tick) AS i FROM tk),
  st AS (SELECT rater_id, CAST(0 AS BIGINT) AS i, CAST(0 AS BIGINT) AS tick, CAST(0 AS DOUBLE) AS used, CAST(0 AS DOUBLE) AS sent, CAST(0 AS DOUBLE) AS ok, CAST(2 AS DOUBLE) AS rate, CAST(0 AS DOUBLE) AS wait FROM (SELECT DISTINCT rater_id FROM tk)
   UNION ALL SELECT rater_id, i, tick, rate0, sent, ok, CASE WHEN sent > ok THEN greatest(1.0, ok * 1.25) ELSE least(64.0, rate0 * 1.25) END, ready - ok FROM (SELECT *, least(sent, 4.0) AS ok FROM (SELECT o.rater_id, o.i, o.tick, st.rate AS rate0, st.wait + o.n AS ready, least(st.wait + o.n, floor(st.rate)) AS sent FROM st JOIN o ON o.rater_id = st.rater_id AND o.i = st.i + 1)))
  SELECT rater_id, tick, round(used, 6) AS rate, round(sent, 6) AS sent, round(ok, 6) AS ok FROM st WHERE i > 0""")
def backpressure_rate(spark, sf_dir):
    return backpressure(arrivals(events_trace(spark, sf_dir)), 4).select("rater_id", "tick", *[F.round(c, 6).alias(c) for c in ("rate", "sent", "ok")])
