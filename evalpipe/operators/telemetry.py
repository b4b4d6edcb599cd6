"""Operational measures: duty cycle, hit rates, staged request rates, throughput, volume, cost; and the baselines."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from evalpipe.config import DAY, DEFAULT, HOUR, SECOND
from evalpipe.operators.archive import chain_sql, classify_trace, replay_counts
from evalpipe.operators.backoff import attempts_sql, run_retries
from evalpipe.operators.queueing import arrivals, drain, task_departures
from evalpipe.operators.quality import DELTAS_SQL, F_SQL, WEIGHTS_SQL, agree_sql, agreement, corr_sql, correlation, delta_score, documents_delta, folds, judged, per_query_score, query_weights, sample_queries, total_delta, train_rater
from evalpipe.plans.registry import query
from evalpipe.sources.tables import micros, table
from evalpipe.sources.traces import E_SQL, L_SQL, events_trace, orders_trace


def duty_cycle(busy: DataFrame, window_us: int, *by: str) -> DataFrame:
    """Busy share of each accelerator and window. busy: `by`, start_at, end_at (microseconds), of all cores. Intervals are
    cut at window borders first; then each adds what lies beyond the furthest end before it."""
    first, last = F.floor(F.col("start_at") / F.lit(window_us)), F.floor((F.col("end_at") - 1) / F.lit(window_us))
    cut = busy.where("end_at > start_at").withColumn("win", F.explode(F.sequence(first.cast("long"), last.cast("long"))))
    cut = cut.select(*by, "win", F.greatest("start_at", F.col("win") * window_us).alias("a"), F.least("end_at", (F.col("win") + 1) * window_us).alias("z"))
    w = Window.partitionBy(*by, "win").orderBy("a", "z").rowsBetween(Window.unboundedPreceding, -1)
    reach = F.coalesce(F.max("z").over(w), F.col("a"))
    return cut.withColumn("add", F.greatest(F.lit(0), F.col("z") - F.greatest("a", reach))).groupBy(*by, "win").agg((F.sum("add") / F.lit(float(window_us))).alias("duty"))


def busy_events(spark, sf_dir, k: int) -> DataFrame:
    return events_trace(spark, sf_dir).select("rater_id", F.col("t").alias("start_at"), (F.col("t") + F.round(F.col("service_seconds") * (k * SECOND)).cast("long")).alias("end_at"))


def duty_sql(k: str, extra: str = "", where: str = "") -> str:
    return f"bz AS (SELECT {extra}rater_id, t AS s, t + CAST(round(service_seconds * ({k} * {SECOND})) AS BIGINT) AS z FROM ({E_SQL}){where}), cu AS (SELECT {extra}rater_id, w, greatest(s, w * {DAY}) AS a, least(z, (w + 1) * {DAY}) AS z FROM (SELECT *, unnest(range(s // {DAY}, (z - 1) // {DAY} + 1)) AS w FROM bz WHERE z > s)), un AS (SELECT {extra}rater_id, w, greatest(0, z - greatest(a, coalesce(max(z) OVER (PARTITION BY {extra}rater_id, w ORDER BY a, z ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), a))) AS ad FROM cu), du AS (SELECT {extra}rater_id, w AS win, sum(ad) / {float(DAY)} AS duty FROM un GROUP BY ALL)"


@query("duty_cycle", f"WITH {duty_sql('10')} SELECT rater_id, win, round(duty, 6) AS duty FROM du")
def q_duty_cycle(spark, sf_dir):
    return duty_cycle(busy_events(spark, sf_dir, 10), DAY, "rater_id").withColumn("duty", F.round("duty", 6))


@query("duty_cycle_daily", f"WITH {duty_sql('10')} SELECT win, (win + 4) % 7 IN (0, 6) AS weekend, round(sum(duty) / (SELECT count(DISTINCT rater_id) FROM du), 6) AS duty FROM du GROUP BY ALL")
def duty_cycle_daily(spark, sf_dir):
    """Mean over all accelerators, idle ones included, with the weekend marked."""
    d = duty_cycle(busy_events(spark, sf_dir, 10), DAY, "rater_id")
    every = F.broadcast(d.agg(F.countDistinct("rater_id").alias("every")))  # one row
    return d.join(every).groupBy("win").agg(F.round(F.sum("duty") / F.first("every"), 6).alias("duty")).select("win", ((F.col("win") + 4) % 7).isin(0, 6).alias("weekend"), "duty")


@query("wl_duty", " UNION ALL ".join(f"(WITH {duty_sql(str(k))} SELECT CAST({k} AS BIGINT) AS k, win, round(duty, 6) AS duty FROM du WHERE rater_id = 'click' AND win < 19731)" for k in (1, 10, 60)))
def wl_duty(spark, sf_dir):
    """The main rater's first eight days under three service lengths."""
    out = None
    for k in (1, 10, 60):
        d = duty_cycle(busy_events(spark, sf_dir, k).where("rater_id = 'click'"), DAY, "rater_id").where("win < 19731")
        d = d.select(F.lit(k).cast("long").alias("k"), "win", F.round("duty", 6).alias("duty"))
        out = d if out is None else out.union(d)
    return out


_HIT = f"WITH {chain_sql(E_SQL, chr(99) + 'oncat(rater_id, ' + chr(39) + '/' + chr(39) + ', result_key)', DAY)}, n AS (SELECT rater_id, tt // {DAY} AS day, count(*) AS requests FROM r GROUP BY ALL), m AS (SELECT split_part(k, '/', 1) AS rater_id, a // {DAY} AS day, count(*) AS misses FROM miss GROUP BY ALL), hd AS (SELECT rater_id, day, requests, requests - coalesce(misses, 0) AS hits FROM n LEFT JOIN m USING (rater_id, day))"


def classified(spark, sf_dir) -> DataFrame:
    e = events_trace(spark, sf_dir).select("request_id", "rater_id", "result_key", "t")
    return classify_trace(e, ["rater_id", "result_key"], DAY).withColumn("day", F.floor(F.col("t") / F.lit(DAY)).cast("long"))


@query("hit_rate_daily", f"{_HIT} SELECT rater_id, day, requests, hits, round(hits / requests, 6) AS hit_rate FROM hd")
def hit_rate_daily(spark, sf_dir):
    g = classified(spark, sf_dir).groupBy("rater_id", "day").agg(F.count("*").alias("requests"), F.count_if("hit").alias("hits"))
    return g.withColumn("hit_rate", F.round(F.col("hits") / F.col("requests"), 6))


@query("wl_hit_rate", f"{_HIT} SELECT day, CAST(sum(requests) AS BIGINT) AS requests, round(sum(hits) / sum(requests), 6) AS hit_rate FROM hd WHERE day < 19731 GROUP BY ALL")
def wl_hit_rate(spark, sf_dir):
    return classified(spark, sf_dir).where("day < 19731").groupBy("day").agg(F.count("*").alias("requests"), F.round(F.count_if("hit") / F.count("*"), 6).alias("hit_rate"))


_COLD = 19733


def stages_replayed(requests: DataFrame, batch: int = DEFAULT.batch_size, p_fail: float = 1 / 3) -> DataFrame:
    """A row a day of the staged rates, replayed: misses are tried until they succeed, every try at its own time; tries queue
    at their rater's quota, three an hour for 10,000 requests of the trace, until all have left. Latency is that of the misses,
    in hours to their last try, by day of arrival. requests: with hit."""
    cap = max(1, int(3 * requests.count() / 10_000 + 0.5))
    waits = [0.0]
    for i in range(DEFAULT.max_attempts - 1):
        waits.append(waits[-1] + min(DEFAULT.backoff_base_s * DEFAULT.backoff_factor**i, DEFAULT.backoff_cap_s))
    tries = run_retries(requests.where("NOT hit"), F.lit(p_fail)).select("request_id", "rater_id", F.col("t").alias("t0"), F.explode(F.slice(F.array(*[F.lit(int(w * SECOND)) for w in waits]), F.lit(1), F.col("attempts").cast("int"))).alias("w"))
    tries = tries.withColumn("t", F.col("t0") + F.col("w"))
    left = task_departures(tries, drain(arrivals(tries), cap), capacity=cap)
    day = lambda c, us: F.floor(F.col(c) / F.lit(us)).cast("long").alias("day")
    wait = left.groupBy("request_id").agg(F.max("left").alias("left")).join(requests.where("NOT hit").select("request_id", "t"), "request_id")
    parts = [
        requests.groupBy(day("t", DAY)).agg(F.count("*").alias("requests"), F.count_if("hit").alias("hits")),
        tries.groupBy(day("t", DAY)).agg(F.count("*").alias("tries")),
        left.groupBy(day("left", 24)).agg(F.count("*").alias("sent")),
        wait.groupBy(day("t", DAY)).agg(F.round(F.expr(f"percentile(left - floor(t / {HOUR}), 0.75)"), 4).alias("p75_hours")),
    ]
    g = parts[0]
    for x in parts[1:]:
        g = g.join(x, "day", "full")  # a row a day
    per = lambda c: F.round(F.coalesce(F.col(c), F.lit(0)) / batch / 86400, 8)
    return g.select("day", F.round(F.col("hits") / F.col("requests"), 6).alias("hit_rate"), per("requests").alias("incoming"), per("tries").alias("post_cache"), per("sent").alias("to_model"), "p75_hours")


def replayed_sql(trace: str, key: str) -> str:
    """A twin without ticks: try k (from 0) of a rater leaves in hour floor((k + max of c * arrived - k up to it) / c)."""
    per = lambda c: f"round(coalesce({c}, 0) / 12 / 86400, 8)"
    return f"""WITH {chain_sql(trace, key, DAY)}, ff AS (SELECT r.*, row_number() OVER (PARTITION BY k, tt ORDER BY request_id) = 1 AND EXISTS (SELECT 1 FROM miss WHERE miss.k = r.k AND miss.a = r.tt) AS is_miss FROM r), mi AS (SELECT * FROM ff WHERE is_miss), {attempts_sql('mi', '(1.0 / 3)')},
  c AS (SELECT greatest(1, CAST(round(3 * count(*) / 10000) AS BIGINT)) AS c FROM r), wt AS (SELECT i, coalesce(sum(least(30 * pow(2, i), 1800)) OVER (ORDER BY i ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS w FROM (SELECT unnest(range(8)) AS i)),
  ta AS (SELECT request_id, rater_id, t AS t0, t + CAST(w AS BIGINT) * {SECOND} AS t FROM oc JOIN wt ON wt.i < oc.attempts), tk AS (SELECT ta.*, t // {HOUR} AS arrived, row_number() OVER (PARTITION BY rater_id ORDER BY t, request_id) - 1 AS k FROM ta),
  lv AS (SELECT tk.*, (k + max(c * arrived - k) OVER (PARTITION BY rater_id ORDER BY k)) // c AS lt FROM tk, c), pw AS (SELECT t0 // {DAY} AS day, lt - t0 // {HOUR} AS wait FROM (SELECT request_id, any_value(t0) AS t0, max(lt) AS lt FROM lv GROUP BY ALL)),
  dy AS (SELECT day, hits / requests AS hr, requests, tries, sent, p75 FROM (SELECT t // {DAY} AS day, count(*) AS requests, count(*) FILTER (NOT is_miss) AS hits FROM ff GROUP BY ALL) FULL JOIN (SELECT t // {DAY} AS day, count(*) AS tries FROM ta GROUP BY ALL) USING (day) FULL JOIN (SELECT lt // 24 AS day, count(*) AS sent FROM lv GROUP BY ALL) USING (day) FULL JOIN (SELECT day, quantile_cont(wait, 0.75) AS p75 FROM pw GROUP BY ALL) USING (day)),
  rp AS (SELECT day, round(hr, 6) AS hit_rate, {per('requests')} AS incoming, {per('tries')} AS post_cache, {per('sent')} AS to_model, round(p75, 4) AS p75_hours FROM dy)"""


_RP = replayed_sql(E_SQL, "concat(rater_id, '/', result_key)")
_PCTS = ", ".join(f"round(100 * {c} / max(incoming) OVER (), 4) AS {c}_pct" for c in ("incoming", "post_cache", "to_model"))


@query("qps_stages", f"{_RP} SELECT *, {_PCTS} FROM rp")
def qps_stages(spark, sf_dir):
    """Rates by day at the three stages, also as parts of the peak: retries and the quota's refusals are counted, not assumed."""
    s = stages_replayed(classified(spark, sf_dir))
    peak = F.max("incoming").over(Window.partitionBy())  # over a row a day
    return s.select("*", *[F.round(100 * F.col(c) / peak, 4).alias(f"{c}_pct") for c in ("incoming", "post_cache", "to_model")])


@query("wl_qps", f"{_RP} SELECT round(100 * avg(incoming) / max(incoming), 4) AS incoming_pct, round(100 * avg(post_cache) / max(incoming), 4) AS post_cache_pct, round(100 * avg(to_model) / max(incoming), 4) AS to_model_pct, round(100 * min(to_model) / max(incoming), 4) AS least_to_model_pct, count(*) AS days FROM rp")
def wl_qps(spark, sf_dir):
    """The experiment's summary: mean rates of each stage as parts of the incoming peak."""
    part = lambda c, f=F.avg: F.round(100 * f(c) / F.max("incoming"), 4)
    return stages_replayed(classified(spark, sf_dir)).agg(*[part(c).alias(f"{c}_pct") for c in ("incoming", "post_cache", "to_model")], part("to_model", F.min).alias("least_to_model_pct"), F.count("*").alias("days"))


@query("hit_qps_latency", f"{_RP} SELECT round({corr_sql('hit_rate', 'post_cache')}, 5) AS hit_post_cache, round({corr_sql('hit_rate', 'p75_hours')}, 5) AS hit_latency, round({corr_sql('post_cache', 'p75_hours')}, 5) AS post_cache_latency, count(*) AS days FROM rp WHERE hit_rate IS NOT NULL")
def hit_qps_latency(spark, sf_dir):
    """How hit rate, rate after the archive and latency of a day go together."""
    r = lambda a, b: F.round(correlation(a, b), 5)
    return stages_replayed(classified(spark, sf_dir)).where("hit_rate IS NOT NULL").agg(r("hit_rate", "post_cache").alias("hit_post_cache"), r("hit_rate", "p75_hours").alias("hit_latency"), r("post_cache", "p75_hours").alias("post_cache_latency"), F.count("*").alias("days"))


@query("wl_cold_day", replayed_sql(E_SQL, f"concat(rater_id, '/', result_key, '/', t >= {_COLD * DAY})") + f" SELECT *, day = {_COLD} AS cold FROM rp")
def wl_cold_day(spark, sf_dir):
    """The world changes at the start of one day and entries made before it are invalid: the day through all stages, with hit
    rate, rates and latency."""
    e = events_trace(spark, sf_dir).withColumn("epoch", F.col("t") >= _COLD * DAY)
    return stages_replayed(classify_trace(e, ["rater_id", "result_key", "epoch"], DAY)).withColumn("cold", F.col("day") == _COLD)


@query("throughput", f"WITH e AS ({E_SQL}), {attempts_sql('e', '0.4')} SELECT rater_id, CAST(floor((t / 1e6 + waited_s + service_seconds) / 3600) AS BIGINT) AS hour, count(*) AS completed FROM oc WHERE status = 'COMPLETED' GROUP BY ALL")
def throughput(spark, sf_dir):
    x = run_retries(events_trace(spark, sf_dir), F.lit(0.4)).where("status = 'COMPLETED'")
    return x.groupBy("rater_id", F.floor((F.col("t") / 1e6 + F.col("waited_s") + F.col("service_seconds")) / 3600).cast("long").alias("hour")).agg(F.count("*").alias("completed"))


_VOLUME = f"WITH r AS ({L_SQL}) SELECT t // {DAY} AS day, count(*) AS requests, count(DISTINCT requester_id) AS requesters, count(DISTINCT workflow_id) AS queries, round(count(*) / count(DISTINCT workflow_id), 6) AS results_per_query FROM r GROUP BY ALL"


def volume_profile(requests: DataFrame) -> DataFrame:
    g = requests.groupBy(F.floor(F.col("t") / F.lit(DAY)).cast("long").alias("day")).agg(F.count("*").alias("requests"), F.countDistinct("requester_id").alias("requesters"), F.countDistinct("workflow_id").alias("queries"))
    return g.withColumn("results_per_query", F.round(F.col("requests") / F.col("queries"), 6))


@query("volume_profile", _VOLUME)
def q_volume_profile(spark, sf_dir):
    return volume_profile(orders_trace(spark, sf_dir))


@query("wl_volume", f"WITH {chain_sql(L_SQL, chr(114) + 'esult_key || ' + chr(39) + '/' + chr(39) + ' || rater_id', 90 * DAY)}, n AS (SELECT rater_id, count(*) * 4 AS requests, count(DISTINCT workflow_id) * 4 AS queries FROM r GROUP BY ALL), m AS (SELECT split_part(k, '/', 2) AS rater_id, count(*) AS predictions FROM miss GROUP BY ALL) SELECT rater_id, requests, queries, predictions, CAST(requests - predictions AS BIGINT) AS hits FROM n JOIN m USING (rater_id)")
def wl_volume(spark, sf_dir):
    """Four times the trace, by copies that keep workflows apart, through the archive: repeats across workflows hit."""
    from evalpipe.operators.raters import fulfil

    r = orders_trace(spark, sf_dir).select("request_id", "workflow_id", "requester_id", "rater_id", "result_key", "t", "service_seconds", F.explode(F.sequence(F.lit(0), F.lit(3))).alias("copy"))
    r = r.withColumn("workflow_id", F.concat_ws("/", "workflow_id", "copy")).withColumn("request_id", F.concat_ws("/", "request_id", "copy")).drop("copy")
    x = fulfil(r, ["result_key", "rater_id"]).tasks
    return x.groupBy("rater_id").agg(F.count("*").alias("requests"), F.count_distinct("workflow_id").alias("queries"), F.count_if(~F.col("hit")).alias("predictions"), F.count_if("hit").alias("hits"))


@query("cost_saved", f"WITH {chain_sql(L_SQL, chr(114) + 'esult_key || ' + chr(39) + '/' + chr(39) + ' || rater_id', 90 * DAY)}, fm AS (SELECT r.*, row_number() OVER (PARTITION BY k, tt ORDER BY request_id) = 1 AND EXISTS (SELECT 1 FROM miss WHERE miss.k = r.k AND miss.a = r.tt) AS is_miss FROM r) SELECT rater_id, CAST(sum(service_seconds) FILTER (is_miss) AS DOUBLE) AS spent_s, CAST(sum(service_seconds) FILTER (NOT is_miss) AS DOUBLE) AS avoided_s FROM fm GROUP BY ALL")
def cost_saved(spark, sf_dir):
    """Accelerator seconds spent on misses and avoided by hits."""
    c = classify_trace(orders_trace(spark, sf_dir).select("result_key", "rater_id", "t", "request_id", "service_seconds"), ["result_key", "rater_id"])
    return c.groupBy("rater_id").agg(F.sum(F.when(~F.col("hit"), F.col("service_seconds"))).alias("spent_s"), F.sum(F.when(F.col("hit"), F.col("service_seconds"))).alias("avoided_s"))


PATTERNS = {"part": ["result_key"], "part_flag": ["result_key", "rater_id"], "part_flag_status": ["result_key", "rater_id", "model_id"], "part_supplier": ["result_key", "supplier"]}


@query("wl_patterns", " UNION ALL ".join(f"(WITH {chain_sql(L_SQL, 'concat_ws(' + chr(39) + '/' + chr(39) + ', ' + ', '.join(v) + ')', 90 * DAY, 't_ship')} SELECT '{k}' AS pattern, (SELECT count(*) FROM r) AS requests, (SELECT count(*) FROM r) - count(*) AS hits FROM miss)" for k, v in PATTERNS.items()))
def wl_patterns(spark, sf_dir):
    """Finer lookup keys hit less. One read of the trace and one shuffle serve all patterns."""
    r = orders_trace(spark, sf_dir, by_ship_date=True)
    keys = F.array(*[F.struct(F.lit(name).alias("pattern"), F.concat_ws("/", *key).alias("key")) for name, key in PATTERNS.items()])
    c = replay_counts(r.select("t", F.explode(keys).alias("k")).select("t", "k.pattern", "k.key"), ["pattern", "key"])
    return c.groupBy("pattern").agg(F.sum("requests").alias("requests"), F.sum("hits").alias("hits"))


@query("wl_documents", "SELECT CAST(repeats AS BIGINT) AS repeats, count(*) AS texts FROM (SELECT sha256('2:m1' || '2:pq' || length(text) || ':' || text) AS k, count(*) AS repeats FROM documents GROUP BY ALL) GROUP BY ALL")
def wl_documents(spark, sf_dir):
    from evalpipe.functions.fingerprint import fingerprint

    d = table(spark, sf_dir, "documents", "text").select(fingerprint([F.col("text")], F.lit("m1"), F.lit("pq")).alias("k"))
    return d.groupBy("k").agg(F.count("*").alias("repeats")).groupBy("repeats").agg(F.count("*").alias("texts"))


_SIMPLE = f"(SELECT r.doc_id, 'simple' AS rater, CASE WHEN n_chars >= 300 THEN 0.9 ELSE 0.1 END AS score, CAST(n_chars >= 300 AS INTEGER) AS ai, CAST(l.quality AS INTEGER) AS expert FROM {F_SQL} r JOIN labels l USING (doc_id) WHERE l.quality IS NOT NULL)"


@query("base_simple_rater", agree_sql("rater", _SIMPLE))
def base_simple_rater(spark, sf_dir):
    """An older kind of rater: length alone."""
    x = judged(spark, sf_dir).select(F.lit("simple").alias("rater"), (F.col("n_chars") >= 300).cast("int").alias("ai"), F.when(F.col("n_chars") >= 300, 0.9).otherwise(0.1).alias("score"), "expert")
    return agreement(x, "rater")


@query("wl_agreement")
def wl_agreement(spark, sf_dir):
    """The stand-in rater, the simple one and the fitted one, against the experts, on the fold that the fitted one hasn't seen."""
    from pyspark.ml.functions import vector_to_array

    j = folds(judged(spark, sf_dir), "doc_id")
    held = j.where("fold = 0")
    fitted = train_rater(j.where("fold != 0")).transform(held.drop("score", "ai")).select(F.lit("fitted").alias("rater"), F.col("fitted").cast("int").alias("ai"), vector_to_array("p")[1].alias("score"), "expert")
    simple = held.select(F.lit("simple").alias("rater"), (F.col("n_chars") >= 300).cast("int").alias("ai"), F.when(F.col("n_chars") >= 300, 0.9).otherwise(0.1).alias("score"), "expert")
    return agreement(held.select(F.lit("features").alias("rater"), "ai", "score", "expert").union(simple).union(fitted), "rater")


_PER_STRATUM = 200
_LQ = f"""lr AS (SELECT l_orderkey, l_discount * 10 AS rating, row_number() OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey, l_discount) AS base, row_number() OVER (PARTITION BY l_orderkey ORDER BY l_extendedprice DESC, l_linenumber, l_partkey, l_suppkey, l_discount) AS test FROM lineitem),
  os AS (SELECT * FROM (SELECT o_orderkey, o_orderpriority AS stratum, row_number() OVER (PARTITION BY o_orderpriority ORDER BY sha256('s' || CAST(o_orderkey AS VARCHAR)), o_orderkey) AS pick FROM orders) WHERE pick <= {_PER_STRATUM}),
  ow AS (SELECT o_orderpriority AS stratum, (count(*) / (SELECT count(*) FROM orders)) / (any_value(n) / (SELECT count(*) FROM os)) AS weight FROM orders JOIN (SELECT stratum, count(*) AS n FROM os GROUP BY ALL) s ON o_orderpriority = s.stratum GROUP BY ALL),
  od AS (SELECT o_orderkey, stratum, sum(rating / test) - sum(rating / base) AS delta FROM os JOIN lr ON o_orderkey = l_orderkey GROUP BY ALL)"""


@query("wl_quality", f"WITH {_LQ}, {DELTAS_SQL}, {WEIGHTS_SQL} SELECT 'orders' AS trace, round(sum(weight * delta) / sum(weight), 6) AS mean_delta, count(*) AS queries FROM od JOIN ow USING (stratum) UNION ALL SELECT 'documents', round(sum(weight * delta) / sum(weight), 6), count(*) FROM dd JOIN wt ON split_part(query_id, '/', 2) = stratum")
def wl_quality(spark, sf_dir):
    """The top-line quality delta of Test less Base, corrected for sampling, on two traces: documents under two rankings, and
    orders as queries whose lines are ranked by place and by price, sampled by priority."""
    li = table(spark, sf_dir, "lineitem", "l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_discount", "l_extendedprice")
    tie = ["l_linenumber", "l_partkey", "l_suppkey", "l_discount"]
    od = table(spark, sf_dir, "orders", "o_orderkey", "o_orderpriority").withColumnRenamed("o_orderpriority", "stratum")
    sample = sample_queries(od, ["stratum"], "o_orderkey", _PER_STRATUM)
    x = li.join(sample.select("o_orderkey"), li["l_orderkey"] == F.col("o_orderkey"), "left_semi")
    rank = lambda *by: F.row_number().over(Window.partitionBy("l_orderkey").orderBy(*by)).cast("long")
    x = x.select(F.col("l_orderkey").alias("query_id"), (F.col("l_discount") * 10).alias("rating"), rank(*tie).alias("base"), rank(F.desc("l_extendedprice"), *tie).alias("test"))
    x = x.withColumn("result_id", F.concat_ws("/", "query_id", "base"))
    results = x.select("query_id", "result_id", F.explode(F.create_map(F.lit("base"), "base", F.lit("test"), "test")).alias("stack", "rank"))
    deltas = delta_score(per_query_score(results, x.select("result_id", "rating")))
    deltas = deltas.join(sample.select(F.col("o_orderkey").alias("query_id"), "stratum"), "query_id")
    of = lambda name, t: t.select(F.lit(name).alias("trace"), F.round("total_mean", 6).alias("mean_delta"), "queries")
    orders = total_delta(deltas, query_weights(sample, od, "stratum"))
    return of("orders", orders).union(of("documents", documents_delta(spark, sf_dir)))


@query("base_expert", f"WITH p AS (SELECT l_returnflag AS rater_id, l_partkey, avg(l_discount * 10) AS rating, count(*) AS n, max(epoch_us(l_shipdate) + (l_suppkey % 3 + 1) * {DAY}) - min(epoch_us(l_shipdate)) AS w FROM lineitem GROUP BY ALL HAVING count(*) >= 2) SELECT rater_id, count(*) AS rated, CAST(sum(n) AS BIGINT) AS ratings, round(avg(rating), 6) AS mean_rating, round(avg(w / {float(DAY)}), 4) AS mean_wait_days FROM p GROUP BY ALL")
def base_expert(spark, sf_dir):
    """Experts alone: a result's rating is the mean of two experts or more, each of whom takes one to three days; it is there
    when the last of them is done."""
    li = table(spark, sf_dir, "lineitem", "l_returnflag", "l_partkey", "l_suppkey", "l_discount", "l_shipdate").withColumn("t", micros("l_shipdate"))
    g = li.groupBy(F.col("l_returnflag").alias("rater_id"), "l_partkey").agg(F.avg(F.col("l_discount") * 10).alias("rating"), F.count("*").alias("n"), (F.max(F.col("t") + (F.col("l_suppkey") % 3 + 1) * DAY) - F.min("t")).alias("w")).where("n >= 2")
    return g.groupBy("rater_id").agg(F.count("*").alias("rated"), F.sum("n").alias("ratings"), F.round(F.avg("rating"), 6).alias("mean_rating"), F.round(F.avg(F.col("w") / float(DAY)), 4).alias("mean_wait_days"))


@query("base_offline", f"WITH e AS ({E_SQL}) SELECT t // {DAY} AS day, count(*) AS predictions, round(avg(((t // {DAY} + 1) * {DAY} - t) / 3.6e9), 5) AS mean_wait_h FROM e GROUP BY ALL")
def base_offline(spark, sf_dir):
    """A daily bulk job without archive or queue: all is predicted, at the end of the day."""
    day = F.floor(F.col("t") / F.lit(DAY))
    return events_trace(spark, sf_dir).groupBy(day.cast("long").alias("day")).agg(F.count("*").alias("predictions"), F.round(F.avg(((day + 1) * DAY - F.col("t")) / 3.6e9), 5).alias("mean_wait_h"))


@query("base_nocache", f"WITH e AS ({E_SQL}) SELECT rater_id, count(*) AS predictions, round(sum(service_seconds), 3) AS seconds FROM e GROUP BY ALL")
def base_nocache(spark, sf_dir):
    """The run without its archive: every request is predicted."""
    from evalpipe.operators.raters import fulfil

    x = fulfil(events_trace(spark, sf_dir), ["rater_id", "result_key"], cache=False).tasks.where("NOT hit")
    return x.groupBy("rater_id").agg(F.count("*").alias("predictions"), F.round(F.sum("service_seconds"), 3).alias("seconds"))


@query("base_server_cache", f"WITH e AS ({E_SQL}), x AS (SELECT rater_id, coalesce(t - lag(t) OVER (PARTITION BY rater_id, result_key ORDER BY t, request_id) <= {HOUR}, false) AS hit FROM e) SELECT rater_id, count(*) AS requests, CAST(count(*) FILTER (hit) AS BIGINT) AS hits FROM x GROUP BY ALL")
def base_server_cache(spark, sf_dir):
    """A model server's own short-lived cache: an hour, renewed by hits."""
    c = classify_trace(events_trace(spark, sf_dir).select("request_id", "rater_id", "result_key", "t"), ["rater_id", "result_key"], HOUR, method="renew")
    return c.groupBy("rater_id").agg(F.count("*").alias("requests"), F.count_if("hit").alias("hits"))
