"""The rating archive: lookups within a freshness window, replay of a trace, invalidation, purge, intake, layout."""

from __future__ import annotations

from collections.abc import Iterator, Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.window import Window

from evalpipe.config import DAY, DEFAULT
from evalpipe.functions.fingerprint import canonical_context, compact_key, fingerprint, sql_fingerprint
from evalpipe.plans.registry import query
from evalpipe.sources.tables import small, table
from evalpipe.sources.traces import E_SQL, L_SQL, events_trace, orders_trace


def classify_trace(requests: DataFrame, key: Sequence[str], freshness_us: int = DEFAULT.freshness_us, method: str = "scan", delay_us: int = 0) -> DataFrame:
    """The requests with hit and anchor: the first request of a key is a miss and anchors; later ones hit up to the
    window's end, inclusive, and do not renew it; the next one misses and anchors again.

    scan: one shuffle by key and a streaming pass that holds one anchor. fold: the same in SQL functions, for keys with
    bounded repeats. renew: hits renew the window. With delay_us a rating is usable only that long after its request, and
    its age counts from then; requests that arrive meanwhile miss. Requests without a time miss and anchor nothing; rows at one
    time are taken in order of request_id.
    """
    if method == "renew":
        w = Window.partitionBy(*key).orderBy("t", "request_id")
        return requests.withColumn("hit", F.coalesce(F.col("t") - F.lag("t").over(w) <= freshness_us, F.lit(False)))
    if method == "fold":
        folded = requests.groupBy(*key).agg(F.array_sort(F.collect_list(F.struct("t", "request_id"))).alias("rs"))
        step = lambda s, r: F.when(s["a"].isNotNull() & (r["t"] <= s["a"] + freshness_us), F.struct(s["a"].alias("a"), F.concat(s["hits"], F.array(F.lit(True))).alias("hits"))).otherwise(
            F.struct(r["t"].alias("a"), F.concat(s["hits"], F.array(F.lit(False))).alias("hits")))
        start = F.struct(F.lit(None).cast("long").alias("a"), F.array().cast("array<boolean>").alias("hits"))
        out = folded.select(*key, F.explode(F.arrays_zip("rs", F.aggregate("rs", start, step, lambda s: s["hits"]).alias("hit"))).alias("z"))
        return out.select(*key, F.col("z.rs.t").alias("t"), F.col("z.rs.request_id").alias("request_id"), F.col("z.hit").alias("hit"))
    schema = T.StructType([*requests.schema.fields, T.StructField("hit", T.BooleanType()), T.StructField("anchor", T.LongType())])
    names = requests.columns
    at = [names.index(k) for k in key]
    ti = names.index("t")

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        last, anchor, pending = None, None, []
        for b in batches:
            keys = list(zip(*(b.column(i).to_pylist() for i in at), strict=True))
            ts = b.column(ti).to_pylist()
            hit, anchors = np.zeros(len(ts), bool), [None] * len(ts)
            for i, (k, t) in enumerate(zip(keys, ts, strict=True)):
                if k != last:
                    last, anchor, pending = k, None, []
                if t is None:  # sorted before all times of its key
                    continue
                if delay_us:
                    while pending and pending[0] + delay_us <= t:  # the newest available rating serves
                        anchor = pending.pop(0) + delay_us
                if anchor is not None and t <= anchor + freshness_us:
                    hit[i] = True
                elif delay_us:
                    pending.append(t)
                else:
                    anchor = t
                anchors[i] = anchor if anchor is not None else t
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(hit), pa.array(anchors, pa.int64())], schema.names)

    return requests.repartition(*key).sortWithinPartitions(*key, "t", "request_id").mapInArrow(scan, schema)


def chain_sql(trace: str, key: str, window_us: int, t: str = "t") -> str:
    """WITH-list of r (trace with key k and time t) and miss (the anchors of each key)."""
    return f"""RECURSIVE src AS ({trace}), r AS (SELECT *, {key} AS k, {t} AS tt FROM src),
      miss AS (SELECT k, min(tt) AS a FROM r GROUP BY k UNION ALL SELECT m.k, min(r.tt) FROM miss m JOIN r ON r.k = m.k AND r.tt > m.a + {window_us} GROUP BY m.k, m.a)"""


def hits_by_day(classified: DataFrame, *by: str) -> DataFrame:
    day = F.floor(F.col("t") / F.lit(DAY)).cast("long").alias("day")
    return classified.groupBy(*by, day).agg(F.count("*").alias("requests"), F.count_if("hit").alias("hits"))


_L_DAILY = f"""WITH {chain_sql(L_SQL, "result_key || '/' || rater_id", 90 * DAY)},
  n AS (SELECT rater_id, tt // {DAY} AS day, count(*) AS requests FROM r GROUP BY ALL),
  m AS (SELECT split_part(k, '/', 2) AS rater_id, a // {DAY} AS day, count(*) AS misses FROM miss GROUP BY ALL)
  SELECT rater_id, day, requests, requests - coalesce(misses, 0) AS hits FROM n LEFT JOIN m USING (rater_id, day)"""


def replay_counts(requests: DataFrame, key: Sequence[str], freshness_us: int = DEFAULT.freshness_us) -> DataFrame:
    """(key, t, requests, hits): what classify_trace gives, counted. Requests of a key at one time are one row before the
    shuffle, of which the first may miss and all others hit, so a frequent key costs its distinct times."""
    g = requests.groupBy(*key, "t").agg(F.count("*").alias("requests")).withColumn("request_id", F.lit(0))
    return classify_trace(g, key, freshness_us).select(*key, "t", "requests", (F.col("requests") - F.when(F.col("t").isNull(), F.col("requests")).when(F.col("hit"), 0).otherwise(1)).alias("hits"))


@query("cache_replay", _L_DAILY)
def cache_replay(spark, sf_dir):
    c = replay_counts(orders_trace(spark, sf_dir).select("result_key", "rater_id", "t"), ["result_key", "rater_id"])
    return c.groupBy("rater_id", F.floor(F.col("t") / F.lit(DAY)).cast("long").alias("day")).agg(F.sum("requests").alias("requests"), F.sum("hits").alias("hits"))


@query("cache_replay_anchored", _L_DAILY)
def cache_replay_anchored(spark, sf_dir):
    """Row by row; the fold in SQL functions is tested against it on keys with bounded repeats."""
    r = orders_trace(spark, sf_dir).select("result_key", "rater_id", "t", "request_id")
    return hits_by_day(classify_trace(r, ["result_key", "rater_id"]), "rater_id")


@query("cache_replay_sliding", f"""WITH r AS ({L_SQL}), x AS (SELECT rater_id, t, t - lag(t) OVER (PARTITION BY result_key, rater_id ORDER BY t, request_id) <= {90 * DAY} AS hit FROM r)
  SELECT rater_id, t // {DAY} AS day, count(*) AS requests, CAST(count(*) FILTER (hit) AS BIGINT) AS hits FROM x GROUP BY ALL""")
def cache_replay_sliding(spark, sf_dir):
    r = orders_trace(spark, sf_dir).select("result_key", "rater_id", "t", "request_id")
    return hits_by_day(classify_trace(r, ["result_key", "rater_id"], method="renew"), "rater_id")


@query("cache_replay_delay")
def cache_replay_delay(spark, sf_dir):
    """Ratings usable an hour after their request; tested against a simulation."""
    r = events_trace(spark, sf_dir).select("result_key", "rater_id", "t", "request_id")
    return hits_by_day(classify_trace(r, ["result_key", "rater_id"], DAY, delay_us=3600 * 1_000_000), "rater_id")


def lookup(requests: DataFrame, archive: DataFrame, freshness_us: int = DEFAULT.freshness_us) -> DataFrame:
    """The requests with hit, rating and age of the newest entry of their key within the window. As an as-of join: entries
    and requests meet in one shuffle by key, and a window carries the last entry forward, so frequent keys are not
    multiplied out."""
    e = archive.select("lookup_key", F.col("created_at").alias("t"), F.lit(0).alias("what"), F.struct("created_at", "rating").alias("entry"), F.lit(None).cast("string").alias("request_id"))
    r = requests.select("lookup_key", "t", F.lit(1).alias("what"), F.lit(None).cast(e.schema["entry"].dataType).alias("entry"), F.col("request_id").cast("string").alias("request_id"))
    w = Window.partitionBy("lookup_key").orderBy("t", "what", F.col("entry.rating")).rowsBetween(Window.unboundedPreceding, 0)
    x = e.union(r).withColumn("last", F.last("entry", ignorenulls=True).over(w)).where("what = 1")
    hit = F.coalesce(F.col("t") - F.col("last.created_at") <= freshness_us, F.lit(False))
    return x.select("request_id", "lookup_key", "t", hit.alias("hit"), F.when(hit, F.col("last.rating")).alias("rating"), F.when(hit, F.col("t") - F.col("last.created_at")).alias("age_us"))


def _halves(trace: DataFrame) -> DataFrame:
    """Requests by half: those of half 0 have made the archive, those of half 1 ask it."""
    keyed = trace.withColumn("lookup_key", fingerprint([F.col("result_key")], F.col("model_id"), F.col("rater_id")))
    return keyed.withColumn("half", F.pmod(F.conv(F.substring(F.md5(F.col("request_id").cast("string")), 1, 4), 16, 10).cast("long"), F.lit(2)))


def _archive(halves: DataFrame) -> DataFrame:
    return halves.where("half = 0").groupBy("lookup_key", "model_id", F.col("t").alias("created_at")).agg(F.max("service_seconds").alias("rating"))


def lookup_in(rows: DataFrame, made: Column, rating: str, freshness_us: int = DEFAULT.freshness_us) -> DataFrame:
    """lookup where archive and requests are rows of one table: its rows for which `made` holds are entries (of equal times the
    largest rating counts), all others requests. One read, one shuffle by key, one running maximum."""
    w = Window.partitionBy("lookup_key").orderBy("t").rangeBetween(Window.unboundedPreceding, 0)
    x = rows.select("request_id", "lookup_key", "t", made.alias("made"), F.when(made, F.struct(F.col("t").alias("created_at"), F.col(rating).alias("rating"))).alias("entry"))
    x = x.withColumn("last", F.max("entry").over(w)).where("NOT made")
    hit = F.coalesce(F.col("t") - F.col("last.created_at") <= freshness_us, F.lit(False))
    return x.select("request_id", "lookup_key", "t", hit.alias("hit"), F.when(hit, F.col("last.rating")).alias("rating"), F.when(hit, F.col("t") - F.col("last.created_at")).alias("age_us"))


_SPLIT_SQL = f"""src AS ({L_SQL}), keyed AS (SELECT *, {sql_fingerprint(["result_key"], "model_id", "rater_id")} AS lookup_key, CAST('0x' || substr(md5(request_id), 1, 4) AS BIGINT) % 2 AS half FROM src),
  archive AS (SELECT lookup_key, model_id, t AS created_at, max(service_seconds) AS rating FROM keyed WHERE half = 0 GROUP BY ALL), req AS (SELECT * FROM keyed WHERE half = 1)"""


@query("cache_lookup", f"""WITH {_SPLIT_SQL} SELECT q.request_id, q.lookup_key, q.t, coalesce(q.t - a.created_at <= {90 * DAY}, false) AS hit, CASE WHEN q.t - a.created_at <= {90 * DAY} THEN a.rating END AS rating,
  CASE WHEN q.t - a.created_at <= {90 * DAY} THEN q.t - a.created_at END AS age_us FROM req q ASOF LEFT JOIN archive a ON q.lookup_key = a.lookup_key AND q.t >= a.created_at""")
def cache_lookup(spark, sf_dir):
    return lookup_in(_halves(orders_trace(spark, sf_dir)), F.col("half") == 0, "service_seconds")


def invalidate_models(archive: DataFrame, current: DataFrame) -> DataFrame:
    """Entries of models that are still current."""
    return archive.join(small(current.select("model_id").distinct(), DEFAULT.broadcast_bytes), "model_id", "left_semi")


@query("cache_model_invalidate", f"WITH {_SPLIT_SQL} SELECT model_id, count(*) AS entries, CAST(sum(CAST(rating AS BIGINT)) AS BIGINT) AS rating_sum FROM archive WHERE model_id IN ('O') GROUP BY ALL")
def cache_model_invalidate(spark, sf_dir):
    archive = _archive(_halves(orders_trace(spark, sf_dir)))
    return invalidate_models(archive, spark.createDataFrame([("O",)], "model_id string")).groupBy("model_id").agg(F.count("*").alias("entries"), F.sum(F.col("rating").cast("long")).alias("rating_sum"))


def invalidate_changed(archive: DataFrame, changes: DataFrame) -> DataFrame:
    """Entries whose content has not changed since they were made. changes: result_key, changed_at."""
    last = changes.groupBy("result_key").agg(F.max("changed_at").alias("changed_at"))
    return archive.join(last, (archive["result_key"] == last["result_key"]) & (last["changed_at"] > archive["created_at"]), "left_anti")


@query("cache_world_invalidate", f"""WITH src AS ({L_SQL}), a AS (SELECT result_key, rater_id, max(t) AS created_at FROM src GROUP BY ALL), c AS (SELECT p_partkey AS result_key, epoch_us(TIMESTAMP '1997-01-01') + p_size * 10 * {DAY} AS changed_at FROM part)
  SELECT rater_id, count(*) AS valid FROM a WHERE NOT EXISTS (SELECT 1 FROM c WHERE c.result_key = a.result_key AND c.changed_at > a.created_at) GROUP BY ALL""")
def cache_world_invalidate(spark, sf_dir):
    a = orders_trace(spark, sf_dir).groupBy("result_key", "rater_id").agg(F.max("t").alias("created_at"))
    base = F.unix_micros(F.lit("1997-01-01 00:00:00").cast("timestamp_ntz").cast("timestamp"))
    c = table(spark, sf_dir, "part", "p_partkey", "p_size").select(F.col("p_partkey").alias("result_key"), (base + F.col("p_size").cast("long") * (10 * DAY)).alias("changed_at"))
    return invalidate_changed(a, c).groupBy("rater_id").agg(F.count("*").alias("valid"))


def purge(archive: DataFrame, now_us: int, ttl_us: int = DEFAULT.freshness_us, buffer_us: int = DEFAULT.ttl_buffer_us) -> tuple[DataFrame, DataFrame]:
    """(kept, purged) by time to live plus buffer."""
    old = F.col("created_at") < now_us - ttl_us - buffer_us
    return archive.where(~old), archive.where(old)


_NOW = 883_612_800 * 1_000_000  # 1998-01-01


@query("cache_purge", f"WITH {_SPLIT_SQL} SELECT model_id, CASE WHEN created_at < {_NOW - 97 * DAY} THEN 'purged' ELSE 'kept' END AS fate, count(*) AS entries FROM archive GROUP BY ALL")
def cache_purge(spark, sf_dir):
    kept, gone = purge(_archive(_halves(orders_trace(spark, sf_dir))), _NOW)
    return kept.withColumn("fate", F.lit("kept")).union(gone.withColumn("fate", F.lit("purged"))).groupBy("model_id", "fate").agg(F.count("*").alias("entries"))


def intake(requests: DataFrame, archive: DataFrame, freshness_us: int = DEFAULT.freshness_us) -> DataFrame:
    """One row a request with its state and whether a task is queued, from one lookup, so that both can be written at once."""
    hit = F.col("hit")
    return lookup(requests, archive, freshness_us).select("request_id", "t", F.when(hit, "COMPLETED").otherwise("PENDING").alias("status"), (~hit).alias("queued"), "rating")


@query("intake_split", f"""WITH {_SPLIT_SQL}, x AS (SELECT q.t, coalesce(q.t - a.created_at <= {90 * DAY}, false) AS hit FROM req q ASOF LEFT JOIN archive a ON q.lookup_key = a.lookup_key AND q.t >= a.created_at)
  SELECT CASE WHEN hit THEN 'COMPLETED' ELSE 'PENDING' END AS status, count(*) AS n, CAST(count(*) FILTER (NOT hit) AS BIGINT) AS queued FROM x GROUP BY ALL""")
def intake_split(spark, sf_dir):
    h = _halves(orders_trace(spark, sf_dir))
    return intake(h.where("half = 1"), _archive(h)).groupBy("status").agg(F.count("*").alias("n"), F.count_if("queued").alias("queued"))


def duplicate_profile(requests: DataFrame, *key: str) -> DataFrame:
    return requests.groupBy(*key).agg(F.count("*").alias("repeats"), F.countDistinct("workflow_id").alias("workflows"), F.countDistinct("rater_id").alias("raters"))


@query("dup_profile", f"WITH r AS ({L_SQL}) SELECT result_key, count(*) AS repeats, count(DISTINCT workflow_id) AS workflows, count(DISTINCT rater_id) AS raters FROM r GROUP BY ALL")
def dup_profile(spark, sf_dir):
    return duplicate_profile(orders_trace(spark, sf_dir), "result_key")


@query("cache_consistency", f"""WITH {chain_sql(L_SQL, "result_key || '/' || rater_id", 90 * DAY)}, g AS (SELECT r.k, m.a, count(*) AS n, count(*) FILTER (r.tt = m.a) AS at_anchor, max(r.tt) - min(m.a) AS span FROM r ASOF JOIN miss m ON r.k = m.k AND r.tt >= m.a GROUP BY ALL)
  SELECT n AS served, count(*) AS anchors, CAST(max(least(at_anchor, 1)) AS BIGINT) AS most_ratings, CAST(max(span) AS BIGINT) AS longest_us FROM g GROUP BY n""")
def cache_consistency(spark, sf_dir):
    """Within a window a key has one rating: of the requests served by an anchor one alone is predicted, and none is served
    beyond the window."""
    r = orders_trace(spark, sf_dir).select("result_key", "rater_id", "t", "request_id")
    c = classify_trace(r, ["result_key", "rater_id"])
    g = c.groupBy("result_key", "rater_id", "anchor").agg(F.count("*").alias("served"), F.count_if(~F.col("hit")).alias("r"), (F.max("t") - F.col("anchor")).alias("span"))
    return g.groupBy("served").agg(F.count("*").alias("anchors"), F.max("r").alias("most_ratings"), F.max("span").alias("longest_us"))


def write_archive(archive: DataFrame, table_name: str, buckets: int = 64) -> None:
    """Bucketed and sorted by lookup key, so that lookups shuffle the requests alone; partitioned by model, so that a
    replaced model is a dropped directory."""
    archive.write.mode("overwrite").partitionBy("model_id").bucketBy(buckets, "lookup_key").sortBy("lookup_key").saveAsTable(table_name)


def pair_items(pages: DataFrame, benchmark: DataFrame) -> DataFrame:
    """The pages with query_text: page p gets the item of rank p modulo the number of items, in order of id."""
    b = benchmark.select("item_id", F.col("text").alias("query_text"))
    n = b.count()
    if not n:
        return pages.withColumn("query_text", F.lit(None).cast("string"))
    ranked = b.withColumn("__rank", F.row_number().over(Window.orderBy("item_id")).cast("long") - 1).drop("item_id")  # a curated set
    return pages.withColumn("__rank", F.pmod(F.col("page_id"), F.lit(n))).join(small(ranked, DEFAULT.broadcast_bytes, 2000), "__rank", "left").drop("__rank")


def world_keys(spark, sf_dir) -> DataFrame:
    p = pair_items(table(spark, sf_dir, "pages", "page_id", "url", "html"), table(spark, sf_dir, "benchmark", "item_id", "text"))
    return p.select("page_id", "query_text", "url", F.sha2("html", 256).alias("html_digest"), F.regexp_extract("url", r"//([^/]+)", 1).alias("host"))


_WORLD_SQL = "w AS (SELECT page_id, b.text AS query_text, url, sha256(html) AS html_digest, regexp_extract(url, '//([^/]+)', 1) AS host FROM pages LEFT JOIN (SELECT text, row_number() OVER (ORDER BY item_id) - 1 AS r FROM benchmark) b ON page_id % (SELECT count(*) FROM benchmark) = r)"


def _fp(name: str, cols: list[str], model: str = "'m1'"):
    @query(name, f"WITH {_WORLD_SQL} SELECT page_id, {sql_fingerprint(cols, model, chr(39) + 'pq' + chr(39))} AS lookup_key FROM w")
    def run(spark, sf_dir):
        return world_keys(spark, sf_dir).select("page_id", fingerprint([F.expr(c) for c in cols], F.expr(model), F.lit("pq")).alias("lookup_key"))

    return run


_fp("fp_query_result", ["query_text", "url", "html_digest"])
_fp("fp_query", ["query_text"])
_fp("fp_prompt", ["'Rate ' || url || ' for ' || query_text"])
_fp("fp_model", ["query_text", "url"], "CASE WHEN page_id % 2 = 0 THEN 'm1' ELSE 'm2' END")


_CONTEXT = [("place", "CAST(page_id % 7 AS {s})"), ("host", "host"), ("device", "CASE WHEN page_id % 2 = 0 THEN 'phone' ELSE 'desk' END"), ("place", "CAST(page_id % 3 AS {s})")]
_CTX_SQL = "array_to_string(list_transform(list_sort([" + ", ".join(f"{{'k': '{k}', 'v': {v.format(s='VARCHAR')}}}" for k, v in _CONTEXT) + "]), lambda x: length(x.k) || ':' || x.k || length(x.v) || ':' || x.v), '')"


@query("fp_context", f"WITH {_WORLD_SQL}, c AS (SELECT *, {_CTX_SQL} AS ctx FROM w) SELECT page_id, {sql_fingerprint(['query_text', 'url', 'ctx'], chr(39) + 'm1' + chr(39), chr(39) + 'pq' + chr(39))} AS lookup_key FROM c")
def fp_context(spark, sf_dir):
    """Repeated context parameters enter the key in canonical order, whatever order a request lists them in."""
    listed = F.array(*[F.struct(F.lit(k).alias("key"), F.expr(v.format(s="STRING")).alias("value")) for k, v in _CONTEXT])
    w = world_keys(spark, sf_dir).withColumn("context", F.when(F.col("page_id") % 2 == 0, listed).otherwise(F.reverse(listed)))
    return w.select("page_id", fingerprint([F.col("query_text"), F.col("url"), canonical_context(F.col("context"))], F.lit("m1"), F.lit("pq")).alias("lookup_key"))


@query("fp_compact", f"WITH {_WORLD_SQL}, k AS (SELECT page_id, {sql_fingerprint(['query_text', 'url'], chr(39) + 'm1' + chr(39), chr(39) + 'pq' + chr(39))} AS lookup_key FROM w), c AS (SELECT *, CAST('0x' || substr(lookup_key, 1, 15) AS BIGINT) AS compact FROM k) SELECT page_id, compact, count(*) OVER (PARTITION BY lookup_key) AS same FROM c")
def fp_compact(spark, sf_dir):
    """Requests brought together by the compact key, and how many of those share the full one."""
    k = world_keys(spark, sf_dir).select("page_id", fingerprint([F.col("query_text"), F.col("url")], F.lit("m1"), F.lit("pq")).alias("lookup_key"))
    k = k.withColumn("compact", compact_key(F.col("lookup_key")))
    n = k.groupBy("compact", "lookup_key").agg(F.count("*").alias("same"))
    return k.join(n, ["compact", "lookup_key"]).select("page_id", "compact", "same")


def key_column(*cols: str) -> Column:
    return F.concat_ws("/", *cols)


__all__ = ["classify_trace", "lookup", "intake", "E_SQL", "events_trace"]
