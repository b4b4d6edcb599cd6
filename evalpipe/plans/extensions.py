"""Sketches with their error bounds, Arrow functions, cogroups, table functions over partitions, observed measures, the rate source."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F
from pyspark.sql.types import LongType, StructType
from pyspark.sql.udtf import AnalyzeArgument, AnalyzeResult

from evalpipe.config import HOUR
from evalpipe.plans.basics import put, r, scratch_path
from evalpipe.sources.traces import E_SQL, L_SQL, events_trace, orders_trace
from evalpipe.streaming.streams import drained

#: Relative error allowed to distinct counts (12 bits: 1.04 / sqrt(4096), three deviations) and the rank error of a quantile.
DISTINCT_ERROR, RANK_ERROR = 0.05, 0.03


# Sketches against exact figures
def _sketches(t) -> DataFrame:
    li = t("lineitem", "l_returnflag", "l_orderkey", "l_quantity")
    est = li.groupBy("l_returnflag").agg(
        F.countDistinct("l_orderkey").alias("orders"), F.approx_count_distinct("l_orderkey", 0.016).alias("hll_pp"), F.hll_sketch_estimate(F.hll_sketch_agg("l_orderkey", 12)).alias("hll"),
        F.theta_sketch_estimate(F.theta_sketch_agg("l_orderkey", 12)).alias("theta"), F.kll_sketch_agg_double("l_quantity", 200).alias("kll"), F.percentile_approx("l_quantity", 0.5, 1000).alias("mid"),
    )
    q = est.withColumn("q", F.kll_sketch_get_quantile_double("kll", F.lit(0.75)))
    # The rank a value really has is an interval where it repeats; an estimate is right if its interval comes near the wanted rank.
    rank = li.join(q.select("l_returnflag", "q", "mid"), "l_returnflag").groupBy("l_returnflag").agg(
        *(F.avg((F.col("l_quantity") < F.col(c)).cast("int")).alias(f"{c}_lo") for c in ("q", "mid")), *(F.avg((F.col("l_quantity") <= F.col(c)).cast("int")).alias(f"{c}_hi") for c in ("q", "mid")))
    near = lambda c: F.abs(F.col(c) - F.col("orders")) <= F.greatest(F.lit(1.0), DISTINCT_ERROR * F.col("orders"))
    at = lambda c, p: (F.col(f"{c}_lo") - RANK_ERROR <= p) & (F.col(f"{c}_hi") + RANK_ERROR >= p)
    return q.join(rank, "l_returnflag").select("l_returnflag", "orders", near("hll_pp").alias("hll_pp_near"), near("hll").alias("hll_near"), near("theta").alias("theta_near"), at("q", 0.75).alias("kll_near"), at("mid", 0.5).alias("approx_near"))


put("op_agg_sketch", _sketches, "SELECT l_returnflag, count(DISTINCT l_orderkey) AS orders, true AS hll_pp_near, true AS hll_near, true AS theta_near, true AS kll_near, true AS approx_near FROM lineitem GROUP BY ALL")


def _theta_sets(t) -> DataFrame:
    """Result keys that two raters share, by set operations on sketches alone, beside the exact count."""
    k = orders_trace(t.spark, t.dir).groupBy("result_key").agg(F.bool_or(F.col("rater_id") == "A").alias("a"), F.bool_or(F.col("rater_id") == "R").alias("r"))
    one = lambda x: F.theta_sketch_agg(F.when(F.col(x), F.col("result_key")), 12)
    s = k.agg(F.count_if(F.col("a") & F.col("r")).alias("n_both"), F.count_if(F.col("a") | F.col("r")).alias("n_any"), one("a").alias("sa"), one("r").alias("sr"))
    near = lambda est, exact: F.abs(est - F.col(exact)) <= F.greatest(F.lit(1.0), DISTINCT_ERROR * F.col("n_any"))
    both, either = F.theta_sketch_estimate(F.theta_intersection("sa", "sr")), F.theta_sketch_estimate(F.theta_union("sa", "sr"))
    return s.select("n_both", "n_any", near(both, "n_both").alias("both_near"), near(either, "n_any").alias("any_near"))


put("dup_profile_theta", _theta_sets, f"WITH r AS ({L_SQL}), k AS (SELECT result_key, count(DISTINCT rater_id) AS n FROM r WHERE rater_id IN ('A', 'R') GROUP BY ALL) SELECT CAST(count(*) FILTER (n = 2) AS BIGINT) AS n_both, count(*) AS n_any, true AS both_near, true AS any_near FROM k")


def _profile_hll(t) -> DataFrame:
    """Requests and distinct keys by rater: mergeable sketches a day, merged, with the exact count beside them."""
    e = orders_trace(t.spark, t.dir).select("rater_id", "result_key", F.floor(F.col("t") / F.lit(86_400_000_000)).alias("day"))
    daily = e.groupBy("rater_id", "day").agg(F.count("*").alias("c"), F.hll_sketch_agg("result_key", 12).alias("s"))
    merged = daily.groupBy("rater_id").agg(F.sum("c").alias("requests"), F.hll_sketch_estimate(F.hll_union_agg("s")).alias("est"))
    exact = e.groupBy("rater_id").agg(F.countDistinct("result_key").alias("keys"))
    return merged.join(exact, "rater_id").select("rater_id", "requests", "keys", (F.abs(F.col("est") - F.col("keys")) <= F.greatest(F.lit(1.0), DISTINCT_ERROR * F.col("keys"))).alias("near"))


put("dup_profile_hll", _profile_hll, f"WITH r AS ({L_SQL}) SELECT rater_id, count(*) AS requests, count(DISTINCT result_key) AS keys, true AS near FROM r GROUP BY ALL")

put("op_agg_skewness", lambda t: t("lineitem", "l_returnflag", "l_extendedprice").groupBy("l_returnflag").agg(r(F.skewness("l_extendedprice"), "skew"), r(F.kurtosis("l_extendedprice"), "kurt")),
    "SELECT l_returnflag, round(avg(pow(x - m, 3)) / pow(any_value(v), 1.5), 4) AS skew, round(avg(pow(x - m, 4)) / pow(any_value(v), 2) - 3, 4) AS kurt FROM (SELECT l_returnflag, l_extendedprice AS x, avg(l_extendedprice) OVER w AS m, var_pop(l_extendedprice) OVER w AS v FROM lineitem WINDOW w AS (PARTITION BY l_returnflag)) GROUP BY ALL")

# Hashes without a counterpart in DuckDB: tests hold them against zlib and xxhash.
put("op_fn_hash64", lambda t: t("documents", "doc_id", "text").select("doc_id", F.xxhash64("text").alias("x"), F.hash("text").cast("long").alias("h"), F.crc32("text").alias("c")))


# A share of each stratum by a seeded random number: whether a row is in depends on its place, so shares are tested, not rows.
def _sample_by(t) -> DataFrame:
    d = t("documents", "doc_id", "lang").where("lang IS NOT NULL")
    return d.sampleBy("lang", {x["lang"]: 0.25 for x in d.select("lang").distinct().collect()}, seed=7)  # a row a language


put("query_sample_by", _sample_by)


# Arrow and Python functions
def _arrow_udf(t) -> DataFrame:
    @F.arrow_udf("long")
    def length(a: pa.Array) -> pa.Array:
        return pc.cast(pc.utf8_length(a), pa.int64())

    return t("documents", "doc_id", "text").select("doc_id", length("text").alias("n"))


put("op_udf_arrow", _arrow_udf, "SELECT doc_id, length(text) AS n FROM documents")


def _map_arrow(t) -> DataFrame:
    def late(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            x = b.filter(pc.equal(b["l_returnflag"], "R"))
            yield pa.RecordBatch.from_arrays([x["l_orderkey"], pc.multiply(x["l_quantity"], 2.0)], ["l_orderkey", "twice"])

    return t("lineitem", "l_orderkey", "l_quantity", "l_returnflag").mapInArrow(late, "l_orderkey long, twice double")


put("op_map_arrow", _map_arrow, "SELECT l_orderkey, l_quantity * 2 AS twice FROM lineitem WHERE l_returnflag = 'R'")


def _cogroup(t) -> DataFrame:
    """Two aggregated sides side by side: a group is two rows at most, whatever the tables' size."""

    def gap(key: tuple, a: pd.DataFrame, b: pd.DataFrame) -> pd.DataFrame:
        return pd.DataFrame({"nation": [key[0]], "suppliers": [int(a["n"].sum())], "customers": [int(b["n"].sum())]})

    s, c = (t(x, f"{x[0]}_nationkey").groupBy(F.col(f"{x[0]}_nationkey").cast("long").alias("nation")).agg(F.count("*").alias("n")) for x in ("supplier", "customer"))
    return s.groupBy("nation").cogroup(c.groupBy("nation")).applyInPandas(gap, "nation long, suppliers long, customers long")


put("op_cogroup", _cogroup, "SELECT CAST(coalesce(s_nationkey, c_nationkey) AS BIGINT) AS nation, coalesce(s, 0) AS suppliers, coalesce(c, 0) AS customers FROM (SELECT s_nationkey, count(*) AS s FROM supplier GROUP BY ALL) FULL JOIN (SELECT c_nationkey, count(*) AS c FROM customer GROUP BY ALL) ON s_nationkey = c_nationkey")


def _batches(t) -> DataFrame:
    """Requests cut into batches of a given size, a workflow's in time order. The function takes a table of any columns and adds
    two; it holds a counter only, so a partition of any size streams through it."""

    @F.udtf
    class MakeBatches:
        def __init__(self):
            self.seen = 0

        @staticmethod
        def analyze(rows: AnalyzeArgument, size: AnalyzeArgument) -> AnalyzeResult:
            if not rows.isTable or size.value is None or size.value < 1:
                raise ValueError("a table and a size of at least 1 are needed")
            return AnalyzeResult(schema=StructType(list(rows.dataType.fields)).add("batch", LongType()).add("place", LongType()))

        def eval(self, rows, size):
            yield (*rows, self.seen // size, self.seen % size)
            self.seen += 1

    t.spark.udtf.register("make_batches", MakeBatches)
    e = events_trace(t.spark, t.dir).select("request_id", "requester_id", "t")
    return t.spark.sql("SELECT request_id, requester_id, batch, place FROM make_batches(TABLE({e}) PARTITION BY requester_id ORDER BY (t, request_id), 8)", e=e)


put("op_udtf_batches", _batches, f"WITH e AS ({E_SQL}) SELECT request_id, requester_id, (row_number() OVER w - 1) // 8 AS batch, (row_number() OVER w - 1) % 8 AS place FROM e WINDOW w AS (PARTITION BY requester_id ORDER BY t, request_id)")


# Measures taken while rows pass
def _observe(t) -> DataFrame:
    """Row counts, nulls and bounds of the trace, taken while it is written, without another scan."""
    seen = Observation("trace")
    e = events_trace(t.spark, t.dir).observe(seen, F.count("*").alias("n"), F.count_if(F.col("t").isNull()).alias("no_time"), F.min("t").alias("lo"), F.max("t").alias("hi"))
    e.write.mode("overwrite").parquet(scratch_path(t.spark, "observed"))
    got = seen.get
    return t.spark.createDataFrame([tuple(got[k] for k in ("n", "no_time", "lo", "hi"))], "n long, no_time long, lo long, hi long")


put("op_observe", _observe, f"WITH e AS ({E_SQL}) SELECT count(*) AS n, CAST(count(*) FILTER (t IS NULL) AS BIGINT) AS no_time, min(t) AS lo, max(t) AS hi FROM e")


def _rate(t) -> DataFrame:
    """A paced intake of the event trace: the rate source numbers its hours from 0, in one batch, and each lets its requests in."""
    e = events_trace(t.spark, t.dir).select("request_id", "rater_id", F.floor(F.col("t") / F.lit(HOUR)).alias("hour"))
    lo, hi = e.agg(F.min("hour"), F.max("hour")).first()
    ticks = 1 if lo is None else hi - lo + 1
    s = t.spark.readStream.format("rate-micro-batch").option("rowsPerBatch", ticks).option("numPartitions", 4).load().select((F.col("value") + F.lit(lo or 0)).alias("now"))
    s = F.broadcast(s) if ticks <= 1 << 20 else s
    return drained(e.join(s, F.col("hour") == F.col("now")).select("request_id", (F.col("hour") - F.lit(lo or 0)).alias("tick"), "rater_id"), t.spark)


put("op_stream_rate", _rate, f"WITH e AS ({E_SQL}) SELECT request_id, t // {HOUR} - (SELECT min(t) FROM e) // {HOUR} AS tick, rater_id FROM e WHERE t IS NOT NULL")
