"""The operators around the methods, each as a small task over the given tables with its SQL."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from evalpipe.config import HOUR
from evalpipe.operators.joins import asof_join, range_counts, range_join, salted_join
from evalpipe.plans.registry import ORACLES, QUERIES
from evalpipe.sources.tables import table
from evalpipe.sources.traces import E_SQL, events_trace


def scratch_path(spark, name: str) -> str:
    """A fresh path in the shared folder of spark.checkpoint.dir; a temporary one where that is unset."""
    d = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    return f"{(d or 'file://' + tempfile.gettempdir()).rstrip('/')}/evalpipe-{uuid.uuid4().hex}/{name}"


def put(name: str, build, sql: str | None = None) -> None:
    """build takes t: a function from a table's name and columns to its DataFrame."""

    def run(spark, sf_dir) -> DataFrame:
        t = lambda n, *c: table(spark, sf_dir, n, *c)
        t.spark, t.dir = spark, sf_dir
        return build(t)

    run.__name__ = name
    QUERIES[name] = run
    if sql:
        ORACLES[name] = sql


def n(alias: str = "n"):
    return F.count("*").alias(alias)


def r(c, alias: str, digits: int = 4):
    return F.round(c, digits).alias(alias)


# Scans, formats
put("op_scan_prune", lambda t: t("lineitem").where("l_quantity >= 45 AND l_returnflag = 'R'").select("l_orderkey", "l_quantity"), "SELECT l_orderkey, l_quantity FROM lineitem WHERE l_quantity >= 45 AND l_returnflag = 'R'")


def _round_trip(fmt: str, **opts):
    def build(t):
        x, p = t("supplier"), scratch_path(t.spark, fmt)
        x.write.options(**opts).format(fmt).save(p)
        return t.spark.read.options(**opts).schema(x.schema).format(fmt).load(p)

    return build


for _f, _o in (("csv", {"header": "true"}), ("json", {}), ("orc", {})):
    put(f"op_{_f}_roundtrip", _round_trip(_f, **_o), "SELECT * FROM supplier")


def _text(t):
    p = scratch_path(t.spark, "text")
    t("part", "p_name").write.text(p)
    return t.spark.read.text(p).groupBy(F.col("value").alias("p_name")).agg(n())


put("op_text_scan", _text, "SELECT p_name, count(*) AS n FROM part GROUP BY ALL")


def _partitioned(t):
    p = scratch_path(t.spark, "parts")
    t("lineitem", "l_orderkey", "l_quantity", "l_returnflag").write.partitionBy("l_returnflag").parquet(p)
    return t.spark.read.parquet(p).where("l_returnflag = 'A'").groupBy("l_returnflag").agg(n(), F.sum("l_quantity").alias("q"))


put("op_partitioned_archive", _partitioned, "SELECT l_returnflag, count(*) AS n, sum(l_quantity) AS q FROM lineitem WHERE l_returnflag = 'A' GROUP BY ALL")
put("op_sql_params", lambda t: t.spark.sql("SELECT o_orderpriority, count(*) AS n FROM {o} WHERE o_totalprice > :least GROUP BY o_orderpriority", args={"least": 100000.0}, o=t("orders")), "SELECT o_orderpriority, count(*) AS n FROM orders WHERE o_totalprice > 100000 GROUP BY ALL")

# Projections and filters
put("op_project_struct", lambda t: t("pages", "page_id", "url").select("page_id", F.struct(F.col("url"), F.length("url").alias("size")).alias("r")).select("page_id", "r.url", F.col("r.size").cast("long").alias("size")), "SELECT page_id, url, CAST(length(url) AS BIGINT) AS size FROM pages")
put("op_predicates", lambda t: t("part").where(F.col("p_size").between(5, 20) & F.col("p_brand").isin("Brand#1", "Brand#2") & (F.col("p_name").like("%ring%") | F.col("p_name").rlike("^red")) & F.col("p_type").eqNullSafe("ECONOMY")).select("p_partkey", "p_size", F.when(F.col("p_size") > 10, "large").otherwise("small").alias("kind")),
    "SELECT p_partkey, p_size, CASE WHEN p_size > 10 THEN 'large' ELSE 'small' END AS kind FROM part WHERE p_size BETWEEN 5 AND 20 AND p_brand IN ('Brand#1', 'Brand#2') AND (p_name LIKE '%ring%' OR regexp_matches(p_name, '^red')) AND p_type IS NOT DISTINCT FROM 'ECONOMY'")
put("op_distinct", lambda t: t("documents", "text").distinct().agg(n("texts")), "SELECT count(DISTINCT text) AS texts FROM documents")

# Joins
_J = "SELECT o_orderpriority, count(*) AS n, round(sum(l_quantity), 2) AS q FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY ALL"


def _join(hint: str):
    return lambda t: t("lineitem", "l_orderkey", "l_quantity").join(t("orders", "o_orderkey", "o_orderpriority").hint(hint), F.col("l_orderkey") == F.col("o_orderkey")).groupBy("o_orderpriority").agg(n(), r(F.sum("l_quantity"), "q", 2))


put("op_join_merge", _join("merge"), _J)
put("op_join_shufflehash", _join("shuffle_hash"), _J)
put("op_join_broadcast", lambda t: t("customer").join(F.broadcast(t("nation")), F.col("c_nationkey") == F.col("n_nationkey")).groupBy("n_name").agg(n()), "SELECT n_name, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY ALL")
put("op_join_salted", lambda t: salted_join(t("lineitem", "l_returnflag", "l_quantity").withColumnRenamed("l_returnflag", "k"), t("lineitem", "l_returnflag").distinct().select(F.col("l_returnflag").alias("k"), F.ascii("l_returnflag").alias("code")), "k").groupBy("k").agg(n(), F.sum("code").alias("codes")), "SELECT l_returnflag AS k, count(*) AS n, CAST(sum(ascii(l_returnflag)) AS BIGINT) AS codes FROM lineitem GROUP BY ALL")
put("op_join_outer", lambda t: t("orders").where("o_orderkey % 3 = 0").select("o_custkey").distinct().join(t("customer", "c_custkey").where("c_custkey % 2 = 0"), F.col("o_custkey") == F.col("c_custkey"), "full_outer"), "SELECT o_custkey, c_custkey FROM (SELECT DISTINCT o_custkey FROM orders WHERE o_orderkey % 3 = 0) FULL JOIN (SELECT c_custkey FROM customer WHERE c_custkey % 2 = 0) ON o_custkey = c_custkey")
put("op_join_semi", lambda t: t("customer", "c_custkey").join(t("orders").where("o_totalprice > 400000"), F.col("c_custkey") == F.col("o_custkey"), "left_semi"), "SELECT c_custkey FROM customer WHERE c_custkey IN (SELECT o_custkey FROM orders WHERE o_totalprice > 400000)")
put("op_join_anti", lambda t: t("customer", "c_custkey").join(t("orders").where("o_totalprice > 400000"), F.col("c_custkey") == F.col("o_custkey"), "left_anti"), "SELECT c_custkey FROM customer WHERE c_custkey NOT IN (SELECT o_custkey FROM orders WHERE o_totalprice > 400000)")
put("op_join_theta", lambda t: t("nation", "n_nationkey").join(F.broadcast(t("region", "r_regionkey")), F.col("n_nationkey") > F.col("r_regionkey") * 5).groupBy("r_regionkey").agg(n()), "SELECT r_regionkey, count(*) AS n FROM nation JOIN region ON n_nationkey > r_regionkey * 5 GROUP BY ALL")


def _spans(t):
    e = events_trace(t.spark, t.dir).select("request_id", "t")
    return e, e.select(F.col("request_id").alias("span"), F.col("t").alias("a"), (F.col("t") + 2 * HOUR).alias("z"))


def _range(t):
    e, spans = _spans(t)
    return range_join(e, spans.where("span % 50 = 0"), "t", "a", "z", HOUR).groupBy("span").agg(n())


def _range_all(t):
    """Every request's interval; its requests are counted, as pairs would grow with the square of the trace."""
    e, spans = _spans(t)
    return range_counts(e, spans, "span", "t", "a", "z", HOUR)


put("op_join_range", _range, f"WITH e AS ({E_SQL}) SELECT s.request_id AS span, count(*) AS n FROM e JOIN (SELECT request_id, t FROM e WHERE request_id % 50 = 0) s ON e.t >= s.t AND e.t < s.t + {2 * HOUR} GROUP BY ALL")
put("op_join_range_all", _range_all, f"WITH e AS ({E_SQL}) SELECT s.request_id AS span, count(*) AS n FROM e JOIN e s ON e.t >= s.t AND e.t < s.t + {2 * HOUR} GROUP BY ALL")


def _asof(t):
    e = events_trace(t.spark, t.dir)
    clicks = e.where("rater_id = 'click'").select("requester_id", F.col("t").alias("ct"), F.col("request_id").alias("click"))
    return asof_join(e.where("rater_id = 'purchase'").select("request_id", "requester_id", "t"), clicks, ["requester_id"], "t", "ct", ["click"])


put("op_join_asof", _asof, f"WITH e AS ({E_SQL}) SELECT p.request_id, p.requester_id, p.t, c.request_id AS click FROM (SELECT * FROM e WHERE rater_id = 'purchase') p ASOF LEFT JOIN (SELECT * FROM e WHERE rater_id = 'click') c ON p.requester_id = c.requester_id AND p.t >= c.t")
put("op_join_self", lambda t: t("nation").alias("a").join(t("nation").alias("b"), (F.col("a.n_regionkey") == F.col("b.n_regionkey")) & (F.col("a.n_nationkey") < F.col("b.n_nationkey"))).select(F.col("a.n_nationkey").alias("x"), F.col("b.n_nationkey").alias("y")), "SELECT a.n_nationkey AS x, b.n_nationkey AS y FROM nation a JOIN nation b ON a.n_regionkey = b.n_regionkey AND a.n_nationkey < b.n_nationkey")
put("op_lateral", lambda t: t.spark.sql("SELECT r_regionkey, s.k FROM {r}, LATERAL (SELECT max(n_nationkey) AS k FROM {n} WHERE n_regionkey = r_regionkey) s", r=t("region"), n=t("nation")), "SELECT r_regionkey, s.k FROM region, LATERAL (SELECT max(n_nationkey) AS k FROM nation WHERE n_regionkey = r_regionkey) s")
put("op_subquery", lambda t: t.spark.sql("SELECT c_custkey FROM {c} WHERE c_acctbal > (SELECT avg(c_acctbal) FROM {c}) AND EXISTS (SELECT 1 FROM {o} WHERE o_custkey = c_custkey AND o_orderstatus = 'P')", c=t("customer"), o=t("orders")), "SELECT c_custkey FROM customer WHERE c_acctbal > (SELECT avg(c_acctbal) FROM customer) AND EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_orderstatus = 'P')")

# Aggregation
put("op_agg_basic", lambda t: t("lineitem").groupBy("l_returnflag").agg(n(), F.min("l_quantity").alias("lo"), F.max("l_quantity").alias("hi"), r(F.avg("l_quantity"), "mean"), r(F.stddev_samp("l_quantity"), "sd"), r(F.var_pop("l_quantity"), "var")), "SELECT l_returnflag, count(*) AS n, min(l_quantity) AS lo, max(l_quantity) AS hi, round(avg(l_quantity), 4) AS mean, round(stddev_samp(l_quantity), 4) AS sd, round(var_pop(l_quantity), 4) AS var FROM lineitem GROUP BY ALL")
put("op_agg_distinct", lambda t: t("lineitem").groupBy("l_returnflag").agg(F.countDistinct("l_partkey").alias("parts"), F.countDistinct("l_suppkey").alias("supps")), "SELECT l_returnflag, count(DISTINCT l_partkey) AS parts, count(DISTINCT l_suppkey) AS supps FROM lineitem GROUP BY ALL")
put("op_agg_approx", lambda t: t("lineitem").agg(F.approx_count_distinct("l_orderkey", 0.02).alias("orders"), F.percentile_approx("l_quantity", 0.5, 1000).alias("median"), F.hll_sketch_estimate(F.hll_sketch_agg("l_partkey")).alias("parts")))
put("op_agg_percentile", lambda t: t("orders").groupBy("o_orderpriority").agg(r(F.expr("percentile(o_totalprice, 0.75)"), "p75", 2), r(F.median("o_totalprice"), "p50", 2)), "SELECT o_orderpriority, round(quantile_cont(o_totalprice, 0.75), 2) AS p75, round(median(o_totalprice), 2) AS p50 FROM orders GROUP BY ALL")
put("op_grouping_sets", lambda t: t.spark.sql("SELECT l_returnflag, l_linestatus, count(*) AS n, grouping_id() AS g FROM {l} GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus), ())", l=t("lineitem")), "SELECT l_returnflag, l_linestatus, count(*) AS n, CAST(grouping(l_returnflag, l_linestatus) AS BIGINT) AS g FROM lineitem GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus), ())")
put("op_cube", lambda t: t("lineitem").cube("l_returnflag", "l_linestatus").agg(n()), "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)")
put("op_rollup", lambda t: t("lineitem").rollup("l_returnflag", "l_linestatus").agg(n()), "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY ROLLUP (l_returnflag, l_linestatus)")
put("op_agg_filter", lambda t: t.spark.sql("SELECT o_orderpriority, count(*) FILTER (WHERE o_orderstatus = 'P') AS pending, count_if(o_totalprice > 300000) AS dear, bool_or(o_totalprice > 499000) AS top FROM {o} GROUP BY 1", o=t("orders")), "SELECT o_orderpriority, CAST(count(*) FILTER (o_orderstatus = 'P') AS BIGINT) AS pending, CAST(count(*) FILTER (o_totalprice > 300000) AS BIGINT) AS dear, bool_or(o_totalprice > 499000) AS top FROM orders GROUP BY ALL")
put("op_agg_maxby", lambda t: t("orders").groupBy("o_custkey").agg(F.max_by("o_orderkey", F.struct("o_totalprice", "o_orderkey")).alias("dearest"), F.min_by("o_orderkey", F.struct("o_totalprice", "o_orderkey")).alias("cheapest")), "SELECT o_custkey, arg_max(o_orderkey, (o_totalprice, o_orderkey)) AS dearest, arg_min(o_orderkey, (o_totalprice, o_orderkey)) AS cheapest FROM orders GROUP BY ALL")
put("op_agg_collect", lambda t: t("nation").groupBy("n_regionkey").agg(F.array_join(F.array_sort(F.collect_set("n_name")), ",").alias("names")), "SELECT n_regionkey, string_agg(DISTINCT n_name, ',' ORDER BY n_name) AS names FROM nation GROUP BY ALL")
put("op_agg_corr", lambda t: t("lineitem").agg(r(F.corr("l_quantity", "l_extendedprice"), "c"), r(F.regr_slope("l_extendedprice", "l_quantity"), "slope", 2), r(F.covar_pop("l_quantity", "l_discount"), "cov", 5)), "SELECT round(corr(l_quantity, l_extendedprice), 4) AS c, round(regr_slope(l_extendedprice, l_quantity), 2) AS slope, round(covar_pop(l_quantity, l_discount), 5) AS cov FROM lineitem")
put("op_pivot", lambda t: t("lineitem").groupBy("l_returnflag").pivot("l_linestatus", ["F", "O"]).agg(F.count(F.lit(1))), "SELECT l_returnflag, CAST(count(*) FILTER (l_linestatus = 'F') AS BIGINT) AS \"F\", CAST(count(*) FILTER (l_linestatus = 'O') AS BIGINT) AS \"O\" FROM lineitem GROUP BY ALL")
put("op_unpivot", lambda t: t("part").agg(F.min("p_size").alias("lo"), F.max("p_size").alias("hi")).unpivot([], ["lo", "hi"], "what", "size"), "SELECT 'lo' AS what, min(p_size) AS size FROM part UNION ALL SELECT 'hi', max(p_size) FROM part")
put("op_histogram", lambda t: t("orders").groupBy(F.width_bucket("o_totalprice", F.lit(0.0), F.lit(500000.0), F.lit(10)).alias("bucket")).agg(n()), "SELECT CAST(CASE WHEN o_totalprice < 0 THEN 0 WHEN o_totalprice >= 500000 THEN 11 ELSE floor(o_totalprice / 50000) + 1 END AS BIGINT) AS bucket, count(*) AS n FROM orders GROUP BY ALL")

# Windows
def _w():
    return Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")


put("op_win_rank", lambda t: t("orders").select("o_orderkey", F.row_number().over(_w()).cast("long").alias("rn"), F.dense_rank().over(Window.partitionBy("o_custkey").orderBy("o_orderstatus")).cast("long").alias("dr"), r(F.percent_rank().over(_w()), "pr"), r(F.cume_dist().over(_w()), "cd"), F.ntile(3).over(_w()).cast("long").alias("nt")),
    "SELECT o_orderkey, row_number() OVER w AS rn, dense_rank() OVER (PARTITION BY o_custkey ORDER BY o_orderstatus) AS dr, round(percent_rank() OVER w, 4) AS pr, round(cume_dist() OVER w, 4) AS cd, ntile(3) OVER w AS nt FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)")
put("op_win_offset", lambda t: t("orders").select("o_orderkey", F.lag("o_orderkey").over(_w()).alias("prev"), F.lead("o_orderkey").over(_w()).alias("next"), F.first("o_orderkey").over(_w()).alias("first")), "SELECT o_orderkey, lag(o_orderkey) OVER w AS prev, lead(o_orderkey) OVER w AS next, first(o_orderkey) OVER w AS first FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)")
put("op_win_rows", lambda t: t("orders").select("o_orderkey", r(F.sum("o_totalprice").over(_w().rowsBetween(Window.unboundedPreceding, 0)), "run", 2), r(F.sum("o_totalprice").over(_w().rowsBetween(-2, 0)), "last3", 2)), "SELECT o_orderkey, round(sum(o_totalprice) OVER (w ROWS UNBOUNDED PRECEDING), 2) AS run, round(sum(o_totalprice) OVER (w ROWS 2 PRECEDING), 2) AS last3 FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)")
put("op_win_range", lambda t: events_trace(t.spark, t.dir).select("request_id", F.count("*").over(Window.partitionBy("rater_id").orderBy("t").rangeBetween(-HOUR, 0)).alias("last_hour")), f"WITH e AS ({E_SQL}) SELECT request_id, count(*) OVER (PARTITION BY rater_id ORDER BY t RANGE BETWEEN {HOUR} PRECEDING AND CURRENT ROW) AS last_hour FROM e")


def _islands(t):
    w = Window.partitionBy("requester_id").orderBy("t", "request_id")
    e = events_trace(t.spark, t.dir).withColumn("new", F.coalesce((F.col("t") - F.lag("t").over(w) > 6 * HOUR).cast("int"), F.lit(1)))
    s = e.withColumn("session", F.sum("new").over(w.rowsBetween(Window.unboundedPreceding, 0)))
    return s.groupBy("requester_id", "session").agg(n(), (F.max("t") - F.min("t")).alias("length_us"))


_ISL = f"WITH e AS ({E_SQL}), x AS (SELECT *, CASE WHEN t - lag(t) OVER w > {6 * HOUR} OR lag(t) OVER w IS NULL THEN 1 ELSE 0 END AS new FROM e WINDOW w AS (PARTITION BY requester_id ORDER BY t, request_id)), s AS (SELECT *, sum(new) OVER (PARTITION BY requester_id ORDER BY t, request_id ROWS UNBOUNDED PRECEDING) AS session FROM x) SELECT requester_id, CAST(session AS BIGINT) AS session, count(*) AS n, max(t) - min(t) AS length_us FROM s GROUP BY ALL"
put("op_win_islands", _islands, _ISL)

# Sorting, sets
put("op_topk", lambda t: t("orders").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(20).select("o_orderkey", "o_totalprice"), "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 20")
put("op_topk_group", lambda t: t("orders").withColumn("rn", F.row_number().over(Window.partitionBy("o_orderpriority").orderBy(F.desc("o_totalprice"), "o_orderkey"))).where("rn <= 3").select("o_orderpriority", "o_orderkey"), "SELECT o_orderpriority, o_orderkey FROM orders QUALIFY row_number() OVER (PARTITION BY o_orderpriority ORDER BY o_totalprice DESC, o_orderkey) <= 3")
put("op_sort_offset", lambda t: t("supplier").orderBy(F.col("s_acctbal").asc_nulls_last(), "s_suppkey").offset(5).limit(10).select("s_suppkey"), "SELECT s_suppkey FROM supplier ORDER BY s_acctbal ASC NULLS LAST, s_suppkey LIMIT 10 OFFSET 5")
_A, _B = "o_orderkey % 2 = 0", "o_orderkey % 3 = 0"
put("op_union", lambda t: t("orders", "o_custkey").where("o_totalprice > 450000").union(t("customer", "c_custkey").where("c_acctbal > 9000")), "SELECT o_custkey FROM orders WHERE o_totalprice > 450000 UNION ALL SELECT c_custkey FROM customer WHERE c_acctbal > 9000")
put("op_intersect", lambda t: t("orders").where(_A).select("o_custkey").intersect(t("orders").where(_B).select("o_custkey")), f"SELECT o_custkey FROM orders WHERE {_A} INTERSECT SELECT o_custkey FROM orders WHERE {_B}")
put("op_except", lambda t: t("orders").where(_A).select("o_custkey").exceptAll(t("orders").where(_B).select("o_custkey")), f"SELECT o_custkey FROM orders WHERE {_A} EXCEPT ALL SELECT o_custkey FROM orders WHERE {_B}")

# Functions
put("op_fn_string", lambda t: t("customer").select("c_custkey", F.lower("c_mktsegment").alias("l"), F.substring("c_name", 1, 8).alias("s"), F.lpad(F.col("c_custkey").cast("string"), 8, "0").alias("p"), F.levenshtein("c_mktsegment", F.lit("MACHINE")).cast("long").alias("d"), F.translate("c_name", "#", "-").alias("t"), F.split("c_name", "#")[0].alias("h")), "SELECT c_custkey, lower(c_mktsegment) AS l, substr(c_name, 1, 8) AS s, lpad(CAST(c_custkey AS VARCHAR), 8, '0') AS p, levenshtein(c_mktsegment, 'MACHINE') AS d, translate(c_name, '#', '-') AS t, split_part(c_name, '#', 1) AS h FROM customer")
put("op_fn_hash", lambda t: t("documents", "doc_id", "text").select("doc_id", F.md5("text").alias("m"), F.sha2("text", 256).alias("s"), F.length(F.sha1("text")).cast("long").alias("n")), "SELECT doc_id, md5(text) AS m, sha256(text) AS s, CAST(40 AS BIGINT) AS n FROM documents")
put("op_fn_url", lambda t: t("pages", "page_id", "url").select("page_id", F.parse_url("url", F.lit("HOST")).alias("host"), F.parse_url("url", F.lit("PROTOCOL")).alias("scheme"), F.url_decode(F.url_encode("url")).alias("same")), "SELECT page_id, regexp_extract(url, '//([^/?#]+)', 1) AS host, split_part(url, ':', 1) AS scheme, url AS same FROM pages")
put("op_fn_date", lambda t: t("orders", "o_orderkey", "o_orderdate").select("o_orderkey", F.date_format(F.date_trunc("month", "o_orderdate"), "yyyy-MM-dd").alias("m"), F.dayofweek("o_orderdate").cast("long").alias("dow"), F.datediff("o_orderdate", F.lit("1995-01-01").cast("date")).cast("long").alias("days"), F.date_format(F.date_add(F.col("o_orderdate").cast("date"), 90), "yyyy-MM-dd").alias("fresh_until")), "SELECT o_orderkey, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') AS m, dayofweek(o_orderdate) + 1 AS dow, date_diff('day', TIMESTAMP '1995-01-01', o_orderdate) AS days, strftime(CAST(o_orderdate AS DATE) + 90, '%Y-%m-%d') AS fresh_until FROM orders")
put("op_fn_math", lambda t: t("lineitem").select("l_orderkey", F.ceil("l_quantity").alias("c"), r(F.log2(F.col("l_quantity") + 1), "lg"), r(F.pow("l_discount", F.lit(2)), "sq", 6), F.greatest("l_quantity", F.lit(10.0)).alias("g"), F.pmod(F.col("l_orderkey"), F.lit(7)).alias("m"), r(F.try_divide("l_extendedprice", "l_tax"), "d", 2)), "SELECT l_orderkey, CAST(ceil(l_quantity) AS BIGINT) AS c, round(log2(l_quantity + 1), 4) AS lg, round(pow(l_discount, 2), 6) AS sq, greatest(l_quantity, 10.0) AS g, l_orderkey % 7 AS m, round(l_extendedprice / nullif(l_tax, 0), 2) AS d FROM lineitem")
put("op_fn_array", lambda t: t("benchmark").select("item_id", F.split("text", " ").alias("w")).select("item_id", F.size("w").cast("long").alias("n"), F.aggregate("w", F.lit(0), lambda a, x: a + F.length(x)).cast("long").alias("chars"), F.size(F.filter("w", lambda x: F.length(x) > 4)).cast("long").alias("long"), F.exists("w", lambda x: x == "the").alias("the"), F.array_join(F.slice(F.array_sort("w"), 1, 2), " ").alias("low")), "SELECT item_id, len(w) AS n, CAST(list_sum(list_transform(w, lambda x: length(x))) AS BIGINT) AS chars, len(list_filter(w, lambda x: length(x) > 4)) AS long, list_contains(w, 'the') AS the, array_to_string(list_sort(w)[1:2], ' ') AS low FROM (SELECT item_id, string_split(text, ' ') AS w FROM benchmark)")
put("op_fn_map", lambda t: t("nation").groupBy("n_regionkey").agg(F.map_from_entries(F.collect_list(F.struct("n_name", "n_nationkey"))).alias("m")).select("n_regionkey", F.size("m").cast("long").alias("n"), F.size(F.map_filter("m", lambda k, v: v > 10)).cast("long").alias("big"), F.aggregate(F.map_values(F.transform_values("m", lambda k, v: v * 2)), F.lit(0), lambda a, x: a + x).cast("long").alias("twice")), "SELECT n_regionkey, count(*) AS n, CAST(count(*) FILTER (n_nationkey > 10) AS BIGINT) AS big, CAST(sum(n_nationkey * 2) AS BIGINT) AS twice FROM nation GROUP BY ALL")
put("op_fn_json", lambda t: t("events", "event_id", "props").select("event_id", F.from_json("props", "k INT").alias("p"), F.expr("variant_get(parse_json(props), '$.k', 'int')").alias("v")).select("event_id", F.col("p.k").cast("long").alias("k"), F.to_json("p").alias("j"), F.col("v").cast("long").alias("v")), "SELECT event_id, CAST(props->>'$.k' AS BIGINT) AS k, '{\"k\":' || (props->>'$.k') || '}' AS j, CAST(props->>'$.k' AS BIGINT) AS v FROM events")
put("op_fn_vector", lambda t: t("embeddings").select("vec_id", r(F.aggregate(F.zip_with("embedding", "embedding", lambda a, b: a.cast("double") * b.cast("double")), F.lit(0.0), lambda a, x: a + x), "norm2")), "SELECT vec_id, round(list_sum(list_transform(embedding, lambda x: CAST(x AS DOUBLE) * CAST(x AS DOUBLE))), 4) AS norm2 FROM embeddings")
put("op_fn_cond", lambda t: t("documents", "doc_id").join(t("labels", "doc_id", "quality"), "doc_id", "left").select("doc_id", F.coalesce("quality", F.lit(-1)).cast("long").alias("q"), F.nullif("quality", F.lit(0)).cast("long").alias("nz"), F.when(F.col("quality").isNull(), "none").when(F.col("quality") == 1, "good").otherwise("bad").alias("k"), F.expr("try_cast('x' AS INT)").cast("long").alias("t")), "SELECT doc_id, CAST(coalesce(quality, -1) AS BIGINT) AS q, CAST(nullif(quality, 0) AS BIGINT) AS nz, CASE WHEN quality IS NULL THEN 'none' WHEN quality = 1 THEN 'good' ELSE 'bad' END AS k, CAST(NULL AS BIGINT) AS t FROM documents LEFT JOIN labels USING (doc_id)")
put("op_fn_decimal", lambda t: t("lineitem").groupBy("l_returnflag").agg(F.sum(F.col("l_extendedprice").cast("decimal(18,2)")).cast("string").alias("s")), "SELECT l_returnflag, CAST(sum(CAST(l_extendedprice AS DECIMAL(18,2))) AS VARCHAR) AS s FROM lineitem GROUP BY ALL")


def _recursive(t):
    """Back-off chains of all tasks of lineitem: a base delay is a quantity, so the recursion starts from a row a quantity."""
    return t.spark.sql("""WITH RECURSIVE s AS (SELECT l_quantity AS base, count(*) AS tasks FROM {l} GROUP BY l_quantity),
      b(base, tasks, i, d) AS (SELECT base, tasks, 0, least(base, 1800.0D) FROM s UNION ALL SELECT base, tasks, i + 1, least(d * 2, 1800.0D) FROM b WHERE i < 9) SELECT base, tasks, CAST(i AS BIGINT) AS i, d FROM b""", l=t("lineitem", "l_quantity"))


put("op_recursive", _recursive, "SELECT base, tasks, CAST(i AS BIGINT) AS i, least(base * pow(2, i), 1800) AS d FROM (SELECT l_quantity AS base, count(*) AS tasks FROM lineitem GROUP BY ALL), (SELECT unnest(range(10)) AS i)")


# User-defined functions
def _udf_scalar(t):
    @F.pandas_udf("long")
    def words(s: pd.Series) -> pd.Series:
        return s.str.split(" ").str.len()

    return t("benchmark").select("item_id", words("text").alias("n"))


put("op_udf_scalar", _udf_scalar, "SELECT item_id, len(string_split(text, ' ')) AS n FROM benchmark")


def _udf_iter(t):
    @F.pandas_udf("double")
    def predict(it: Iterator[pd.Series]) -> Iterator[pd.Series]:
        weight = 0.5  # what a model's loading would give, once a task
        for s in it:
            yield s.str.len() * weight

    return t("benchmark").select("item_id", predict("text").alias("score"))


put("op_udf_iter", _udf_iter, "SELECT item_id, length(text) * 0.5::DOUBLE AS score FROM benchmark")


def _udaf(t):
    @F.pandas_udf("double")
    def spread(v: pd.Series) -> float:
        return float(v.max() - v.min())

    return t("supplier").groupBy("s_nationkey").agg(r(spread("s_acctbal"), "spread", 2))


put("op_udaf", _udaf, "SELECT s_nationkey, round(max(s_acctbal) - min(s_acctbal), 2) AS spread FROM supplier GROUP BY ALL")


def _udtf(t):
    @F.udtf(returnType="attempt: bigint, delay: double")
    class Schedule:
        def eval(self, base: float, attempts: int):
            for i in range(attempts):
                yield i, min(base * 2**i, 1800.0)

    t.spark.udtf.register("retry_schedule", Schedule)
    return t.spark.sql("SELECT r_regionkey, attempt, delay FROM {r}, LATERAL retry_schedule(30.0D + r_regionkey, 5)", r=t("region"))


put("op_udtf", _udtf, "SELECT r_regionkey, CAST(i AS BIGINT) AS attempt, CAST(least((30 + r_regionkey) * pow(2, i), 1800) AS DOUBLE) AS delay FROM region, (SELECT unnest(range(5)) AS i)")


def _grouped(t):
    def centre(pdf: pd.DataFrame) -> pd.DataFrame:
        return pdf.assign(off=(pdf["s_acctbal"] - pdf["s_acctbal"].max()).round(4))

    return t("supplier", "s_suppkey", "s_nationkey", "s_acctbal").groupBy("s_nationkey").applyInPandas(centre, "s_suppkey long, s_nationkey int, s_acctbal double, off double").select("s_suppkey", r("off", "off", 2))


put("op_grouped_map", _grouped, "SELECT s_suppkey, round(s_acctbal - max(s_acctbal) OVER (PARTITION BY s_nationkey), 2) AS off FROM supplier")
