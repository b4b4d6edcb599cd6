"""Request traces over the given tables, in one schema. Payload columns stay in their own tables.

request: request_id, workflow_id, requester_id, rater_id, model_id, result_key, t (microseconds), priority_class,
service_seconds.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from evalpipe.sources.tables import micros, table


def orders_trace(spark: SparkSession, sf_dir: str, by_ship_date: bool = False) -> DataFrame:
    """Trace L: order lines as rating requests of the order's workflow; by_ship_date: L', which needs no join for its time."""
    li = table(spark, sf_dir, "lineitem", "l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_quantity", "l_returnflag", "l_linestatus", "l_shipdate")
    od = table(spark, sf_dir, "orders", "o_orderkey", "o_custkey", "o_orderdate", "o_orderpriority")
    j = li.join(od, li["l_orderkey"] == od["o_orderkey"])
    rid = F.sha2(F.concat_ws("|", "l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", F.date_format("l_shipdate", "yyyy-MM-dd")), 256)
    return j.select(
        rid.alias("request_id"), F.col("l_orderkey").alias("workflow_id"), F.col("o_custkey").alias("requester_id"), F.col("l_returnflag").alias("rater_id"), F.col("l_linestatus").alias("model_id"),
        F.col("l_partkey").alias("result_key"), F.col("l_suppkey").alias("supplier"), micros("l_shipdate" if by_ship_date else "o_orderdate").alias("t"), F.col("o_orderpriority").alias("priority_class"), F.col("l_quantity").alias("service_seconds"),
    )


L_SQL = """SELECT sha256(l_orderkey || '|' || l_partkey || '|' || l_suppkey || '|' || l_linenumber || '|' || strftime(l_shipdate, '%Y-%m-%d')) AS request_id,
 l_orderkey AS workflow_id, o_custkey AS requester_id, l_returnflag AS rater_id, l_linestatus AS model_id, l_partkey AS result_key, l_suppkey AS supplier,
 epoch_us(o_orderdate) AS t, epoch_us(l_shipdate) AS t_ship, o_orderpriority AS priority_class, l_quantity AS service_seconds
 FROM lineitem JOIN orders ON l_orderkey = o_orderkey"""


def events_trace(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Trace E: one event is one request; a workflow is a user's day."""
    ev = table(spark, sf_dir, "events")
    t = micros("ts")
    return ev.select(
        F.col("event_id").alias("request_id"), (F.col("user_id") * 1000 + F.floor(t / F.lit(86_400_000_000)) % 1000).cast("long").alias("workflow_id"), F.col("user_id").alias("requester_id"), F.col("event_type").alias("rater_id"),
        F.lit("m1").alias("model_id"), F.get_json_object("props", "$.k").cast("long").alias("result_key"), t.alias("t"), F.when(F.col("user_id") % 20 < 17, "high").otherwise("low").alias("priority_class"), F.col("value").alias("service_seconds"),
    )


E_SQL = """SELECT event_id AS request_id, user_id * 1000 + (epoch_us(ts) // 86400000000) % 1000 AS workflow_id, user_id AS requester_id, event_type AS rater_id, 'm1' AS model_id,
 CAST(json_extract_string(props, '$.k') AS BIGINT) AS result_key, epoch_us(ts) AS t, CASE WHEN user_id % 20 < 17 THEN 'high' ELSE 'low' END AS priority_class, value AS service_seconds FROM events"""


def rated_documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Trace P: documents as results of (source, lang) queries under two rankings, with expert labels."""
    d = table(spark, sf_dir, "documents", "doc_id", "text", "lang", "source", "n_chars")
    return d.join(table(spark, sf_dir, "labels", "doc_id", "quality", "toxic"), "doc_id", "left")


def two_stacks(spark: SparkSession, sf_dir: str, top_n: int = 10) -> DataFrame:
    """(query_id, lang, stack, result_id, rank): Base ranks by length, Test by a hash; top N of each query."""
    from pyspark.sql.window import Window

    d = table(spark, sf_dir, "documents", "doc_id", "lang", "source", "n_chars").withColumn("query_id", F.concat_ws("/", "source", "lang"))
    out = []
    for stack, order in (("base", [F.desc("n_chars"), F.asc("doc_id")]), ("test", [F.sha2(F.col("doc_id").cast("string"), 256).asc(), F.asc("doc_id")])):
        w = Window.partitionBy("query_id").orderBy(*order)
        out.append(d.select("query_id", "lang", F.lit(stack).alias("stack"), F.col("doc_id").alias("result_id"), F.row_number().over(w).cast("long").alias("rank")).where(F.col("rank") <= top_n))
    return out[0].union(out[1])


STACKS_SQL = """SELECT * FROM (SELECT source || '/' || lang AS query_id, lang, 'base' AS stack, doc_id AS result_id, row_number() OVER (PARTITION BY source || '/' || lang ORDER BY n_chars DESC, doc_id) AS rank FROM documents
 UNION ALL SELECT source || '/' || lang, lang, 'test', doc_id, row_number() OVER (PARTITION BY source || '/' || lang ORDER BY sha256(CAST(doc_id AS VARCHAR)), doc_id) FROM documents) WHERE rank <= 10"""
