"""What the plans must and must not hold."""

from pyspark.sql import functions as F

from evalpipe.operators.archive import lookup, write_archive
from evalpipe.plans.catalogue import QUERIES

SF = "/root/testdata/sf0.001"


def plan(df):
    return df._jdf.queryExecution().executedPlan().toString()


def test_filters_and_columns_reach_the_scan(spark):
    p = plan(QUERIES["op_scan_prune"](spark, SF))
    assert "GreaterThanOrEqual(l_quantity,45.0)" in p and "l_extendedprice" not in p


def test_no_cartesian_products_in_methods(spark):
    for name in ("cache_replay", "traffic_rules", "queue_task_wait", "workflow_completion", "duty_cycle"):
        assert "CartesianProduct" not in plan(QUERIES[name](spark, SF))


def test_bucketed_archive_needs_no_shuffle(spark, tmp_path):
    spark.sql(f"CREATE DATABASE IF NOT EXISTS ev LOCATION 'file://{tmp_path}/ev'")
    rows = spark.range(1000).select(F.sha2(F.col("id").cast("string"), 256).alias("lookup_key"), F.lit("m").alias("model_id"), F.col("id").alias("created_at"), F.lit(1.0).alias("rating"))
    write_archive(rows, "ev.archive", 4)
    a = spark.table("ev.archive").groupBy("lookup_key").agg(F.max("created_at"))
    assert "Exchange" not in plan(a)
    q = spark.table("ev.archive").select(F.monotonically_increasing_id().cast("string").alias("request_id"), "lookup_key", F.col("created_at").alias("t"))
    assert lookup(q, spark.table("ev.archive")).where("hit").count() == 1000
    spark.sql("DROP DATABASE ev CASCADE")
