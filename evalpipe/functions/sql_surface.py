"""SQL functions and views for users who write SQL."""

from __future__ import annotations

from pyspark.sql import SparkSession

from evalpipe.sources.traces import events_trace, orders_trace, rated_documents

FUNCTIONS = {
    "rating_fingerprint": "(model STRING, rater STRING, field STRING) RETURNS STRING RETURN sha2(concat(coalesce(concat(length(model), ':', model), '-1:'), coalesce(concat(length(rater), ':', rater), '-1:'), coalesce(concat(length(field), ':', field), '-1:')), 256)",
    "position_weight": "(place INT) RETURNS DOUBLE RETURN 1.0D / place",
    "backoff_delay": "(attempt INT) RETURNS DOUBLE RETURN least(30.0D * pow(2, attempt), 1800.0D)",
}


def register(spark: SparkSession, sf_dir: str | None = None) -> None:
    """Installs the functions for the session and, with a folder, the traces as views."""
    for name, body in FUNCTIONS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}{body}")
    if sf_dir:
        orders_trace(spark, sf_dir).createOrReplaceTempView("trace_orders")
        events_trace(spark, sf_dir).createOrReplaceTempView("trace_events")
        rated_documents(spark, sf_dir).createOrReplaceTempView("rated_documents")
