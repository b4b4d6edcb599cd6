"""Reading the given tables, pruned to what is asked for."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str, *cols: str) -> DataFrame:
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*cols) if cols else df


def micros(col: str):
    """Microseconds since 1970 of a zoneless timestamp, in a UTC session."""
    return F.unix_micros(F.col(col).cast("timestamp"))


def small(df: DataFrame, most_bytes: int, bytes_per_row: int = 200) -> DataFrame:
    """Marks a side for broadcast if a count shows that it stays under the bound; otherwise leaves the choice to the planner."""
    limit = most_bytes // bytes_per_row
    return F.broadcast(df) if df.limit(limit + 1).count() <= limit else df
