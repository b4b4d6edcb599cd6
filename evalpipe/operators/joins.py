"""Joins that Spark has no single operator for: as-of, range, and salted equi joins."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window


def asof_join(left: DataFrame, right: DataFrame, on: list[str], left_time: str, right_time: str, take: list[str]) -> DataFrame:
    """Each left row with `take` of the newest right row at or before it: both sides in one shuffle, last value carried on."""
    row = F.struct(*[F.col(c) for c in left.columns]).alias("__l")
    val = F.struct(F.col(right_time).alias("__t"), *[F.col(c) for c in take]).alias("__r")
    a = left.select(*on, F.col(left_time).alias("__at"), F.lit(1).alias("__w"), row)
    b = right.select(*on, F.col(right_time).alias("__at"), F.lit(0).alias("__w"), val)
    x = a.unionByName(b, allowMissingColumns=True)
    w = Window.partitionBy(*on).orderBy("__at", "__w").rowsBetween(Window.unboundedPreceding, 0)
    x = x.withColumn("__r", F.last("__r", ignorenulls=True).over(w)).where("__w = 1")
    return x.select("__l.*", *[F.col(f"__r.{c}").alias(c) for c in take])


def range_join(points: DataFrame, ranges: DataFrame, point: str, start: str, end: str, width: int, on: list[str] | None = None) -> DataFrame:
    """Pairs with start <= point < end: ranges are spread over the bins of `width` they cover, points have one bin."""
    on = on or []
    a = points.withColumn("__bin", F.floor(F.col(point) / F.lit(width)).cast("long"))
    b = ranges.where(F.col(end) > F.col(start)).withColumn("__bin", F.explode(F.sequence(F.floor(F.col(start) / F.lit(width)).cast("long"), F.floor((F.col(end) - 1) / F.lit(width)).cast("long"))))
    return a.join(b, [*on, "__bin"]).where((F.col(point) >= F.col(start)) & (F.col(point) < F.col(end))).drop("__bin")


def range_counts(points: DataFrame, ranges: DataFrame, key: str, point: str, start: str, end: str, width: int) -> DataFrame:
    """(key, n) of the pairs of range_join by key, counted without forming any: a range holds the points before its end less those
    before its start. Points are counted by value first; then they and the ranges' ends meet once, in bins of `width`, under a
    running sum that goes on from the bins before."""
    edge = lambda c, sign: F.struct(F.col(c).alias("__at"), F.lit(sign).alias("__sign"))
    a = points.where(F.col(point).isNotNull()).groupBy(F.col(point).alias("__at")).agg(F.count("*").alias("__c"))
    b = ranges.where(F.col(end) > F.col(start)).select(key, F.explode(F.array(edge(start, -1), edge(end, 1))).alias("__e")).select(key, "__e.*")
    x = a.unionByName(b, allowMissingColumns=True).withColumn("__bin", F.floor(F.col("__at") / F.lit(width)).cast("long"))
    earlier = Window.orderBy("__bin").rowsBetween(Window.unboundedPreceding, -1)  # a row a bin
    bins = x.groupBy("__bin").agg(F.sum("__c").alias("__c")).select("__bin", F.coalesce(F.sum("__c").over(earlier), F.lit(0)).alias("__before"))
    # ends come before the points of their own value, which they don't count
    up_to = Window.partitionBy("__bin").orderBy("__at", F.col("__sign").isNull()).rowsBetween(Window.unboundedPreceding, Window.currentRow)
    ends = x.withColumn("__in", F.coalesce(F.sum("__c").over(up_to), F.lit(0))).where("__sign IS NOT NULL")
    n = F.sum(F.col("__sign") * (F.col("__before") + F.col("__in")))
    return ends.join(bins, "__bin").groupBy(key).agg(n.alias("n")).where("n > 0")


def salted_join(large: DataFrame, other: DataFrame, on: str, salts: int = 8, how: str = "inner") -> DataFrame:
    """An equi join in which each key of the large side is spread over `salts` tasks and the other side is repeated."""
    a = large.withColumn("__salt", F.pmod(F.xxhash64(*large.columns), F.lit(salts)).cast("int"))
    b = other.withColumn("__salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
    return a.join(b, [on, "__salt"], how).drop("__salt")
