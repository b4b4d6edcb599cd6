"""Connected components of a link table by alternating large-star and small-star rounds, all in DataFrames."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from evalpipe.llm.frames import Scratch


def components(links: DataFrame, scratch: Scratch, most_rounds: int = 60) -> DataFrame:
    """(node, label): label is the component's smallest node. links: columns a, b. Nodes without links don't appear."""
    e = links.where("a != b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct()
    e = scratch.keep(e, "links")
    print_ = _print(e)
    for _ in range(most_rounds):
        if print_[0] == 0:
            break
        # large star: a node's larger neighbours go to the smallest of its neighbours and itself
        both = e.union(e.select("b", "a"))
        least = both.groupBy("a").agg(F.min("b").alias("m")).select(F.col("a").alias("n"), F.least("a", "m").alias("m"))
        large = both.join(least, both["a"] == least["n"]).where("b > n").select(F.col("b").alias("a"), F.col("m").alias("b")).where("a != b").distinct()
        # small star: a node and its smaller neighbours go to the smallest of them
        least = large.groupBy("a").agg(F.min("b").alias("m")).select(F.col("a").alias("n"), "m")
        small = large.join(least, large["a"] == least["n"]).select(F.explode(F.array("a", "b")).alias("a"), F.col("m").alias("b")).where("a != b").distinct()
        new = scratch.keep(small, "links")
        scratch.drop(e)
        e, old, print_ = new, print_, _print(new)
        if print_ == old:
            break
    else:
        raise RuntimeError("components haven't settled")
    return e.select(F.col("a").alias("node"), F.col("b").alias("label")).union(e.select(F.col("b").alias("node"), F.col("b").alias("label"))).distinct()


def _print(e: DataFrame) -> tuple:
    """Count and an order-free print of the links; equal prints after a round mean that nothing has moved."""
    r = e.agg(F.count("*"), F.bit_xor(F.xxhash64("a", "b")), F.sum(F.xxhash64("b", "a").cast("decimal(38,0)"))).first()
    return r[0], r[1], r[2]
