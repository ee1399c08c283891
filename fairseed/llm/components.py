"""Connected components of an edge table by alternating star contractions; nothing goes to the driver but two sums."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from fairseed.llm.common import Scratch


def components(edges: DataFrame, scratch: Scratch, max_rounds: int = 200) -> DataFrame:
    """(a, b) to (node, component) for all nodes that an edge touches; a component is named by its smallest node.

    Each round hangs the larger neighbours of a node on the smallest one, then the smaller ones; the number
    of rounds grows with the logarithm of the longest path, and running out of them is an error. Loops and repeated
    edges do no harm. The result reads a table of ``scratch``."""
    e = scratch.keep(edges.where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct())
    state = None
    for _ in range(max_rounds):
        both = e.unionByName(e.select(F.col("b").alias("a"), F.col("a").alias("b")))
        low = both.groupBy("a").agg(F.min("b").alias("m")).select("a", F.least("a", "m").alias("m"))
        large = both.join(low, "a").where("b > a").select(F.col("b").alias("a"), F.col("m").alias("b"))
        low = large.groupBy("a").agg(F.min("b").alias("m"))
        small = large.join(low, "a").select(F.explode(F.array(F.struct("a", F.col("m").alias("b")), F.struct(F.col("b").alias("a"), F.col("m").alias("b")))).alias("e")).select("e.*").where("a <> b")
        old, e = e, scratch.keep(small.distinct())
        scratch.drop(old)
        now = e.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first()
        if now == state:
            break
        state = now
    else:
        raise RuntimeError(f"components are not settled after {max_rounds} rounds")
    return e.groupBy("a").agg(F.min("b").alias("component")).select(F.col("a").alias("node"), "component").unionByName(e.select(F.col("b").alias("node"), F.col("b").alias("component")).distinct())
