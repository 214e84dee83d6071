"""Connected components of an edge table by alternating star contraction.

Edges and labels stay distributed; every round cuts its lineage on shared storage.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .shared import drop, stage


def _star(edges: DataFrame, large: bool) -> DataFrame:
    """One contraction: neighbours of each node are tied to the smallest among them.

    ``large`` ties the larger neighbours, else the smaller ones and the node itself.
    """
    if large:
        both = edges.select(F.col("a").alias("u"), F.col("b").alias("v")).union(edges.select(F.col("b").alias("u"), F.col("a").alias("v")))
    else:
        both = edges.select(F.col("b").alias("u"), F.col("a").alias("v"))
    low = both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m"))
    joined = both.join(low, "u")
    if large:
        out = joined.filter("v > u").select(F.col("m").alias("a"), F.col("v").alias("b"))
    else:
        out = joined.select(F.col("m").alias("a"), F.col("v").alias("b")).union(low.select(F.col("m").alias("a"), F.col("u").alias("b")))
    return out.filter("a < b").distinct()


def components(spark: SparkSession, edges: DataFrame) -> DataFrame:
    """(node, component) for every node of ``edges`` (a < b, long): component is the smallest node reachable.

    No edges give an empty table. Rounds grow with the logarithm of the longest path.
    """
    now = stage(spark, edges.select("a", "b").filter("a < b").distinct(), "edges")
    mark = None
    while True:
        seen = now.agg(F.count(F.lit(1)).alias("n"), F.sum(F.xxhash64("a", "b").bitwiseAND(F.lit((1 << 40) - 1))).alias("s")).first()
        if seen["n"] == 0 or (seen["n"], seen["s"]) == mark:
            break
        mark = (seen["n"], seen["s"])
        nxt = stage(spark, _star(_star(now, True), False), "edges")
        drop(spark, now)
        now = nxt
    return now.select(F.col("b").alias("node"), F.col("a").alias("component")).union(now.select(F.col("a").alias("node"), F.col("a").alias("component")).distinct())


def joined_further(spark: SparkSession, known: DataFrame, more: DataFrame) -> DataFrame:
    """Components of the graph behind ``known`` (node, component) after adding the edges ``more`` (a, b).

    Only the graph of whole components is worked on, so few new edges cost little.
    """
    label = lambda n: known.select(F.col("node").alias(n), F.col("component").alias("c" + n))
    ends = more.join(label("a"), "a", "left").join(label("b"), "b", "left").select(F.coalesce("ca", "a").alias("x"), F.coalesce("cb", "b").alias("y"))
    top = stage(spark, components(spark, ends.select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b"))), "top")
    over = top.select(F.col("node").alias("component"), F.col("component").alias("higher"))
    old = known.join(over, "component", "left").select("node", F.coalesce("higher", "component").alias("component"))
    return old.union(top.join(known.select("node"), "node", "left_anti").select("node", "component"))
