"""Statistics of the six orders: triples for two bound positions, and summaries for one."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

PERMS = ("ops", "osp", "pos", "pso", "sop", "spo")


def pair_stats(enc: DataFrame, perm: str) -> DataFrame:
    """(k1, k2, n): number of triples for the first two elements of an order."""
    a, b, _ = perm
    return enc.groupBy(F.col(a).alias("k1"), F.col(b).alias("k2")).agg(F.count(F.lit(1)).alias("n"))


def single_stats(pairs: DataFrame) -> DataFrame:
    """(k1, n_k2, avg_k3): distinct seconds of a first element and mean number of thirds, from the pair rows."""
    return pairs.groupBy("k1").agg(F.count(F.lit(1)).alias("n_k2"), (F.sum("n") / F.count(F.lit(1))).alias("avg_k3"))


def pair_stats_in_regions(index: DataFrame) -> DataFrame:
    """Partial pair counts of each region, as a region's own pass gives them."""
    return index.groupBy("region_id", "k1", "k2").agg(F.count(F.lit(1)).alias("n"))


def merge_edge_stats(partial: DataFrame) -> DataFrame:
    """Whole pair counts: keys that run over a region's edge have one partial row on each side."""
    return partial.groupBy("k1", "k2").agg(F.sum("n").alias("n"))


def grouping_sets(enc: DataFrame) -> DataFrame:
    """(kind, k1, k2, n): all three pair groupings in one aggregate over expanded rows."""
    view = "sixway_enc_grouping"
    enc.createOrReplaceTempView(view)
    return enc.sparkSession.sql(f"""
        SELECT CASE WHEN grouping(o) = 1 THEN 'sp' WHEN grouping(s) = 1 THEN 'po' ELSE 'so' END AS kind,
               CASE WHEN grouping(s) = 1 THEN p ELSE s END AS k1, CASE WHEN grouping(o) = 1 THEN p ELSE o END AS k2, count(*) AS n
        FROM {view} GROUP BY GROUPING SETS ((s, p), (p, o), (s, o))""")
