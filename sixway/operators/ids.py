"""Second stage: frequency-aware dense ids without a global sort, dictionaries, lookups, and the rival schemes."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..staging import materialise
from .labels import local_ids, reducer_of
from .ranges import global_rank


def reducers_for(labels: int, per_reducer: int = 5_000_000, most: int = 100_000) -> int:
    """Counting reducers for a number of labels; each should hold a fair mix of frequent and rare ones."""
    return max(1, min(most, -(-labels // per_reducer)))


def reducer_offsets(local: DataFrame, reducers: int) -> DataFrame:
    """(red, num_keys, least, first): one row for each reducer, those without keys included.

    Below ``least`` ids interleave over the reducers. What a reducer holds beyond it becomes
    one stretch of ids from ``first`` on: the interleaved part and the stretches before it.
    """
    spark = local.sparkSession
    sizes = local.groupBy("red").agg(F.count(F.lit(1)).alias("num_keys"))
    every = spark.range(reducers).select(F.col("id").cast("int").alias("red")).join(sizes, "red", "left").select("red", F.coalesce("num_keys", F.lit(0)).alias("num_keys"))
    least = every.agg(F.min("num_keys").alias("least"))
    # the window runs over one row for each reducer, never over labels
    before = Window.orderBy("red").rowsBetween(Window.unboundedPreceding, -1)
    wide = every.crossJoin(F.broadcast(least))
    return wide.withColumn("first", (F.col("least") * reducers + F.coalesce(F.sum(F.col("num_keys") - F.col("least")).over(before), F.lit(0))).cast("bigint"))


def empty_reducers(counts: DataFrame, reducers: int) -> int:
    """Reducers without a label: with any, no ids interleave and the order is by reducer only."""
    return reducers - counts.select(reducer_of(F.col("label"), reducers).alias("red")).distinct().count()


def loose_ids(counts: DataFrame, reducers: int) -> DataFrame:
    """(label, id, n): dense ids, small for frequent labels; only a row for each reducer is exchanged."""
    local = local_ids(counts, reducers)
    offsets = reducer_offsets(local, reducers).select("red", "least", "first")
    inner = F.col("loc") * reducers + F.col("red")
    return local.join(F.broadcast(offsets), "red").select("label", F.when(F.col("loc") < F.col("least"), inner).otherwise(F.col("first") + F.col("loc") - F.col("least")).cast("bigint").alias("id"), "n")


def strict_ids(counts: DataFrame) -> DataFrame:
    """(label, id, n): ids in exact order of frequency, ties by label.

    The order is cut by count and label, so the many labels that occur once are spread as well.
    """
    ranked = global_rank(counts.select("label", "n"), [F.desc("n"), F.asc("label")], counts.count())
    return ranked.select("label", (F.col("pos") - 1).cast("bigint").alias("id"), "n")


def hash_ids(labels: DataFrame) -> DataFrame:
    """(label, id_hex): the predecessor's ids, eight bytes of a hash."""
    return labels.select("label", F.upper(F.substring(F.md5("label"), 1, 16)).alias("id_hex"))


def id_density(ids: DataFrame) -> DataFrame:
    """One row: number of labels, least and greatest id, distinct ids and holes."""
    return ids.agg(F.count(F.lit(1)).alias("n_labels"), F.min("id").alias("min_id"), F.max("id").alias("max_id"), F.count_distinct("id").alias("n_distinct")).withColumn("holes", F.col("max_id") + 1 - F.col("n_distinct"))


def encode_terms(df: DataFrame, ids: DataFrame, columns: list[str]) -> DataFrame:
    """Replace label columns by ids; rows with an unknown label go. The dictionary is joined, never collected."""
    out = df
    for c in columns:
        out = out.join(ids.select(F.col("label").alias(c), F.col("id").alias(f"_{c}")), c).drop(c).withColumnRenamed(f"_{c}", c)
    return out.select(*df.columns)


def decode_ids(df: DataFrame, ids: DataFrame, columns: list[str], most: int = 500_000, many: int = 2_000_000) -> DataFrame:
    """Replace id columns by labels, once, at the end of a query; unbound (null) ids stay null.

    The dictionary is read once: for the ids that occur in any of the columns. While those are
    at most ``most`` they are broadcast, beyond that each column is joined by a shuffle. With
    more than ``many`` rows their ids are not gathered first, as most of the dictionary would be
    written again: each column is looked at alone, and those of few ids get a broadcast, last.
    """
    if len(columns) == 1:
        known = ids.select(F.col("id"), "label")
    elif (df := materialise(df, "found")).count() > many:
        dictionary = ids.select("id", "label")
        values = {c: df.select(F.col(c).cast("bigint").alias("id")).filter("id is not null").distinct() for c in columns}
        few = {c for c in columns if values[c].limit(most + 1).count() <= most}
        out = df
        for c in sorted(columns, key=lambda c: c in few):
            known = F.broadcast(materialise(dictionary.join(F.broadcast(values[c]), "id"), "needed")) if c in few else dictionary
            out = out.join(known.select(F.col("id").alias(c), F.col("label").alias(f"_{c}")), c, "left").drop(c).withColumnRenamed(f"_{c}", c)
        return out.select(*df.columns)
    else:
        every = df.select(F.explode(F.array_distinct(F.array(*(F.col(c).cast("bigint") for c in columns)))).alias("id")).filter("id is not null").distinct()
        known = materialise(ids.select("id", "label").join(every, "id"), "needed")
        if known.limit(most + 1).count() <= most:
            known = F.broadcast(known)
    out = df
    for c in columns:
        out = out.join(known.select(F.col("id").alias(c), F.col("label").alias(f"_{c}")), c, "left").drop(c).withColumnRenamed(f"_{c}", c)
    return out.select(*df.columns)
