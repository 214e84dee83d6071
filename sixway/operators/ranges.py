"""Cut points from samples, total-order partitions, and the manifest of regions."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..staging import materialise

Cut = tuple


#: Rows that one task ranks; cuts that a comparison tree takes.
RANK_ROWS, TREE_CUTS = 200_000, 256


def global_rank(df: DataFrame, order: list, rows: int) -> DataFrame:
    """``df`` with its position ``pos`` from 1 in a total order, of about ``rows`` rows.

    Rows are range-partitioned, written, and ranked inside their range; sizes of the ranges
    before are added. No task sees more than its range, and where the ranges are cut makes no
    difference to the positions.
    """
    parts = max(1, -(-rows // RANK_ROWS))
    placed = materialise(df.repartitionByRange(parts, *order).withColumn("_part", F.spark_partition_id()), "ranges")
    sizes = placed.groupBy("_part").agg(F.count(F.lit(1)).alias("_n"))
    before = sizes.select("_part", F.coalesce(F.sum("_n").over(Window.orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("_before"))
    inside = F.row_number().over(Window.partitionBy("_part").orderBy(*order))
    return placed.withColumn("_r", inside).join(F.broadcast(before), "_part").withColumn("pos", F.col("_before") + F.col("_r")).drop("_part", "_r", "_before")


def split_points(sample: DataFrame, columns: list[str], k: int) -> list[Cut]:
    """At most k - 1 distinct cut keys at equal steps of the sorted sample; only they come to the driver."""
    m = sample.count()
    if m == 0 or k < 2:
        return []
    step = F.expr(f"((pos - 1) * {k} + {m - 1}) div {m}")
    chosen = step.between(1, k - 1) & (F.expr(f"((((pos - 1) * {k} + {m - 1}) div {m}) * {m}) div {k}") == F.col("pos") - 1)
    rows = global_rank(sample.select(*columns), list(columns), m).filter(chosen).orderBy("pos").collect()
    cuts: list[Cut] = []
    for r in rows:
        cut = tuple(r[c] for c in columns)
        if not cuts or cut > cuts[-1]:
            cuts.append(cut)
    return cuts


def _at_least(columns: list[Column], cut: Cut) -> Column:
    """Whether the key is at or above a cut, in lexicographic order."""
    out = columns[-1] >= F.lit(cut[-1])
    for c, v in list(zip(columns, cut))[-2::-1]:
        out = (c > F.lit(v)) | ((c == F.lit(v)) & out)
    return out


def region_of(columns: list[Column], cuts: list[Cut]) -> Column:
    """Number of cuts at or below the key.

    A balanced tree of comparisons (logarithmic depth) for up to ``TREE_CUTS`` cuts; beyond
    that the expression would outgrow the code generator, and Arrow batches are searched.
    """
    if len(cuts) > TREE_CUTS:
        return _searched(columns, cuts)

    def tree(low: int, high: int) -> Column:
        if low == high:
            return F.lit(low)
        mid = (low + high) // 2
        return F.when(_at_least(columns, cuts[mid]), tree(mid + 1, high)).otherwise(tree(low, mid))

    return tree(0, len(cuts)).cast("int")


def _searched(columns: list[Column], cuts: list[Cut]) -> Column:
    """The same by sorting each Arrow batch together with the cuts."""
    kind = object if isinstance(cuts[0][0], str) else np.int64
    edges = [np.array(c, dtype=kind) for c in zip(*cuts)]

    @F.arrow_udf("int")
    def search(keys: pa.Array) -> pa.Array:
        rows = [keys.field(i).to_numpy(zero_copy_only=False) for i in range(len(edges))]
        if len(edges) == 1:
            return pa.array(np.searchsorted(edges[0], rows[0], "right").astype(np.int32))
        is_row = np.repeat([0, 1], [len(edges[0]), len(rows[0])])
        order = np.lexsort((is_row, *(np.concatenate((e, r)) for e, r in zip(edges[::-1], rows[::-1]))))
        passed = np.cumsum(is_row[order] == 0)
        out = np.empty(len(rows[0]), np.int32)
        mine = is_row[order] == 1
        out[order[mine] - len(edges[0])] = passed[mine]
        return pa.array(out)

    return search(F.struct(*columns))


def manifest(index: DataFrame, perm: str, row_bytes: int = 24) -> DataFrame:
    """One row for each region: least and greatest key, rows and modelled bytes."""
    key = F.struct("k1", "k2", "k3")
    got = index.groupBy("region_id").agg(F.min(key).alias("lo"), F.max(key).alias("hi"), F.count(F.lit(1)).alias("rows"))
    return got.select(F.lit(perm).alias("perm"), "region_id", *(F.col(f"{e}.{k}").alias(f"{e}_{k}") for e in ("lo", "hi") for k in ("k1", "k2", "k3")), "rows", (F.col("rows") * row_bytes).alias("bytes"))
