"""Six sorted orders of the encoded triples: range layout for scans, bucketed layout for merges."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.errors import AnalysisException
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.window import Window

from ..staging import materialise
from .ranges import Cut, region_of
from .stats import PERMS

KEY = ["k1", "k2", "k3"]


def permute(enc: DataFrame, perm: str) -> DataFrame:
    """(k1, k2, k3) of one order."""
    return enc.select(*(F.col(c).alias(k) for c, k in zip(perm, KEY)))


def permutations(enc: DataFrame) -> DataFrame:
    """(perm, k1, k2, k3): all six orders of every triple out of one scan."""
    every = F.array(*(F.struct(F.lit(p).alias("perm"), *(F.col(c).alias(k) for c, k in zip(p, KEY))) for p in PERMS))
    return enc.select(F.explode(every).alias("x")).select("x.*")


def place(enc: DataFrame, perm: str, cuts: list[Cut]) -> DataFrame:
    """An order with its region numbers."""
    keyed = permute(enc, perm)
    return keyed.withColumn("region_id", region_of([F.col(k) for k in KEY], cuts))


def sorted_regions(df: DataFrame, keys: list[str], cuts: list[Cut]) -> DataFrame:
    """Rows with their region between cuts, one region a task, sorted inside."""
    placed = df.withColumn("region_id", region_of([F.col(k) for k in keys], cuts))
    return placed.repartitionById(len(cuts) + 1, F.col("region_id")).sortWithinPartitions("region_id", *keys)


def write_regions(rows: DataFrame, path: str, compression: str) -> None:
    """Write sorted regions as one file each, under the partition column ``region_id``."""
    rows.write.option("compression", compression).partitionBy("region_id").parquet(path)


def write_sorted(df: DataFrame, keys: list[str], cuts: list[Cut], path: str, compression: str = "zstd") -> DataFrame:
    """Write rows as one sorted file for each range between cuts, under the partition column ``region_id``.

    Filters on ``region_id`` prune files, filters on the keys prune row groups.
    """
    write_regions(sorted_regions(df, keys, cuts), path, compression)
    return df.sparkSession.read.schema(T.StructType([*df.schema, T.StructField("region_id", T.IntegerType())])).parquet(path)


def write_index(enc: DataFrame, perm: str, cuts: list[Cut], path: str, compression: str = "zstd") -> DataFrame:
    """One order as plain sorted files, one for each region."""
    return write_sorted(permute(enc, perm), KEY, cuts, path, compression)


def region_marks(spark: SparkSession, regions: int) -> list[int]:
    """For each region a number whose bucket among ``regions`` buckets is that region."""
    bucket = F.pmod(F.hash("id"), F.lit(regions))
    found: dict[int, int] = {}
    reach = 32 * regions
    while len(found) < regions:
        found = {r["b"]: r["z"] for r in spark.range(reach).groupBy(bucket.alias("b")).agg(F.min("id").alias("z")).collect()}
        reach *= 4
    return [found[r] for r in range(regions)]


def packed(width: int = 31) -> Column:
    """A number that never falls along the order of keys: two elements of ``width`` bits and the third's upper bits.

    Sorted by first, it decides nearly all comparisons without a look at the rows. Elements
    that don't fit weigh as the least or greatest; the keys themselves have to follow it.
    """
    width = max(1, min(width, 31))
    low = min(width, 62 - 2 * width)
    k1, k2, k3 = (F.col(k) for k in KEY)
    clipped = lambda k: F.greatest(F.lit(0), F.least(k, F.lit((1 << width) - 1)))
    inside = F.shiftleft(clipped(k2), low)
    if low:
        upper = F.shiftright(clipped(k3), width - low)
        inside = inside.bitwiseOR(F.when(k2 < 0, 0).when(k2 >= 1 << width, (1 << low) - 1).otherwise(upper))
    whole = F.shiftleft(clipped(k1), width + low).bitwiseOR(inside)
    return F.when(k1 < 0, -1).when(k1 >= 1 << width, (1 << 63) - 1).otherwise(whole).cast("long")


def write_region_table(enc: DataFrame, perm: str, cuts: list[Cut], table: str, path: str, width: int = 31) -> list[int]:
    """One order as a table whose buckets are its regions: bucketed by each region's mark ``z``.

    So Spark knows which file holds which region, and a join on the mark leaves this side
    where it is. A task gets one mark only, so rows are sorted by their packed key (of elements
    of ``width`` bits). The writer sorts by its bucket's number once more, which costs little on
    rows that are in order; the condition that always holds keeps the optimizer from dropping
    the first sort for the second. Returns the marks.
    """
    regions = len(cuts) + 1
    marks = region_marks(enc.sparkSession, regions)
    placed = place(enc, perm, cuts).withColumn("z", mark_of(F.col("region_id"), marks))
    ordered = placed.repartition(regions, "z").withColumn("_packed", packed(width)).sortWithinPartitions("_packed", *KEY).filter(F.monotonically_increasing_id() >= 0).drop("_packed")
    ordered.write.option("path", path).option("compression", "zstd").bucketBy(regions, "z").sortBy("z", *KEY).saveAsTable(table)
    return marks


def mark_of(region: Column, marks: list[int]) -> Column:
    """The mark of a region number."""
    return F.element_at(F.split(F.lit(",".join(map(str, marks))), ",").cast("array<long>"), region + 1)


def write_bucketed(enc: DataFrame, table: str, by: str, buckets: int, path: str) -> None:
    """Write triples by predicate, bucketed and sorted by subject or object (``by``), one file a bucket.

    A join of two such tables on the bucket column needs neither an exchange nor a sort, as long
    as each bucket of a predicate is one file and each scan fixes one predicate.
    """
    rest = "o" if by == "s" else "s"
    (
        enc.select("p", by, rest).repartition(buckets, F.col(by)).sortWithinPartitions("p", by, rest)
        .write.option("path", path).partitionBy("p").bucketBy(buckets, by).sortBy(by, rest).saveAsTable(table)
    )


def below_np(key: list[np.ndarray], prior: list[np.ndarray]) -> np.ndarray:
    """1 for keys below the one before."""
    (k1, k2, k3), (p1, p2, p3) = key, prior
    return ((k1 < p1) | ((k1 == p1) & ((k2 < p2) | ((k2 == p2) & (k3 < p3))))).astype(np.int64)


def _in_files(index: DataFrame) -> bool:
    """Whether rows tell their file and their place in it."""
    try:
        index.select("_metadata.row_index").schema
    except AnalysisException:
        return False
    return True


def file_names(index: DataFrame) -> DataFrame:
    """(file, name): files by the hash of their names."""
    return index.select(F.col("_metadata.file_path").alias("name")).distinct().select(F.xxhash64("name").alias("file"), "name")


def sorted_runs(index: DataFrame, measure: Callable, each: Callable | None = None) -> DataFrame:
    """(region_id, file, at, lo, hi, inside, each): one row for each stretch of a region as it lies in a file.

    ``lo`` and ``hi`` are its first and last key, ``inside`` the sum of ``measure(keys, keys before)``
    over all rows but the first, ``each`` the sum of ``each(keys)`` over all. Rows are taken in the
    order of their file, so nothing is exchanged or sorted. Without files a stretch has its
    task's number for a file; a file goes by its name's hash, as names would outweigh the keys
    (:func:`file_names` has them).
    """
    if _in_files(index):
        rows = index.select("region_id", *KEY, F.xxhash64("_metadata.file_path").alias("file"), F.col("_metadata.row_index").alias("at"))
    else:
        rows = index.select("region_id", *KEY, F.spark_partition_id().cast("long").alias("file"), F.monotonically_increasing_id().alias("at"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now: list = []  # region, file, first row, row after the last, first and last key, both sums
        for batch in batches:
            if not batch.num_rows:
                continue
            region, file, at = (batch.column(c).to_numpy() for c in ("region_id", "file", "at"))
            keys = [batch.column(k).to_numpy() for k in KEY]
            new = (np.diff(file) != 0) | (np.diff(region) != 0) | (np.diff(at) != 1)
            starts = [0, *(np.flatnonzero(new) + 1), len(at)]
            for i, j in zip(starts, starts[1:]):
                part, prior = [k[i:j] for k in keys], [k[i : j - 1] for k in keys]
                where = (int(region[i]), int(file[i]))
                if now and (*where, int(at[i])) == (now[0], now[1], now[3]):
                    prior = [np.concatenate(([h], p)) for h, p in zip(now[5], prior)]
                    rest = part
                else:
                    if now:
                        yield _run_row(now)
                    now = [*where, int(at[i]), 0, [int(k[0]) for k in part], [], 0, 0]
                    rest = [k[1:] for k in part]
                now[6] += int(measure(rest, prior).sum())
                now[7] += int(each(part).sum()) if each else 0
                now[3], now[5] = int(at[j - 1]) + 1, [int(k[-1]) for k in part]
        if now:
            yield _run_row(now)

    key = "struct<k1: long, k2: long, k3: long>"
    return rows.mapInArrow(run, f"region_id int, file long, at long, lo {key}, hi {key}, inside long, each long")


def _run_row(now: list) -> pa.RecordBatch:
    lo, hi = (pa.array([dict(zip(KEY, k))], pa.struct([(k, pa.int64()) for k in KEY])) for k in (now[4], now[5]))
    return pa.RecordBatch.from_arrays([pa.array([now[0]], pa.int32()), pa.array([now[1]], pa.int64()), pa.array([now[2]], pa.int64()), lo, hi, pa.array([now[6]], pa.int64()), pa.array([now[7]], pa.int64())], names=["region_id", "file", "at", "lo", "hi", "inside", "each"])


def unsorted_neighbours(index: DataFrame) -> DataFrame:
    """(out_of_order): rows whose key is below the one before it in their region, or below the region before.

    Each task compares the rows as they lie; windows run over one row for each stretch.
    """
    found = materialise(sorted_runs(index, below_np), "runs")
    if _in_files(index) and not found.groupBy("region_id").agg(F.count_distinct("file").alias("n")).filter("n > 1").isEmpty():
        found = found.join(F.broadcast(file_names(index)), "file").drop("file").withColumnRenamed("name", "file")
    inside = Window.partitionBy("region_id").orderBy("file", "at")
    bad = found.select("inside", (F.col("lo") < F.lag("hi").over(inside)).alias("edge")).agg((F.coalesce(F.sum("inside"), F.lit(0)) + F.count_if("edge")).alias("a"))
    edges = found.groupBy("region_id").agg(F.min("lo").alias("lo"), F.max("hi").alias("hi"))
    across = edges.select("lo", F.lag("hi").over(Window.orderBy("region_id")).alias("before")).filter("lo <= before").agg(F.count(F.lit(1)).alias("b"))
    return bad.crossJoin(across).select((F.col("a") + F.col("b")).alias("out_of_order"))


#: Runtime settings under which bucketed tables are joined where they lie.
IN_PLACE = {"spark.sql.legacy.bucketedTableScan.outputOrdering": "true", "spark.sql.requireAllClusterKeysForCoPartition": "false"}


def set_bucket_ordering(spark: SparkSession) -> None:
    """Let bucketed reads tell their order, and joins on more keys than the bucket's use its buckets."""
    for key, value in IN_PLACE.items():
        spark.conf.set(key, value)
