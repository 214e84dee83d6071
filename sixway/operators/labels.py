"""First stage of the bulk load: label counts, samples, counting reducers and their local order."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

#: Buckets of the deterministic sample.
SAMPLE_BUCKETS = 1_000_000


def block_label_counts(triples: DataFrame) -> DataFrame:
    """(block_id, label, n): occurrences of each label in each block; one scan, combined before its shuffle."""
    return triples.select("block_id", F.explode(F.array("s", "p", "o")).alias("label")).groupBy("block_id", "label").agg(F.count(F.lit(1)).alias("n"))


def block_labels(counts: DataFrame) -> DataFrame:
    """(block_id, label): what each block needs translated; a projection of the counts."""
    return counts.select("block_id", "label")


def label_counts(counts: DataFrame) -> DataFrame:
    """(label, n): global counts from the blocks' counts, so one row for each block and label is shuffled."""
    return counts.groupBy("label").agg(F.sum("n").alias("n"))


def label_counts_direct(triples: DataFrame) -> DataFrame:
    """The same counts straight from the triples."""
    return triples.select(F.explode(F.array("s", "p", "o")).alias("label")).groupBy("label").agg(F.count(F.lit(1)).alias("n"))


def hash32(value: Column) -> Column:
    """Unsigned number of the first eight hex digits of an MD5; the same everywhere."""
    return F.conv(F.substring(F.md5(value), 1, 8), 16, 10).cast("bigint")


def reducer_of(label: Column, reducers: int) -> Column:
    return (hash32(label) % reducers).cast("int")


def local_ids(counts: DataFrame, reducers: int) -> DataFrame:
    """(label, n, red, loc): place of each label in its counting reducer, frequent first, ties by label."""
    order = Window.partitionBy("red").orderBy(F.desc("n"), "label")
    return counts.withColumn("red", reducer_of(F.col("label"), reducers)).withColumn("loc", (F.row_number().over(order) - 1).cast("bigint"))


def buckets_for(rows: int, wanted: int) -> int:
    """Sample buckets that hold about ``wanted`` of ``rows`` rows."""
    return min(SAMPLE_BUCKETS, -(-wanted * SAMPLE_BUCKETS // max(rows, 1)))


def sampled(value: Column, buckets: int) -> Column:
    """Whether a value's hash falls into the first buckets: any split of the input gives the same sample."""
    return hash32(value) % SAMPLE_BUCKETS < buckets


def sample_triples(triples: DataFrame, rate: float) -> DataFrame:
    """Triples of a sample at ``rate``."""
    return triples.filter(sampled(F.concat_ws("|", "s", "p", "o"), int(rate * SAMPLE_BUCKETS)))


def balance(df: DataFrame, part: str) -> DataFrame:
    """(parts, total_rows, max_rows, ratio): how evenly rows are spread; ratio is largest over mean."""
    sizes = df.groupBy(part).agg(F.count(F.lit(1)).alias("n"))
    return sizes.agg(F.count(F.lit(1)).alias("parts"), F.sum("n").alias("total_rows"), F.max("n").alias("max_rows"), F.round(F.max("n") * F.count(F.lit(1)) / F.sum("n"), 6).alias("ratio"))
