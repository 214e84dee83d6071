"""Importers of the rival systems on the same triples, and the predecessor's joins.

The paper tells how many jobs and passes the rivals take and what their stores hold, not each
job's inner work; the flat store's jobs here have the products that its files need.
"""

from __future__ import annotations

from concurrent.futures import ThreadPoolExecutor
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans.algebra import Pattern
from ..sources.mapping import triples
from ..staging import fresh, materialise
from .indexes import KEY, permute, write_sorted
from .labels import SAMPLE_BUCKETS, buckets_for, sampled
from .ranges import split_points
from .stats import PERMS

#: Orders of the predecessor, and for each set of bound positions the one whose prefix it is.
THREE = ("spo", "pos", "osp")


@dataclass
class FlatStore:
    """Products of the flat store's four jobs."""

    counts: DataFrame
    files: str
    classes: str
    degrees: DataFrame


def import_flat(spark: SparkSession, sf_dir: str) -> FlatStore:
    """One order in plain files by predicate, by four jobs that each scan the raw data.

    Without a sample its writers are dealt out by a hash of the predicate, so they are
    unbalanced: the largest predicate is one writer's.
    """
    counts = materialise(triples(spark, sf_dir).groupBy("p").agg(F.count(F.lit(1)).alias("n")), "flat-counts")
    files, classes = fresh(spark, "flat"), fresh(spark, "flat-classes")
    triples(spark, sf_dir).select("p", "s", "o").distinct().repartition("p").sortWithinPartitions("p", "s", "o").write.option("compression", "none").partitionBy("p").parquet(files)
    triples(spark, sf_dir).filter("p = 'type'").select("o", "s").distinct().repartition("o").sortWithinPartitions("o", "s").write.option("compression", "none").partitionBy("o").parquet(classes)
    degrees = materialise(triples(spark, sf_dir).groupBy("p", "s").agg(F.count(F.lit(1)).alias("n")).groupBy("p").agg(F.count(F.lit(1)).alias("subjects"), F.max("n").alias("most")), "flat-degrees")
    return FlatStore(counts, files, classes, degrees)


def _hashed(df: DataFrame) -> DataFrame:
    return df.select(*(F.xxhash64(c).alias(c) for c in "spo"))


@dataclass
class ThreeStore:
    """Three orders under eight-byte hash ids, and the labels of the ids."""

    orders: dict[str, DataFrame]
    labels: DataFrame

    def scan(self, pattern: Pattern) -> DataFrame:
        """Bindings of a pattern: a range scan where an order begins with what is bound, which three orders always offer."""
        bound = pattern.bound
        perm = next(p for p in THREE if frozenset(p[: len(bound)]) == bound)
        rows = self.orders[perm]
        place = dict(zip(perm, KEY))
        for c in bound:
            rows = rows.filter(F.col(place[c]) == F.xxhash64(F.lit(pattern.at(c).text)))
        return rows.select(*(F.col(place[c]).alias(pattern.at(c).name) for c in "spo" if c not in bound))

    def join(self, patterns: list[Pattern]) -> DataFrame:
        """Hash joins, one pair after another, both sides shuffled; labels at the end."""
        out = self.scan(patterns[0])
        for p in patterns[1:]:
            scan = self.scan(p)
            out = out.join(scan.hint("shuffle_hash"), [c for c in out.columns if c in scan.columns])
        for c in out.columns:
            names = self.labels.select(F.col("h").alias(c), F.col("label").alias("_label"))
            out = out.join(names, c).drop(c).withColumnRenamed("_label", c)
        return out


def import_three(spark: SparkSession, sf_dir: str, regions: int = 4, keys: int = 500) -> ThreeStore:
    """Three orders under hash ids: one scan for a sample, one for the orders, one for the ids' labels."""
    n = triples(spark, sf_dir).count()
    some = triples(spark, sf_dir).filter(sampled(F.concat_ws("|", "s", "p", "o"), buckets_for(n, regions * keys)))
    sample = materialise(_hashed(some), "three-sample")
    enc = materialise(_hashed(triples(spark, sf_dir)).distinct(), "three-encoded")
    orders = {}
    for perm in THREE:
        cuts = split_points(permute(sample, perm), KEY, regions)
        orders[perm] = write_sorted(permute(enc, perm), KEY, cuts, fresh(spark, "three-" + perm), "none")
    labels = triples(spark, sf_dir).select(F.explode(F.array("s", "p", "o")).alias("label")).distinct().select(F.xxhash64("label").alias("h"), "label")
    return ThreeStore(orders, materialise(labels, "three-labels"))


def import_central(spark: SparkSession, sf_dir: str, region_rows: int = 5_000_000, keys: int = 500) -> dict[str, str]:
    """Six orders under plain hash ids, each read anew from the parsed triples; no dictionary, no statistics.

    The single machine's store in what it holds and in its reads for each order. Its work on
    one core isn't kept, as no input beyond one core's would ever be loaded: the raw data is
    parsed once by all tasks, and an order is written as sorted files of disjoint, ascending
    ranges of keys, which follow one another like the parts of one sorted file.
    """
    enc = materialise(_hashed(triples(spark, sf_dir)).distinct(), "central-encoded")
    n = enc.count()
    regions = max(4, min(100_000, -(-n // region_rows)))
    chosen = F.pmod(F.xxhash64("s", "p", "o"), F.lit(SAMPLE_BUCKETS)) < buckets_for(n, regions * keys)
    sample = materialise(enc.filter(chosen), "central-sample")
    out = {perm: fresh(spark, "central-" + perm) for perm in PERMS}

    def order(perm: str) -> None:
        cuts = split_points(permute(sample, perm), KEY, regions)
        write_sorted(permute(enc, perm), KEY, cuts, out[perm], "snappy")

    with ThreadPoolExecutor(2) as pool:
        list(pool.map(order, PERMS))
    return out


def import_engine(spark: SparkSession, sf_dir: str, **options):
    """The engine's full load: two dictionaries, six orders, twelve statistics."""
    from ..store import TripleStore

    return TripleStore(spark, sf_dir, "u", **options).load()


def indexed_rows(spark: SparkSession, paths: dict[str, str]) -> DataFrame:
    """(perm, n): rows of each written order."""
    out = None
    for perm, path in paths.items():
        one = spark.read.schema("k1 long, k2 long, k3 long").parquet(path).agg(F.count(F.lit(1)).alias("n")).select(F.lit(perm).alias("perm"), "n")
        out = one if out is None else out.union(one)
    return out
