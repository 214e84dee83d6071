"""MinHash near-duplicates by min-max hashing, confirmed on full shingle sets.

Every hash permutation gives two signature values, its minimum and its maximum
over the document's shingles, so a signature of 2P values costs P evaluations.
Bands of the signature are bucket keys. The work then goes in rounds:

1. documents with equal shingle sets are one class (its smallest id stands for it);
2. class representatives that share a bucket are tied to the bucket's smallest id
   and to their predecessor; ties are confirmed on the full sets and contracted;
3. buckets that still hold several components are compared across components only:
   small buckets by a join, large ones in blocks of bounded size; what the sketches
   can't rule out is confirmed on the full sets again.

Neither a set that very many rows share nor a bucket of very many sets goes to one task:
the largest ones are broadcast by their key, and large buckets are dealt to parts by hash.

Two sketches rule pairs out. A parity bitmap (every shingle flips one bit) bounds the
symmetric difference of two sets from below, without error. The signature's agreement
estimates the similarity; its cut of 0.70 lies 6.6 standard deviations below the
threshold. So a group of m copies gives O(m) rows, and no link between different texts
is given up: with the default 126 permutations, 42 bands of 6 rows, a pair exactly at
the threshold of 0.85 is missed by all bands with probability 2e-9.

Defined results: null or empty texts have no shingles and stand alone; a text
shorter than the shingle is one shingle; repeated rows with equal ids get equal
results; a row without id can't stand for a group and isn't kept, with its group's
component if it has one with an id, else none; other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.window import Window

from .components import components, joined_further
from .shared import attach, drop, stage
from .textbytes import mix, shingle_sets, sliced_words


@dataclass(frozen=True)
class MinMax:
    """Parameters; links have ``100 * intersection >= percent * union``."""

    shingle: int = 5
    percent: int = 85
    bands: int = 42
    rows: int = 6
    seed: int = 9
    small: int = 64
    block: int = 2048
    part: int = 65536
    slack: float = 0.15
    parity_bits: int = 2048

    @property
    def permutations(self) -> int:
        return self.bands * self.rows // 2

    def family(self) -> tuple[np.ndarray, np.ndarray]:
        rng = np.random.Generator(np.random.PCG64(self.seed))
        return rng.integers(0, 2**32, self.permutations, dtype=np.uint32), rng.integers(0, 2**31, self.permutations, dtype=np.uint32) * np.uint32(2) + np.uint32(1)


def signature(shingles: np.ndarray, family: tuple[np.ndarray, np.ndarray]) -> np.ndarray:
    """Minimum and maximum of each permutation, as 2P values of 32 bits."""
    shift, scale = family
    low = np.full(len(shift), 0xFFFFFFFF, np.uint32)
    high = np.zeros(len(shift), np.uint32)
    short = (shingles >> np.uint64(32)).astype(np.uint32)
    for i in range(0, len(short), 1024):
        values = (short[None, i : i + 1024] ^ shift[:, None]) * scale[:, None]
        np.minimum(low, values.min(axis=1), out=low)
        np.maximum(high, values.max(axis=1), out=high)
    return np.stack((low, high), axis=1).ravel()


def band_keys(sig: np.ndarray, how: MinMax) -> np.ndarray:
    """One 64-bit bucket key for each band; the band's number is part of the key."""
    parts = sig.reshape(how.bands, how.rows).astype(np.uint64)
    key = np.arange(1, how.bands + 1, dtype=np.uint64) * np.uint64(0xD6E8FEB86659FD93)
    for j in range(how.rows):
        key = mix(key ^ parts[:, j] * np.uint64(0x9E3779B97F4A7C15))
    return key.view(np.int64)


def parity(shingles: np.ndarray, bits: int) -> np.ndarray:
    """Bitmap in which every shingle flips one bit, packed to bytes."""
    return np.packbits(np.bincount((shingles & np.uint64(bits - 1)).astype(np.int64), minlength=bits) & 1)


def possible(a: np.ndarray, b: np.ndarray, na: np.ndarray, nb: np.ndarray, how: MinMax) -> np.ndarray:
    """Which pairs of sketches (parity bytes, then 8-bit signature) may reach the threshold.

    Bits that differ are at most the symmetric difference, which a linked pair keeps
    within (100 - percent) / (100 + percent) of the sum of both sizes.
    """
    cut = how.parity_bits // 8
    differ = np.bitwise_count(a[..., :cut] ^ b[..., :cut]).sum(axis=-1, dtype=np.int64)
    ok = (100 + how.percent) * differ <= (100 - how.percent) * (na + nb)
    if ok.any():
        equal = (np.broadcast_to(a, b.shape)[ok, cut:] == b[ok, cut:]).mean(axis=-1)
        ok[ok] = (equal - 1 / 256) / (1 - 1 / 256) >= how.percent / 100 - how.slack
    return ok


def sketches(docs: DataFrame, how: MinMax) -> DataFrame:
    """doc_id, n_shingles, set_hi, set_lo (identity of the set), sketch (parity, 8 bits a value), keys (bands)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        family = how.family()
        for batch in batches:
            ids = batch.column(0)
            for first, words in sliced_words(batch.column(1), fold_case=True):
                sizes, his, los, sigs, keys = [], [], [], [], []
                for d, s in enumerate(shingle_sets(words, how.shingle)):
                    sizes.append(len(s))
                    if len(s):
                        his.append(np.add.reduce(s).view(np.int64))
                        los.append(np.add.reduce(mix(s ^ np.uint64(0xA0761D6478BD642F))).view(np.int64))
                        sig = signature(s, family)
                        sigs.append(parity(s, how.parity_bits).tobytes() + (sig >> np.uint32(7)).astype(np.uint8).tobytes())
                        keys.append(band_keys(sig, how))
                    else:
                        his.append(0)
                        los.append(0)
                        sigs.append(b"")
                        keys.append(np.zeros(0, np.int64))
                yield pa.RecordBatch.from_arrays(
                    [ids.slice(first, len(sizes)), pa.array(sizes, pa.int64()), pa.array(his, pa.int64()), pa.array(los, pa.int64()), pa.array(sigs, pa.binary()), pa.array(keys, pa.list_(pa.int64()))],
                    names=["doc_id", "n_shingles", "set_hi", "set_lo", "sketch", "keys"],
                )

    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(run, "doc_id long, n_shingles long, set_hi long, set_lo long, sketch binary, keys array<long>")


def full_sets(docs: DataFrame, how: MinMax) -> DataFrame:
    """doc_id and its whole sorted shingle set as packed 64-bit values."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for first, words in sliced_words(batch.column(1), fold_case=True):
                sets = [s.tobytes() for s in shingle_sets(words, how.shingle)]
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(first, len(sets)), pa.array(sets, pa.binary())], names=["doc_id", "shingles"])

    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(run, "doc_id long, shingles binary")


def confirm(pairs: DataFrame, docs: DataFrame, how: MinMax) -> DataFrame:
    """Those of ``pairs`` (a, b) whose full sets reach the threshold."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            keep = []
            for x, y in zip(batch.column(2), batch.column(3)):
                p, q = np.frombuffer(x.as_buffer(), np.uint64), np.frombuffer(y.as_buffer(), np.uint64)
                if len(p) > len(q):
                    p, q = q, p
                if 100 * len(p) < how.percent * len(q):
                    keep.append(False)
                    continue
                at = np.minimum(np.searchsorted(q, p), len(q) - 1)
                both = int((q[at] == p).sum())
                keep.append(100 * both >= how.percent * (len(p) + len(q) - both))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1)], names=["a", "b"]).filter(pa.array(keep, pa.bool_()))

    wanted = pairs.select(F.col("a").alias("doc_id")).union(pairs.select("b")).distinct()
    sets = full_sets(docs.select("doc_id", "text").join(wanted, "doc_id", "left_semi"), how).dropDuplicates(["doc_id"])
    whole = pairs.join(sets.select(F.col("doc_id").alias("a"), F.col("shingles").alias("p")), "a").join(sets.select(F.col("doc_id").alias("b"), F.col("shingles").alias("q")), "b")
    return whole.select("a", "b", "p", "q").mapInArrow(run, "a long, b long")


def _likely(pairs: DataFrame, how: MinMax) -> DataFrame:
    """Pairs that sizes and sketches don't rule out; columns a, b, na, nb, sa, sb in, a, b out."""

    @F.pandas_udf(T.BooleanType())
    def close(sa: pd.Series, sb: pd.Series, na: pd.Series, nb: pd.Series) -> pd.Series:
        if not len(sa):
            return pd.Series([], dtype=bool)
        left, right = (np.frombuffer(b"".join(s), np.uint8).reshape(len(s), -1) for s in (sa, sb))
        return pd.Series(possible(left, right, na.to_numpy(), nb.to_numpy(), how))

    return pairs.filter(f"100 * least(na, nb) >= {how.percent} * greatest(na, nb)").filter(close("sa", "sb", "na", "nb")).select("a", "b")


def _small_cross(open_buckets: DataFrame, how: MinMax) -> DataFrame:
    """Pairs across components in buckets of at most ``small`` members: at most that many for each row."""
    side = lambda n: open_buckets.select("bucket", F.col("rep").alias(n), F.col("component").alias("c" + n), F.col("n_shingles").alias("n" + n))
    return side("a").join(side("b"), "bucket").filter(f"a < b and ca != cb and 100 * least(na, nb) >= {how.percent} * greatest(na, nb)").select("a", "b").distinct()


def _block_cross(open_buckets: DataFrame, how: MinMax) -> DataFrame:
    """Possible pairs across components in larger buckets, block of members against block of members.

    Blocks grow with the bucket up to ``block`` members, so a row is sent to fewer partners.
    """
    size = F.greatest(F.lit(how.block // 8), F.least(F.lit(how.block), F.floor(F.col("n") / 16)))
    last = F.ceil(F.col("n") / size).cast("int") - 1
    own = F.pmod(F.xxhash64("rep"), last + 1).cast("int")
    dealt = open_buckets.withColumn("other", F.explode(F.sequence(F.lit(0), last))).select(
        "bucket", F.least(own, "other").alias("x"), F.greatest(own, "other").alias("y"), own.alias("own"), "rep", "component", "n_shingles", "sketch"
    )

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        found = [np.zeros((0, 2), np.int64)]
        left, right = pdf[pdf.own == pdf["x"].iloc[0]], pdf[pdf.own == pdf["y"].iloc[0]]
        if len(left) and len(right):
            p, q = (np.frombuffer(b"".join(s.sketch), np.uint8).reshape(len(s), -1) for s in (left, right))
            (np_, nq), (cp, cq), (rp, rq) = ([s[c].to_numpy() for s in (left, right)] for c in ("n_shingles", "component", "rep"))
            for i in range(len(left)):
                at = np.flatnonzero((cq != cp[i]) & (100 * np.minimum(nq, np_[i]) >= how.percent * np.maximum(nq, np_[i])))
                if len(at):
                    at = at[possible(p[i][None, :], q[at], np_[i], nq[at], how)]
                    found.append(np.stack((np.minimum(rp[i], rq[at]), np.maximum(rp[i], rq[at])), axis=1))
        pairs = np.unique(np.concatenate(found), axis=0)
        return pd.DataFrame({"a": pairs[:, 0], "b": pairs[:, 1]}).astype("int64")

    return dealt.groupBy("bucket", "x", "y").applyInPandas(run, "a long, b long").distinct()


def near_duplicates(docs: DataFrame, how: MinMax = MinMax()) -> DataFrame:
    """doc_id, n_shingles, component_id and kept for every row of ``docs`` (doc_id, text)."""
    spark: SparkSession = docs.sparkSession
    table = stage(spark, sketches(docs, how), "sketches")
    identity = ["set_hi", "set_lo", "n_shingles"]
    classes = stage(spark, table.filter("n_shingles > 0").groupBy(*identity).agg(F.min("doc_id").alias("rep"), F.count(F.lit(1)).alias("copies")), "classes")
    reps = table.filter("n_shingles > 0").join(classes.select(F.col("rep").alias("doc_id")), "doc_id", "left_semi").dropDuplicates(["doc_id"])
    slim = reps.select(F.col("doc_id").alias("rep"), "n_shingles", "sketch")

    keyed = reps.select(F.col("doc_id").alias("rep"), F.explode("keys").alias("bucket"))
    sizes = stage(spark, keyed.groupBy("bucket").agg(F.count(F.lit(1)).alias("n"), F.min("rep").alias("leader")).filter("n > 1"), "sizes")
    members = attach(keyed, sizes, ["bucket"], "n").filter("n > 1").withColumn("part", F.pmod(F.xxhash64("rep", F.lit(2)), F.ceil(F.col("n") / how.part)))
    near_by = Window.partitionBy("bucket", "part").orderBy("rep")
    shared = stage(spark, members.select("bucket", "rep", "n", "leader", F.lag("rep").over(near_by).alias("before")), "buckets")

    def with_sketches(pairs: DataFrame) -> DataFrame:
        left = slim.select(F.col("rep").alias("a"), F.col("n_shingles").alias("na"), F.col("sketch").alias("sa"))
        right = slim.select(F.col("rep").alias("b"), F.col("n_shingles").alias("nb"), F.col("sketch").alias("sb"))
        return pairs.join(left, "a").join(right, "b")

    ties = shared.filter("rep > leader").select(F.explode(F.array_distinct(F.array("leader", F.coalesce("before", "leader")))).alias("a"), F.col("rep").alias("b")).distinct()
    near = stage(spark, _likely(with_sketches(ties), how), "likely")
    links = stage(spark, confirm(near, docs, how), "links")
    joined = stage(spark, components(spark, links), "joined")

    labelled = shared.join(joined.select(F.col("node").alias("rep"), "component"), "rep", "left").withColumn("component", F.coalesce("component", "rep"))
    labelled = stage(spark, labelled, "labelled")
    mixed = stage(spark, labelled.groupBy("bucket").agg(F.min("component").alias("lo"), F.max("component").alias("hi"), F.count(F.lit(1)).alias("size")).filter("lo < hi").select("bucket", "size"), "mixed")
    opened = stage(spark, attach(labelled, mixed, ["bucket"], "size").filter("size is not null").drop("size"), "open")
    few = _likely(with_sketches(_small_cross(opened.filter(F.col("n") <= how.small).join(slim.drop("sketch"), "rep"), how)), how)
    many = _block_cross(opened.filter(F.col("n") > how.small).join(slim, "rep"), how)
    rest = stage(spark, few.union(many).distinct().join(near, ["a", "b"], "left_anti"), "cross")
    more = stage(spark, confirm(rest, docs, how), "links")
    whole = stage(spark, joined_further(spark, joined, more), "components")

    # of the sets that several rows share, the largest are broadcast; a set of one row is its own representative
    named = stage(spark, classes.filter("copies > 1").join(whole.select(F.col("node").alias("rep"), "component"), "rep", "left").select(*identity, "copies", F.coalesce("component", "rep").alias("named")), "named")
    several = attach(table.select("doc_id", *identity), named, identity, "copies")
    alone = several.filter("copies is null").join(whole.select(F.col("node").alias("doc_id"), "component"), "doc_id", "left").select("doc_id", "n_shingles", F.coalesce("component", "doc_id").alias("component_id"))
    result = several.filter("copies is not null").select("doc_id", "n_shingles", F.col("named").alias("component_id")).union(alone)
    out = stage(spark, result.withColumn("kept", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(False))), "near")
    drop(spark, table, classes, sizes, shared, near, links, joined, labelled, mixed, opened, rest, more, whole, named)
    return out
