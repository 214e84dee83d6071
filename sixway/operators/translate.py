"""Third and fourth stage: postings, block translations and encoded triples, with the joins they replace."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


#: Rows of a block that wait for one lookup.
LOOKUP_ROWS = 100_000


def label_postings(ids: DataFrame, block_labels: DataFrame) -> DataFrame:
    """(label, id, block_id), one row for each block that needs the label.

    Kept exploded: a frequent label's list of blocks grows with the input.
    """
    return block_labels.join(ids.select("label", "id"), "label").select("label", "id", "block_id")


def posting_lists(postings: DataFrame) -> DataFrame:
    """(label, id, n_blocks, blocks): the lists as text, for small inputs and reports."""
    return postings.groupBy("label", "id").agg(F.count(F.lit(1)).alias("n_blocks"), F.array_join(F.transform(F.sort_array(F.collect_list("block_id")), lambda b: b.cast("string")), ",").alias("blocks"))


def block_translation(postings: DataFrame) -> DataFrame:
    """(block_id, label, id): every block's own small dictionary, laid out block by block."""
    return postings.select("block_id", "label", "id").repartition("block_id").sortWithinPartitions("block_id", "label")


def crowded_blocks(block_counts: DataFrame, most: int = 4_000_000) -> DataFrame:
    """(block_id, parts): blocks of more than ``most`` triples and the tasks to deal them to; at most one row for each ``most`` triples."""
    rows = block_counts.groupBy("block_id").agg((F.sum("n") / 3).cast("long").alias("rows"))
    return rows.filter(F.col("rows") > most).select("block_id", F.ceil(F.col("rows") / most).cast("int").alias("parts"))


def encode_triples(triples: DataFrame, translation: DataFrame, crowded: DataFrame | None = None, shapes: dict[int, list[tuple[int, str | None, int]]] | None = None) -> DataFrame:
    """(s, p, o) as ids: triples and their block's dictionary meet in one exchange, and one lookup serves all columns.

    Both are dealt out by block, dictionary rows first, so a task holds one block's dictionary
    and streams the block's triples past it. The most frequent label weighs no more than any
    other; a block with very many triples is dealt to several tasks (``crowded``). With
    ``shapes`` a row holds all facts of a table's row (``mapping.wide_triples``), so each of
    its labels is moved and looked up once, not once for each triple.
    """
    wide = shapes is not None
    names = [c for c in triples.columns if c not in ("block_id", "kind")] if wide else ["s", "p", "o"]
    facts = shapes if wide else {0: [(0, None, 2)]}
    rows = triples.select("block_id", F.lit(1).alias("side"), F.col("kind") if wide else F.lit(0).alias("kind"), *names, F.lit(None).cast("long").alias("id"))
    words = translation.select("block_id", F.lit(0).alias("side"), F.lit(0).alias("kind"), F.col("label").alias(names[0]), *(F.lit(None).cast("string").alias(c) for c in names[1:]), "id")
    if crowded is None:
        rows, words = (x.withColumn("part", F.lit(0)) for x in (rows, words))
    else:
        rows = rows.join(F.broadcast(crowded), "block_id", "left").withColumn("part", F.coalesce(F.pmod(F.xxhash64(*names), F.col("parts")), F.lit(0)).cast("int")).drop("parts")
        words = words.join(F.broadcast(crowded), "block_id", "left").withColumn("part", F.explode(F.sequence(F.lit(0), F.coalesce("parts", F.lit(1)) - 1))).drop("parts")

    def encoded(cuts: list[pa.RecordBatch], shape: list[tuple[int, str | None, int]], labels: pa.Array, ids: pa.Array) -> Iterator[pa.RecordBatch]:
        n = sum(len(cut) for cut in cuts)
        used = sorted({i for s, p, o in shape for i in (s, o, *([1] if p is None else []))})
        fixed = [p for _, p, _ in shape if p is not None]
        # a lookup hashes the block's dictionary anew: one for all columns of many rows
        every = pa.concat_arrays([*(cut.column(names[i]) for i in used for cut in cuts), pa.array(fixed, labels.type)])
        found = pc.take(ids, pc.index_in(every, value_set=labels))
        column = {i: found.slice(k * n, n) for k, i in enumerate(used)}
        constant = dict(zip(fixed, found.slice(len(used) * n).to_pylist()))
        for s, p, o in shape:
            got = [column[s], column[1] if p is None else pa.repeat(pa.scalar(constant[p], pa.int64()), n), column[o]]
            there = pc.and_(got[0].is_valid(), got[2].is_valid())
            yield pa.RecordBatch.from_arrays([x.filter(there) for x in got], names=["s", "p", "o"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, labels, ids, waiting, n, of = None, [], [], [], 0, None
        for batch in batches:
            block, side, part, kind = (batch.column(c).to_numpy() for c in ("block_id", "side", "part", "kind"))
            edge = np.flatnonzero((np.diff(block) != 0) | (np.diff(side) != 0) | (np.diff(part) != 0) | (np.diff(kind) != 0)) + 1
            for i, j in zip([0, *edge], [*edge, len(block)]):
                if i == j:
                    continue
                cut = batch.slice(i, j - i)
                if waiting and ((block[i], part[i]) != now or kind[i] != of or n >= LOOKUP_ROWS):
                    yield from encoded(waiting, facts[int(of)], labels[0], ids[0])
                    waiting, n = [], 0
                if (block[i], part[i]) != now:
                    now, labels, ids = (block[i], part[i]), [], []
                if side[i] == 0:
                    labels.append(cut.column(names[0]))
                    ids.append(cut.column("id"))
                    continue
                if len(labels) > 1:
                    labels, ids = [pa.concat_arrays(labels)], [pa.concat_arrays(ids)]
                waiting.append(cut)
                n, of = n + j - i, kind[i]
        if waiting:
            yield from encoded(waiting, facts[int(of)], labels[0], ids[0])

    together = rows.unionByName(words).repartition("block_id", "part").sortWithinPartitions("block_id", "part", "side", "kind")
    return together.mapInArrow(run, "s long, p long, o long").distinct()


def encode_triples_grouped(triples: DataFrame, translation: DataFrame) -> DataFrame:
    """The same with one in-memory map for each block, in grouped Python."""

    def run(left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        known = pd.Series(right["id"].to_numpy(), index=right["label"])
        return pd.DataFrame({c: left[c].map(known).astype("int64") for c in ("s", "p", "o")}).drop_duplicates()

    return triples.groupBy("block_id").cogroup(translation.groupBy("block_id")).applyInPandas(run, "s long, p long, o long").distinct()


def encode_triples_naive(triples: DataFrame, ids: DataFrame) -> DataFrame:
    """The same by three joins on labels: every triple is shuffled three times, frequent predicates to one task."""
    out = triples.select("s", "p", "o").distinct()
    for c in ("s", "p", "o"):
        out = out.join(ids.select(F.col("label").alias(c), F.col("id").alias(f"{c}_id")), c)
    return out.select(F.col("s_id").alias("s"), F.col("p_id").alias("p"), F.col("o_id").alias("o"))


def encode_triples_headtail(triples: DataFrame, ids: DataFrame, head: int = 10_000) -> DataFrame:
    """The same with the dictionary's head broadcast and only the tail shuffled.

    Low ids are the frequent labels, so ``head`` bounds the broadcast and takes away the hot keys.
    """
    top = F.broadcast(ids.filter(F.col("id") < head))
    tail = ids.filter(F.col("id") >= head)
    out = triples.select("s", "p", "o").distinct()
    for c in ("s", "p", "o"):
        out = out.join(top.select(F.col("label").alias(c), F.col("id").alias("h")), c, "left")
        known = out.filter("h is not null")
        rest = out.filter("h is null").drop("h").join(tail.select(F.col("label").alias(c), F.col("id").alias("h")), c)
        out = known.unionByName(rest).withColumn(f"{c}_id", F.col("h")).drop("h", c)
    return out.select(F.col("s_id").alias("s"), F.col("p_id").alias("p"), F.col("o_id").alias("o"))
