"""Chat formatting: cumulative snapshots collapse to their longest conversation.

Chat logs often hold a conversation once for each turn, every time from its start. The
rolling hash of a prefix is the sum of its turns' hashes, each salted with its position,
so it is a running sum: cheap, and the same wherever a conversation is stored. A
conversation whose whole hash is a proper prefix of another one goes, found by an
anti-join; equal conversations leave their smallest id. The rest is rendered.

Turns are numbered by chunks of turn numbers first, so a conversation with very many
turns is spread over tasks; keys that very many conversations share, such as a common
first turn, are made one row before any join.

Defined results: rows without conversation id take no part; turns go by number, nulls
first, then role and text; a turn that is repeated in full counts once; a null role or
text is empty; other columns are ignored; an empty table gives an empty result.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

#: Sums stay below 2**63 for over two million turns.
BITS = 42


def _salted(position: Column, seed: int) -> Column:
    return F.xxhash64(F.lit(seed), position, F.col("role"), F.col("text")).bitwiseAND(F.lit((1 << BITS) - 1))


def numbered(turns: DataFrame, chunk: int = 1024) -> DataFrame:
    """(conv_id, pos, role, text) with positions from 1 inside every conversation."""
    rows = turns.filter("conv_id is not null").select(
        F.col("conv_id").cast("long").alias("conv_id"), F.col("turn").cast("long").alias("turn"), F.coalesce("role", F.lit("")).alias("role"), F.coalesce("text", F.lit("")).alias("text")
    ).distinct().withColumn("chunk", F.coalesce(F.floor(F.col("turn") / chunk), F.lit(-(1 << 62))))
    sizes = rows.groupBy("conv_id", "chunk").agg(F.count(F.lit(1)).alias("n"))
    before = sizes.withColumn("before", F.coalesce(F.sum("n").over(Window.partitionBy("conv_id").orderBy("chunk").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))).drop("n")
    inside = F.row_number().over(Window.partitionBy("conv_id", "chunk").orderBy(F.col("turn").asc_nulls_first(), "role", "text"))
    return rows.withColumn("inside", inside).join(before, ["conv_id", "chunk"]).select("conv_id", "chunk", (F.col("before") + F.col("inside")).alias("pos"), "role", "text")


def prefix_hashes(turns: DataFrame) -> DataFrame:
    """(conv_id, pos, n_turns, h1, h2): rolling hashes of every prefix of every conversation."""
    hashed = turns.select("conv_id", "chunk", "pos", _salted(F.col("pos"), 1).alias("a"), _salted(F.col("pos"), 2).alias("b"))
    inner = Window.partitionBy("conv_id", "chunk").orderBy("pos").rowsBetween(Window.unboundedPreceding, 0)
    sums = hashed.groupBy("conv_id", "chunk").agg(F.sum("a").alias("sa"), F.sum("b").alias("sb"), F.max("pos").alias("last"))
    prior = Window.partitionBy("conv_id").orderBy("chunk").rowsBetween(Window.unboundedPreceding, -1)
    whole = Window.partitionBy("conv_id")
    base = sums.select("conv_id", "chunk", F.coalesce(F.sum("sa").over(prior), F.lit(0)).alias("pa"), F.coalesce(F.sum("sb").over(prior), F.lit(0)).alias("pb"), F.max("last").over(whole).alias("n_turns"))
    return hashed.withColumns({"ra": F.sum("a").over(inner), "rb": F.sum("b").over(inner)}).join(base, ["conv_id", "chunk"]).select("conv_id", "pos", "n_turns", (F.col("pa") + F.col("ra")).alias("h1"), (F.col("pb") + F.col("rb")).alias("h2"))


def maximal(prefixes: DataFrame) -> DataFrame:
    """(conv_id, n_turns, n_equal): conversations that no longer one begins with, equal ones as their smallest id."""
    whole = prefixes.filter("pos = n_turns").groupBy("n_turns", "h1", "h2").agg(F.min("conv_id").alias("conv_id"), F.count(F.lit(1)).alias("n_equal"))
    proper = prefixes.filter("pos < n_turns").select(F.col("pos").alias("n_turns"), "h1", "h2").distinct()
    return whole.join(proper, ["n_turns", "h1", "h2"], "left_anti").select("conv_id", "n_turns", "n_equal")


def render(turns: DataFrame, kept: DataFrame) -> DataFrame:
    """(conv_id, n_turns, n_equal, rendered): kept conversations as one text, turn after turn."""
    body = F.concat(F.lit("<|"), F.col("role"), F.lit("|>\n"), F.col("text"), F.lit("\n"))
    lines = turns.join(kept, "conv_id").select("conv_id", "n_turns", "n_equal", F.struct("pos", body.alias("body")).alias("turn"))
    return lines.groupBy("conv_id", "n_turns", "n_equal").agg(F.array_join(F.transform(F.array_sort(F.collect_list("turn")), lambda t: t["body"]), "").alias("rendered"))


def collapse(conversations: DataFrame) -> DataFrame:
    """Maximal conversations of a table (conv_id, turn, role, text), rendered."""
    turns = numbered(conversations)
    return render(turns, maximal(prefix_hashes(turns)))
