"""From raw documents to token ids: five stages, each on all that the one before it kept.

Language identification rejects texts without a language, near-duplicates leave one
document of each group, secrets are masked in the text, documents that are more
likely toxic than anything else are mixed out by their fitted rates, and what remains is encoded.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from sixway.llm import charngram_language, markov_secrets, minmax_dedup, soft_mixing, streaming_viterbi
from sixway.llm.queries import _tokenizer, documents
from sixway.llm.shared import stage

#: The toxic share of tokens goes; the other domains keep their proportions and take its place.
MIX = {"toxic": 0.0}


def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose language can be told."""
    model = charngram_language.train(docs.select("doc_id", "text", "lang"))
    return charngram_language.reject_unknown(docs, model)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near-duplicates, the one of the smallest id.

    Rows without an id, and rows whose id stands for different texts, can't be told apart
    by it: they stand alone, so all of them stay and none stands for a group.
    """
    mark = F.xxhash64(F.coalesce("text", F.lit("")))
    clash = docs.filter("doc_id is not null").groupBy("doc_id").agg(F.min(mark).alias("lo"), F.max(mark).alias("hi")).filter("lo < hi").select("doc_id")
    clash = stage(spark, clash, "clashing")
    known = docs.join(clash, "doc_id", "left_anti").filter("doc_id is not null")
    kept = minmax_dedup.near_duplicates(known.select("doc_id", "text")).filter("kept").select("doc_id")
    one = known.join(kept, "doc_id", "left_semi").dropDuplicates(["doc_id"]).select(*docs.columns)
    alone = docs.join(clash, "doc_id", "left_semi").select(*docs.columns).union(docs.filter("doc_id is null"))
    return one.union(alone)


def secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, with every secret in their texts masked."""
    found = markov_secrets.find_secrets(docs, markov_secrets.train(docs))
    masked = found.select("row", F.size("spans").alias("n"), markov_secrets.redacted(F.col("row.text"), F.col("spans")).alias("masked"))
    anew = {"text": F.col("masked")}
    if "n_chars" in docs.columns:
        anew["n_chars"] = F.when(F.col("n") > 0, F.length("masked").cast("long")).otherwise(F.col("row.n_chars"))
    return masked.select(*(anew.get(c, F.col("row")[c]).alias(c) for c in docs.columns))


def mixing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents but those that the toxic domain leads and whose fitted rate is below one half."""
    return soft_mixing.mixed_out(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"), MIX)


def encoding(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Ids of every document."""
    return streaming_viterbi.encode_documents(docs.select("doc_id", "text"), _tokenizer("piece_bpe_32k.model"))


STAGES = [("language", language), ("near_duplicates", near_duplicates), ("secrets", secrets), ("mixing", mixing), ("encoding", encoding)]

#: Compression, hashing into sketches and a fitted model have no SQL twin; a brute-force version is in the tests.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over ``documents``; each result is written to shared storage and read back."""
    docs = documents(spark, sf_dir)
    for name, step in STAGES[:-1]:
        docs = stage(spark, step(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
