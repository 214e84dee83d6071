"""Registered queries of the training-data operators, and their SQL where SQL can express them."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import charngram_language, conversation_collapse, cover_tree, disclosure, markov_secrets, minmax_dedup, quality_bands, soft_mixing, streaming_viterbi, token_frames

#: Shares of all tokens that the mixing query aims at.
WEIGHTS = {"high": 0.75, "low": 0.22, "toxic": 0.03}


def _tokenizer(name: str) -> str:
    """Place of a public tokenizer file."""
    from sixway import _tokenizer_assets

    return _tokenizer_assets.path(name)


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def op1_cover_tree(spark: SparkSession, sf_dir: str) -> DataFrame:
    vectors = cover_tree.integer_vectors(spark.read.parquet(f"{sf_dir}/embeddings.parquet"), "vec_id", "embedding", 64)
    return cover_tree.top_k(vectors, vectors.filter("vec_id % 20 = 0"))


def op2_compression_bands(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality_bands.quality_bands(documents(spark, sf_dir).select("doc_id", "text"))


def op3_snapshot_collapse(spark: SparkSession, sf_dir: str) -> DataFrame:
    return conversation_collapse.collapse(spark.read.parquet(f"{sf_dir}/conversations.parquet"))


def op4_token_frames(spark: SparkSession, sf_dir: str) -> DataFrame:
    files = token_frames.write_token_files(documents(spark, sf_dir).select("doc_id", "text"), _tokenizer("byte_bpe_50k.json"), end_id=2)
    return token_frames.read_token_files(spark, files)


def held_out(doc_id) -> F.Column:
    return F.crc32(doc_id.cast("string")) % 4 == 2


def op5_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    model = charngram_language.train(docs.select("doc_id", "text", "lang").filter(~held_out(F.col("doc_id"))))
    found = charngram_language.predict(docs.select("doc_id", "text"), model)
    return found.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "lang_pred", "score")


def op6_markov_secrets(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir).select("doc_id", "text")
    found = markov_secrets.find_secrets(docs, markov_secrets.train(docs))
    return found.select("row.doc_id", "n_assign", "n_access", "n_hex", F.sha2(markov_secrets.joined(F.col("base")), 256).alias("base_sha256"), markov_secrets.joined(F.col("spans")).alias("spans"))


def op7_soft_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return soft_mixing.document_rates(documents(spark, sf_dir).select("doc_id", "text"), spark.read.parquet(f"{sf_dir}/labels.parquet"), WEIGHTS)


def op8_streaming_viterbi(spark: SparkSession, sf_dir: str) -> DataFrame:
    return streaming_viterbi.encode_documents(documents(spark, sf_dir).select("doc_id", "text"), _tokenizer("piece_bpe_32k.model"))


def op9_minmax_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return minmax_dedup.near_duplicates(documents(spark, sf_dir).select("doc_id", "text"))


def op10_disclosure(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir).select("doc_id", "text")
    found = disclosure.sanitise(docs, disclosure.disclosing_terms(docs), with_text=False)
    return found.select("doc_id", "n_email", "n_ip", "n_card", "n_phone", F.sha2("base", 256).alias("base_sha256"), "spans")


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {f.__name__: f for f in (op1_cover_tree, op2_compression_bands, op3_snapshot_collapse, op4_token_frames, op5_language, op6_markov_secrets, op7_soft_mixing, op8_streaming_viterbi, op9_minmax_dedup, op10_disclosure)}


def oracle_sql() -> dict[str, str]:
    from .oracles import ORACLES

    return dict(ORACLES)
