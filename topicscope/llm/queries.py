"""Queries of the training-data operators over whole tables, and their SQL where there is any."""

from __future__ import annotations

from collections.abc import Callable

from topicscope import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession

from . import exact_dedup, fingerprints, langid, link_trust, lm_scoring, mixing, ngram_join, packing, sharding, token_counts
from .common import table


def tokenizer_files() -> dict[str, str]:
    """The vocabulary of the packing query: the library's file and the same vocabulary as ranks."""
    return {"path": _tokenizer_assets.path("byte_bpe_50k.json"), "fast_path": _tokenizer_assets.path("byte_bpe_50k.tiktoken"), "pattern": _tokenizer_assets.PATTERN}


def op1_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(table(spark, sf_dir, "documents", "doc_id", "text"), **tokenizer_files())


def op2_link_trust(spark: SparkSession, sf_dir: str) -> DataFrame:
    return link_trust.judge_urls(table(spark, sf_dir, "pages", "page_id", "url", "html"))


def op3_ngram_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ngram_join.similar_documents(table(spark, sf_dir, "documents", "doc_id", "text"))


def op4_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sharding.shards(table(spark, sf_dir, "documents", "doc_id", "text", "lang"))


def op5_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact_dedup.exact_duplicates(table(spark, sf_dir, "documents", "doc_id", "text"))


def op6_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_counts.token_counts(table(spark, sf_dir, "documents", "doc_id", "text"), _tokenizer_assets.path("piece_bpe_32k.model"))


def op7_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    return fingerprints.fingerprints(table(spark, sf_dir, "documents", "doc_id", "text"))


def op8_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    return langid.language_of_documents(table(spark, sf_dir, "documents", "doc_id", "text", "lang"))


def op9_lm_scoring(spark: SparkSession, sf_dir: str) -> DataFrame:
    return lm_scoring.score_documents(table(spark, sf_dir, "documents", "doc_id", "text"))


def op10_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mix(table(spark, sf_dir, "documents", "doc_id", "text", "source"))


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_packing": op1_packing,
    "op2_link_trust": op2_link_trust,
    "op3_ngram_join": op3_ngram_join,
    "op4_sharding": op4_sharding,
    "op5_exact_dedup": op5_exact_dedup,
    "op6_token_counts": op6_token_counts,
    "op7_fingerprints": op7_fingerprints,
    "op8_language_id": op8_language_id,
    "op9_lm_scoring": op9_lm_scoring,
    "op10_mixing": op10_mixing,
}
ORACLE_SQL: dict[str, str] = {"op2_link_trust": link_trust.ORACLE, "op5_exact_dedup": exact_dedup.ORACLE}
