"""The registered queries of this subpackage, each over its whole table."""

from __future__ import annotations

from collections.abc import Callable

from prefixcube import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession

from . import bpe, chat, compression, dartminhash, decontam, langid, lm, pii, rules, substring
from .common import load

Query = Callable[[SparkSession, str], DataFrame]


def op1_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bpe.round_trip_digests(load(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN)


def op2_skip_chain_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pii.private_data(load(spark, sf_dir, "documents"))


def op3_prefix_target_chat(spark: SparkSession, sf_dir: str) -> DataFrame:
    return chat.chat_digests(load(spark, sf_dir, "conversations"))


def op4_dart_minhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return dartminhash.near_copies(load(spark, sf_dir, "documents"))


def op5_language_mixture(spark: SparkSession, sf_dir: str) -> DataFrame:
    return langid.language_predictions(load(spark, sf_dir, "documents"))


def op6_bloom_language_model(spark: SparkSession, sf_dir: str) -> DataFrame:
    return lm.corpus_scores(load(spark, sf_dir, "documents"))


def op7_compression_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    return compression.quality_scores(load(spark, sf_dir, "documents"), load(spark, sf_dir, "labels"))


def op8_doubling_substrings(spark: SparkSession, sf_dir: str) -> DataFrame:
    return substring.kept_digests(load(spark, sf_dir, "documents"))


def op9_pigeonhole_edits(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontam.matches(load(spark, sf_dir, "documents"), load(spark, sf_dir, "benchmark"))


def op10_risk_controlled_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return rules.quality_verdicts(load(spark, sf_dir, "documents"), load(spark, sf_dir, "labels"))


def queries() -> dict[str, Query]:
    found: list[Query] = [
        op1_byte_bpe,
        op2_skip_chain_pii,
        op3_prefix_target_chat,
        op4_dart_minhash,
        op5_language_mixture,
        op6_bloom_language_model,
        op7_compression_quality,
        op8_doubling_substrings,
        op9_pigeonhole_edits,
        op10_risk_controlled_rules,
    ]
    return {f.__name__: f for f in found}


#: None of the ten is expressible in SQL as a whole; tests/llm holds each against brute force.
ORACLE_SQL: dict[str, str] = {}


def oracle_sql() -> dict[str, str]:
    return dict(ORACLE_SQL)
