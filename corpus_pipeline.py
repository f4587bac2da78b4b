"""Corpus preparation: five operators, one after another, over ``documents``.

Every stage takes (spark, docs, sf_dir) and works on all rows that the stage
before it kept; ``docs`` is what that stage wrote as Parquet.
"""

from __future__ import annotations

from prefixcube import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession

from prefixcube.llm import bpe, dartminhash, decontam, pii, rules
from prefixcube.llm.common import load, prepare, staged


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the risk-controlled rules reject go."""
    return rules.keep_good(docs, load(spark, sf_dir, "labels"))


def near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each class of near copies stays."""
    prepare(spark)
    return dartminhash.one_of_each(docs)


def decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold a benchmark item go."""
    return decontam.without_items(docs, load(spark, sf_dir, "benchmark"))


def private(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Personal data is replaced by its kind."""
    prepare(spark)
    return pii.redacted(docs)


def tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Every text's token ids, with the check that they decode to it."""
    prepare(spark)
    return bpe.round_trip_digests(docs, _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN)


STAGES = [
    ("quality rules", quality),
    ("MinHash near-dedup", near_copies),
    ("benchmark decontamination", decontamination),
    ("private data", private),
    ("byte-level BPE", tokens),
]

#: Model fits and similarity joins have no SQL form; tests/llm/ hold run() against a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = load(spark, sf_dir, "documents")
    for i, (_, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if i + 1 < len(STAGES):
            docs = staged(docs)
    return docs
