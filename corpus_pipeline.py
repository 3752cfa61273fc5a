"""A training corpus from ``documents``: stages of the ``proxwatch.llm`` operators, each written and read again.

Each stage takes (spark, docs, sf_dir) and works on all that its predecessor kept. All but the last return
the columns of ``documents``; the last returns the placement of every token piece.
"""

from __future__ import annotations

import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession

from proxwatch.llm import line_dedup, mixing, ngram_join, packing, quality_rules
from proxwatch.llm.common import discard, settle


def reject_low_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that fail a rule of the default policy go."""
    return quality_rules.apply_policy(docs)


def drop_repeated_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Lines of five words or more that resemble an earlier line (Jaccard 0.8 over words) go from the texts."""
    return line_dedup.drop_lines(docs)


def keep_one_of_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of documents that link at Jaccard 0.8 over five-word shingles, directly or through others, one stays."""
    return ngram_join.keep_one(docs)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, laid out in the order of the mixture's schedule."""
    return mixing.in_order(mixing.mix(docs))


def pack_sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token pieces of every document and their places in sequences of at most 2048 tokens; equal lengths take them in the mixture's order."""
    return packing.pack(docs, _tokenizer_assets.path("word_bpe_49k.json"), in_order=True)


STAGES = [
    ("quality rules", reject_low_quality),
    ("line dedup", drop_repeated_lines),
    ("n-gram Jaccard join", keep_one_of_near_copies),
    ("mixing sources", mix_sources),
    ("best-fit packing", pack_sequences),
]
#: Set similarity, schedules and tokens are beyond SQL here: tests/llm/test_contracts.py holds run() against a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over ``documents``; each result is written as Parquet and reread as the next stage's docs."""
    docs = first = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for _, stage in STAGES[:-1]:
        before, docs = docs, settle(stage(spark, docs, sf_dir))
        if before is not first:
            discard(before)
    return STAGES[-1][1](spark, docs, sf_dir)
