"""The registered queries of the training-data operators, with their DuckDB oracles."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

import _tokenizer_assets

from . import chroma, language_id, licenses, line_dedup, mixing, ngram_join, packing, pii, quality_rules, url_rules

#: The key of the registered query only, whose results are to be the same in every run: callers bring their own.
SAMPLE_KEY = b"key of the registered query"
TOKENIZER = _tokenizer_assets.path("word_bpe_49k.json")


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Predicted language of every document."""
    return language_id.identify(_table(spark, sf_dir, "documents"))


def op2_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Measurements, base verdict and policy verdict of every document."""
    return quality_rules.judge(_table(spark, sf_dir, "documents"))


def op3_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document's pieces with their sequence and offset."""
    return packing.pack(_table(spark, sf_dir, "documents"), TOKENIZER)


def op4_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Lines of every document that an earlier line equals (as a word set) or resembles."""
    return line_dedup.digest(_table(spark, sf_dir, "documents"))


def op5_url_filters(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Explicit and mined verdict of every page's url."""
    return url_rules.judge(_table(spark, sf_dir, "pages"), _table(spark, sf_dir, "labels"))


def op6_ngram_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Shingle counts and link components at Jaccard 0.9 over three-word shingles."""
    return ngram_join.join(_table(spark, sf_dir, "documents"), width=3, percent=90)


def op7_pii_surrogates(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document's text with surrogates for personal data and secrets."""
    return pii.replace(_table(spark, sf_dir, "documents"), SAMPLE_KEY)


def op8_license_scans(spark: SparkSession, sf_dir: str) -> DataFrame:
    """License notices of every document."""
    return licenses.find(_table(spark, sf_dir, "documents"))


def op9_mixing_weights(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document's slot in the mixture and its place in the slot's block."""
    return mixing.mix(_table(spark, sf_dir, "documents").select("doc_id", "source"))


def op10_chroma_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every vector played as a melody: its fingerprint class and its best alignment with a query (ids divisible by 100)."""
    return chroma.search_vectors(_table(spark, sf_dir, "embeddings"))


QUERIES = {
    "op1_language_id": op1_language_id,
    "op2_quality_rules": op2_quality_rules,
    "op3_best_fit_packing": op3_best_fit_packing,
    "op4_line_dedup": op4_line_dedup,
    "op5_url_filters": op5_url_filters,
    "op6_ngram_jaccard_join": op6_ngram_jaccard_join,
    "op7_pii_surrogates": op7_pii_surrogates,
    "op8_license_scans": op8_license_scans,
    "op9_mixing_weights": op9_mixing_weights,
    "op10_chroma_fingerprints": op10_chroma_fingerprints,
}
ORACLES = {
    "op2_quality_rules": quality_rules.ORACLE,
}
