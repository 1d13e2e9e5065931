"""Corpus pipeline: quality classifier, near-duplicates, repeated passages, benchmark leaks, token ids."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from termgrain.llm import bpe, byte_cnn, decontam, simhash, substring
from termgrain.llm.queries import quality_model
from termgrain.llm.store import written


def keep_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the byte classifier rejects (score under 0.5) go; every other row stays unchanged."""
    return byte_cnn.keep_clean(docs, quality_model(spark, sf_dir))


def keep_one_of_each_group(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group of near-duplicates (fingerprints linked at two differing bits) the smallest doc_id stays."""
    return simhash.keep_one(docs)


def remove_repeats(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Words covered by a 20-word window that stands earlier too are taken out of the texts; every row stays."""
    return substring.without_repeats(docs)


def remove_benchmark_leaks(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold at least half of a benchmark item's windows, or a long run of them, go; with or without doc_id."""
    return decontam.without_leaks(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"), null_ids=True)


def encode_texts(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """doc_id, n_tokens, ids and round_trip of every document left."""
    return bpe.encode(docs)


STAGES = [
    ("quality_classifier", keep_quality),
    ("near_duplicates", keep_one_of_each_group),
    ("substring_dedup", remove_repeats),
    ("benchmark_decontamination", remove_benchmark_leaks),
    ("byte_bpe", encode_texts),
]

ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        docs = written(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
