"""The stages of the corpus pipeline: each works on all that the one before it kept."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from readbins import runtime
from readbins.llm import decontaminate, minhash, mixing, quality, substring_index


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that fail the base rules or that the calibrated forest finds anomalous go."""
    return quality.clean_corpus(docs, runtime.table(spark, sf_dir, "labels"))


def near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The document of smallest id of each near-duplicate group stays."""
    return minhash.clean_corpus(docs)


def substring_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Words of windows that repeat anywhere go from the texts; texts without repeats stay byte for byte."""
    return substring_index.clean_corpus(docs)


def decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that leak a benchmark item go."""
    return decontaminate.clean_corpus(docs, runtime.table(spark, sf_dir, "benchmark"))


def mixing_weights(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The documents that the mix reads, with the number of epochs that read each."""
    return mixing.mixed_corpus(docs).withColumn("copies", F.col("copies").cast("long"))


STAGES = [
    ("quality rules", quality_rules),
    ("minhash near-dedup", near_dedup),
    ("substring dedup", substring_dedup),
    ("benchmark decontamination", decontamination),
    ("mixing sources to target weights", mixing_weights),
]
