"""Corpus pipeline: quality rules, near-dedup, substring dedup, decontamination, mixing.

Each stage is ``function(spark, docs, sf_dir)``; its result is written as Parquet and read again as the docs of the next.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from readbins import runtime
from readbins.llm.stages import STAGES as _STAGES


def _shipped(stage):
    def run_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
        runtime.ship(spark)
        return stage(spark, docs, sf_dir)

    return run_stage


STAGES = [(name, _shipped(stage)) for name, stage in _STAGES]

#: The forest's verdict is not expressible in SQL; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The rows that remain of ``documents`` after all stages."""
    docs = runtime.table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        docs = runtime.cut(stage(spark, docs, sf_dir), name.replace(" ", "-"))
    return docs
