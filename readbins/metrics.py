"""Measures of labels, loads and runs."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from readbins.schema import TRIPLE_BYTES


def component_sizes(labels: DataFrame) -> DataFrame:
    """(component, size): members by a row each, or by counts (n) of them."""
    return labels.groupBy("component").agg((F.sum("n") if "n" in labels.columns else F.count(F.lit(1))).alias("size"))


def size_histogram(labels: DataFrame) -> DataFrame:
    return component_sizes(labels).groupBy("size").agg(F.count(F.lit(1)).alias("components"))


def larger_than(labels: DataFrame, members: int) -> DataFrame:
    return component_sizes(labels).filter(F.col("size") > members)


def dataset_row(name: str, reads: DataFrame, kmers: DataFrame, bins: DataFrame) -> DataFrame:
    """reads, triples, bytes at 16 a triple, components: one row of the table of data sets.

    ``kmers``: a row per triple, or counts (n) of them."""
    n = reads.agg(F.count(F.lit(1)).alias("reads"))
    t = kmers.agg((F.coalesce(F.sum("n"), F.lit(0)) if "n" in kmers.columns else F.count(F.lit(1))).cast("long").alias("triples"))
    c = bins.agg(F.countDistinct("component").alias("components"))
    return n.join(t, F.lit(True)).join(c, F.lit(True)).select(F.lit(name).alias("dataset"), "reads", "triples", (F.col("triples") * TRIPLE_BYTES).alias("bytes"), "components")


def sweep_rows(spark, report) -> DataFrame:
    """The per-sweep report as a table."""
    return spark.createDataFrame([(s["sweep"], s["rows"], s.get("non_root", 0), s.get("settled", 0), float(s["seconds"])) for s in report.sweeps], "sweep int, rows long, non_root long, settled long, seconds double")


def load_rows(spark, report) -> DataFrame:
    """The per-sweep load (rows per task) as a table."""
    return spark.createDataFrame([(s["sweep"], s["min"], float(s["mean"]), s["max"], float(s["skew"])) for s in report.load], "sweep int, min_rows long, mean_rows double, max_rows long, skew double")
