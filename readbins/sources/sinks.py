"""Sinks: labels, bins in shards, run reports."""

from __future__ import annotations

import json

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def shard_of(component, shards: int) -> F.Column:
    return F.pmod(F.xxhash64(component), F.lit(shards)).cast("int")


def write_labels(labels: DataFrame, path: str, shards: int = 16, files: int = 1) -> None:
    """Labels in ``shards`` folders of ``files`` files each; a reader of one component prunes to one shard."""
    spread = F.pmod(F.xxhash64("id"), F.lit(files)).cast("int")
    labels.withColumn("shard", shard_of("component", shards)).repartition(F.col("shard"), spread).write.mode("overwrite").partitionBy("shard").parquet(path)


def write_bins(reads: DataFrame, bins: DataFrame, path: str, min_reads: int = 1, shards: int = 16, file_reads: int = 4_000_000) -> None:
    """Reads grouped by bin for any assembler: small bins share a file of their shard, never a file per bin.

    A bin of more than ``file_reads`` reads is dealt over as many files of its shard as it needs, so no task takes a whole
    giant bin; the column ``part`` tells them apart.
    """
    sizes = bins.groupBy("component").agg(F.count(F.lit(1)).alias("reads")).filter(F.col("reads") >= min_reads)
    parts = F.ceil(F.col("reads") / F.lit(file_reads))
    kept = reads.join(bins, "read_id").join(sizes, "component").withColumns({"shard": shard_of("component", shards), "part": F.pmod(F.xxhash64("read_id"), parts).cast("int")})
    kept.repartition("shard", "part").sortWithinPartitions("shard", "component", "read_id").write.mode("overwrite").partitionBy("shard").parquet(path)


def write_bucketed(labels: DataFrame, name: str, buckets: int = 16) -> None:
    """A bucketed table for joins by component without a shuffle."""
    labels.write.mode("overwrite").bucketBy(buckets, "component").sortBy("component").saveAsTable(name)


def write_report(spark, report, path: str) -> None:
    """The run report as one JSON line."""
    line = json.dumps({"variant": report.variant, "layout": report.layout, "seconds": report.seconds, "load_seconds": report.load_seconds, "initial_triples": report.initial_triples, "bytes": report.bytes, "peak_ratio": report.peak_ratio, "sweeps": report.sweeps, "load": report.load}, default=str)
    spark.createDataFrame([(line,)], "value string").coalesce(1).write.mode("overwrite").text(path)
