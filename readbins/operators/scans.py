"""Bucket minima where buckets cross task borders: two opposite exclusive scans over task summaries.

A task contributes its first bucket (with its smallest candidate) and its last bucket.  The left-to-right scan carries the
last bucket with the largest p and, among equals, the smallest candidate; the right-to-left scan carries the first bucket
that is lexicographically smallest.  With both, a task knows the true minimum of its two border buckets.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def task_partials(ordered: DataFrame) -> DataFrame:
    """(task, p, mn, mx, size) of rows in sorted mode: partial buckets of each task, nothing shuffled across tasks but them."""
    return ordered.withColumn("task", F.spark_partition_id()).groupBy("task", "p").agg(F.min("q").alias("mn"), F.max("q").alias("mx"), F.count(F.lit(1)).alias("size"), F.max("quiet").alias("was_quiet"))


def task_borders(partials: DataFrame) -> DataFrame:
    """One row per task: first and last bucket with their partial minima."""
    return partials.groupBy("task").agg(
        F.min(F.struct("p", "mn")).alias("first"),
        F.max_by(F.struct("p", "mn"), "p").alias("last"),
    )


def boundary_minima(borders: DataFrame) -> DataFrame:
    """(task, first_p, first_min, last_p, last_min) with true minima.  ``borders`` has one row per task."""
    before = Window.orderBy("task").rowsBetween(Window.unboundedPreceding, -1)
    after = Window.orderBy("task").rowsBetween(1, Window.unboundedFollowing)
    key = F.struct(F.col("last.p").alias("p"), (-F.col("last.mn")).alias("neg"))
    scanned = borders.withColumn("left", F.max(key).over(before)).withColumn("right", F.min("first").over(after))

    def least_of(own):
        left = F.when(F.col("left.p") == F.col(f"{own}.p"), -F.col("left.neg"))
        right = F.when(F.col("right.p") == F.col(f"{own}.p"), F.col("right.mn"))
        return F.least(F.col(f"{own}.mn"), left, right)

    return scanned.select(
        "task",
        F.col("first.p").alias("first_p"),
        F.when(F.col("first.p") == F.col("last.p"), F.least(least_of("first"), least_of("last"))).otherwise(least_of("first")).alias("first_min"),
        F.col("last.p").alias("last_p"),
        F.when(F.col("first.p") == F.col("last.p"), F.least(least_of("first"), least_of("last"))).otherwise(least_of("last")).alias("last_min"),
    )
