"""Even redistribution of active rows and its measure."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def spread(df: DataFrame, tasks: int | None = None) -> DataFrame:
    """Nearly equal rows in each task: round-robin over ``tasks``, or adaptive rebalancing by size; blocks by their turn."""
    if "turn" in df.columns:
        return df.repartitionById(tasks, F.col("turn"))
    return df.repartition(tasks) if tasks else df.hint("rebalance")


def load_stats(df: DataFrame, tasks: int | None = None) -> DataFrame:
    """Fewest, mean and most rows held by a task, and the skew (most / mean).  ``tasks`` counts empty ones too."""
    held = df.groupBy(F.spark_partition_id().alias("task")).agg(F.count(F.lit(1)).alias("rows"))
    n = F.lit(tasks) if tasks else F.count(F.lit(1))
    return held.agg(
        F.when(F.count(F.lit(1)) < n, F.lit(0)).otherwise(F.min("rows")).cast("long").alias("min_rows"),
        (F.sum("rows") / n).alias("mean_rows"),
        F.max("rows").alias("max_rows"),
        (F.max("rows") * n / F.sum("rows")).alias("skew"),
    )
