"""Labels out of settled slices and the last state."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def collect(parts: list[DataFrame]) -> DataFrame:
    """id -> component; a payload seen under two labels is an error."""
    rows = parts[0]
    for more in parts[1:]:
        rows = rows.unionByName(more)
    both = rows.groupBy("id").agg(F.min("component").alias("component"), F.max("component").alias("other"))
    return both.select("id", F.when(F.col("component") == F.col("other"), F.col("component")).otherwise(F.raise_error(F.lit("a payload has two labels"))).alias("component"))
