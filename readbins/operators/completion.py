"""Completion of single groups and of the whole labelling."""

from __future__ import annotations

from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F

from readbins.operators.sweep import root, settles, single


def split(joined: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(settled payload rows with their label, rows that stay)."""
    done = joined.filter(settles()).filter("u is not null").select(F.col("u").alias("id"), F.col("p").alias("component"))
    return done, joined.filter(~settles())


def watch(joined: DataFrame, name: str) -> tuple[DataFrame, Observation]:
    """Counters that ride on the job that materialises the sweep."""
    seen = Observation(name)
    if "data" in joined.columns:
        sums = [F.coalesce(F.sum(k), F.lit(0)).alias(k) for k in ("rows", "non_root", "settled", "quiet", "links")]
        return joined.observe(seen, *sums, F.coalesce(F.max("open"), F.lit(False)).alias("open")), seen
    return joined.observe(
        seen,
        F.count(F.lit(1)).alias("rows"),
        F.coalesce(F.max(~root()), F.lit(False)).alias("open"),
        F.sum(F.when(~root(), 1).otherwise(0)).alias("non_root"),
        F.sum(F.when(settles(), 1).otherwise(0)).alias("settled"),
        F.sum(F.when(single() & root(), 1).otherwise(0)).alias("quiet"),
        F.sum(F.when(F.col("u").isNull(), 1).otherwise(0)).alias("links"),
    ), seen


def all_roots(counters: dict) -> bool:
    """No live bucket sees a candidate smaller than itself."""
    return not counters["open"]
