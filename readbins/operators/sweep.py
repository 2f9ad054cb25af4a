"""One sweep: summary of each bucket, join back, rewrite.

The rewrite tests for a single distinct candidate rather than a single row, synthesises the back-link and the posted
request once per bucket, and keeps posted links distinct; otherwise requests would return for ever.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from readbins.operators import blocks


def single() -> F.Column:
    """The bucket has one distinct candidate."""
    return F.col("mn") == F.col("mx")


def root() -> F.Column:
    """The bucket's group is its own smallest candidate."""
    return F.col("mn") == F.col("p")


def bucket_summary(state: DataFrame) -> DataFrame:
    """p -> smallest and largest candidate, rows, whether it was quiet in the sweep before.  Minima combine map-side."""
    return state.groupBy("p").agg(F.min("q").alias("mn"), F.max("q").alias("mx"), F.count(F.lit(1)).alias("size"), F.max("quiet").alias("was_quiet"))


def attach_summary(state: DataFrame, policy: str = "partial_agg", n: int | None = None) -> DataFrame:
    """State with the summary of its bucket.

    ``partial_agg`` shuffles partial minima and leaves the join back to adaptive skew splitting: a giant bucket is dealt
    over many tasks.  ``single_exchange`` shuffles the rows once by p and aggregates and joins on that partitioning.
    """
    if policy == "single_exchange":
        state = state.repartition(n, "p") if n else state.repartition("p")
    elif policy != "partial_agg":
        raise ValueError(f"unknown policy {policy!r}")
    return state.join(bucket_summary(state), "p")


def settles() -> F.Column:
    """The bucket holds a whole component: a root without neighbours, in this sweep and the one before."""
    return single() & root() & F.col("was_quiet")


def rewrite(joined: DataFrame, drop_settled: bool) -> DataFrame:
    """The next state.  ``drop_settled``: rows of settled buckets leave."""
    if "data" in joined.columns:
        return blocks.rewrite(joined, drop_settled)
    rows = joined.filter(~settles()) if drop_settled else joined
    payload = rows.filter("u is not null").select(
        F.when(single() & root(), F.col("p")).when(single(), F.least("p", "mn")).otherwise(F.col("q")).alias("p"),
        F.when(single() & root(), F.col("p")).when(single(), F.least("p", "mn")).otherwise(F.col("mn")).alias("q"),
        "u",
        (single() & root()).alias("quiet"),
    )
    moved = F.when(F.col("u").isNull() & (F.col("q") != F.col("mn")), F.struct(F.col("q").alias("p"), F.col("mn").alias("q")))
    back = F.when(~root(), F.struct(F.col("p").alias("p"), F.col("mn").alias("q")))
    request = F.when(~root(), F.struct(F.col("mn").alias("p"), F.col("p").alias("q")))
    links = rows.filter(~single()).select(F.explode(F.array(moved, back, request)).alias("r")).filter("r is not null").select("r.*").distinct()
    return payload.unionByName(links.select("p", "q", F.lit(None).cast("long").alias("u"), F.lit(False).alias("quiet")))


def sorted_mode(state: DataFrame, n: int, splitters: list[tuple] | None = None) -> DataFrame:
    """Rows in global order of (p, q, u): Spark samples the range bounds; a giant p spans several tasks.  Blocks are cut at ``splitters``."""
    if splitters is not None:
        return blocks.dealt(state, n, splitters)
    return state.repartitionByRange(n, "p", "q", "u").sortWithinPartitions("p", "q", "u")
