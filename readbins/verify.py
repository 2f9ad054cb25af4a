"""Exactness checks."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def same_labels(a: DataFrame, b: DataFrame) -> DataFrame:
    """Rows of either that the other lacks; empty if the labels agree."""
    a, b = a.select("id", "component"), b.select("id", "component")
    return a.exceptAll(b).unionByName(b.exceptAll(a))


def same_partition(a: DataFrame, b: DataFrame) -> DataFrame:
    """Groups of a that meet several groups of b and the reverse; empty if both cut the ids alike."""
    both = a.select("id", F.col("component").alias("ca")).join(b.select("id", F.col("component").alias("cb")), "id", "full_outer")
    left = both.groupBy("ca").agg(F.countDistinct("cb").alias("n")).filter("n <> 1").select(F.lit("a").alias("side"), F.col("ca").alias("component"), "n")
    right = both.groupBy("cb").agg(F.countDistinct("ca").alias("n")).filter("n <> 1").select(F.lit("b").alias("side"), F.col("cb").alias("component"), "n")
    return left.unionByName(right)


def triples_preserve(edges: DataFrame, state: DataFrame) -> DataFrame:
    """Edges that are no triple and triples that are no edge; empty right after initialisation."""
    pair = lambda x, y: F.struct(F.least(x, y).alias("lo"), F.greatest(x, y).alias("hi"))
    e = edges.filter("src <> dst").select(pair("src", "dst").alias("e")).distinct()
    s = state.filter("p <> q").select(pair("p", "q").alias("e")).distinct()
    return e.exceptAll(s).unionByName(s.exceptAll(e))
