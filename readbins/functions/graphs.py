"""Graphs of reads and k-mers, and graphs hidden in relational tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from readbins import runtime
from readbins.functions import runs, sequences, vectors


def debruijn(reads: DataFrame, k: int) -> tuple[DataFrame, DataFrame]:
    """(vertices, edges): k-mers, and one edge per (k+1)-letter substring from its prefix to its suffix."""
    nodes = sequences.kmer_occurrences(reads, k).select(F.col("kmer").alias("id")).distinct()
    packed = reads.filter(F.length("seq") > k).select(sequences.packed_kmers(F.col("seq"), k).alias("p"))
    n = F.size("p") - 1
    pairs = packed.select(F.explode(F.arrays_zip(F.slice("p", 1, n).alias("src"), F.slice("p", 2, n).alias("dst"))).alias("e")).select("e.*")
    return nodes, pairs.filter("src >= 0 and dst >= 0").distinct()


def debruijn_joined(reads: DataFrame, k: int) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(vertices, edges, members): the graph of ``debruijn`` after its components within chunks of reads have become one vertex.

    Vertices (id, n) are the smallest k-mers of those components, with the number of distinct k-mers that no smaller vertex
    holds too; edges join vertices that hold a k-mer in common.  Components of both graphs are the same and have the same smallest
    k-mer.  Members (read_id, id): each read with the vertices of its k-mers."""
    blocks = runtime.cut(runs.split_runs(reads, k, False, "kmers"), "paths")
    links = runtime.cut(runs.counted_links(blocks, k), "path-links")
    return links.filter("src = dst").select(F.col("src").alias("id"), "n"), links.filter("src <> dst").select("src", "dst"), runs.named(blocks).withColumnRenamed("name", "id")


def read_stars(kmers: DataFrame) -> DataFrame:
    """(kmer, r_min, reads): the smallest read of each k-mer, by partial minima; a frequent k-mer costs its frequency.

    Of ``sequences.kmer_runs``: (read_id, r_min, kmer), each read with its k-mers' stars, as all meet in one bucket."""
    if "bucket" in kmers.columns:
        return runs.members(kmers, 31, False)
    return kmers.groupBy("kmer").agg(F.min("read_id").alias("r_min"), F.count(F.lit(1)).alias("reads"))


def read_pairs(kmers: DataFrame) -> DataFrame:
    """Every pair of reads that share a k-mer: the definition, quadratic in a k-mer's frequency, for small inputs."""
    a, b = kmers.select(F.col("read_id").alias("src"), "kmer"), kmers.select(F.col("read_id").alias("dst"), "kmer")
    return a.join(b, "kmer").filter("src < dst").select("src", "dst").distinct()


def pair_members(kmers: DataFrame) -> DataFrame:
    """(read_id, kmer, r_min) of shared k-mers: two reads are one of ``read_pairs`` exactly if they have a kmer in common
    here.  One row per read and shared k-mer, so a frequent k-mer costs its frequency.  Of ``sequences.kmer_runs`` the
    k-mers come as letters."""
    if "bucket" in kmers.columns:
        return runs.members(kmers, 31, True).select("read_id", "kmer", "r_min")
    stars = read_stars(kmers).filter("reads > 1").select("kmer", "r_min")
    return kmers.join(stars, "kmer").select("read_id", "kmer", "r_min")


def star_edges(kmers: DataFrame, k: int = 31) -> DataFrame:
    """EDGES: distinct (read, smallest read) links of shared k-mers, of (read_id, kmer) or ``sequences.kmer_runs``."""
    if "bucket" in kmers.columns:
        return runs.star_links(kmers, k).distinct()
    return kmers.join(read_stars(kmers).filter("reads > 1"), "kmer").filter("read_id <> r_min").select(F.col("read_id").alias("src"), F.col("r_min").alias("dst")).distinct()


def bipartite(df: DataFrame, left: str, right: str) -> DataFrame:
    """EDGES between two kinds of keys: 2x and 2y + 1."""
    return df.select((F.col(left).cast("long") * 2).alias("src"), (F.col(right).cast("long") * 2 + 1).alias("dst"))


def next_links(df: DataFrame, key: str, order: list[str], by: str | None = None) -> DataFrame:
    """EDGES from each row to the next in order, within ``by``."""
    over = (Window.partitionBy(by) if by else Window.partitionBy(F.lit(0))).orderBy(*order)
    return df.select(F.col(key).alias("src"), F.lead(key).over(over).alias("dst")).filter("dst is not null")


def geography(customer: DataFrame, supplier: DataFrame, nation: DataFrame, region: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Customers and suppliers to nations to regions: 4x + kind."""
    e = customer.select((F.col("c_custkey") * 4).cast("long").alias("src"), (F.col("c_nationkey") * 4 + 2).cast("long").alias("dst"))
    e = e.unionByName(supplier.select((F.col("s_suppkey") * 4 + 1).cast("long").alias("src"), (F.col("s_nationkey") * 4 + 2).cast("long").alias("dst")))
    e = e.unionByName(nation.select((F.col("n_nationkey") * 4 + 2).cast("long").alias("src"), (F.col("n_regionkey") * 4 + 3).cast("long").alias("dst")))
    return region.select((F.col("r_regionkey") * 4 + 3).cast("long").alias("id")), e


def similar_vectors(embeddings: DataFrame, least: float = 0.4) -> DataFrame:
    """EDGES between vectors with a dot product above ``least``: all pairs, as products of matrices.

    Vectors are dealt into groups by id, and each pair of groups is one block of the work.  Products of single precision only
    leave out pairs that are below ``least`` by more than their error; the others are summed in double precision in order.
    """
    kind = embeddings.schema["vec_id"].dataType
    held = embeddings.select(F.col("vec_id").cast("long").alias("id"), F.col("embedding").cast("array<double>").alias("x"))
    held = held.filter("id is not null and x is not null").filter(~F.exists("x", lambda v: v.isNull()))
    numbers = held.agg(F.coalesce(F.sum(F.size("x") + 8), F.lit(0))).first()[0]
    n = max(4, -(-numbers // vectors.GROUP))
    dealt = held.withColumn("part", F.pmod(F.xxhash64("id"), F.lit(n))).withColumn("other", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(n - 1).cast("long"))))
    dealt = dealt.select((F.least("part", "other") * n + F.greatest("part", "other")).alias("block"), "part", "id", "x")
    blocks = dealt.repartition(min(n * (n + 1) // 2, 2000), "block").sortWithinPartitions("block")
    pairs = blocks.mapInArrow(vectors.above(n, least), "src long, dst long")
    return pairs.select(F.col("src").cast(kind).alias("src"), F.col("dst").cast(kind).alias("dst"))
