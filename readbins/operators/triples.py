"""Initial triples of a graph or of a read set."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from readbins.schema import EDGES, VERTICES


def clean_edges(edges: DataFrame) -> DataFrame:
    """Distinct undirected edges ``src > dst`` without self-loops; a NULL end is an error."""
    ends = edges.select(
        F.when(F.col("src").isNull() | F.col("dst").isNull(), F.raise_error(F.lit("an edge has a NULL end"))).otherwise(F.greatest("src", "dst")).cast("long").alias("src"),
        F.least("src", "dst").cast("long").alias("dst"),
    )
    return ends.filter(F.col("src") != F.col("dst")).distinct()


def all_vertices(vertices: DataFrame | None, edges: DataFrame) -> DataFrame:
    """Listed vertices and every endpoint, once each."""
    ends = edges.select(F.explode(F.array("src", "dst")).alias("id"))
    listed = ends if vertices is None else ends.unionByName(vertices.select(F.col("id").cast("long").alias("id")))
    return listed.filter("id is not null").distinct()


def from_graph(vertices: DataFrame | None, edges: DataFrame, layout: str = "payload") -> DataFrame:
    """Rows ``(p, q, u, quiet)``.

    ``payload``: a self row per vertex and two rows per edge, each carrying its vertex.
    ``split``: payload on self rows only; an edge is one link row from the larger to the smaller end.
    """
    pairs = clean_edges(edges.select(*EDGES.names))
    own = all_vertices(None if vertices is None else vertices.select(*VERTICES.names), edges).select(F.col("id").alias("p"), F.col("id").alias("q"), F.col("id").alias("u"))
    if layout == "payload":
        links = pairs.select(F.explode(F.array(F.struct(F.col("src").alias("p"), F.col("dst").alias("q"), F.col("src").alias("u")), F.struct(F.col("dst").alias("p"), F.col("src").alias("q"), F.col("dst").alias("u")))).alias("r")).select("r.*")
    elif layout == "split":
        links = pairs.select(F.col("src").alias("p"), F.col("dst").alias("q"), F.lit(None).cast("long").alias("u"))
    else:
        raise ValueError(f"unknown layout {layout!r}")
    return own.unionByName(links).withColumn("quiet", F.lit(False))


def from_reads(kmers: DataFrame, stars: DataFrame) -> DataFrame:
    """One row per distinct (read, k-mer): the read, the smallest read with that k-mer, the k-mer as payload.

    Stars of ``sequences.kmer_runs`` have come with their reads already, and give payloads as letters.  Groups (src, dst, n, u) of
    ``runs.grouped_members`` give a row each: their k-mers have the same way through all sweeps, so ``u`` stands for all n.
    """
    if "src" in stars.columns:
        return stars.select(F.col("src").alias("p"), F.col("dst").alias("q"), "u", F.lit(False).alias("quiet"))
    if "read_id" in stars.columns:
        return stars.select(F.col("read_id").alias("p"), F.col("r_min").alias("q"), F.col("kmer").alias("u"), F.lit(False).alias("quiet"))
    return kmers.select("read_id", "kmer").distinct().join(stars, "kmer").select(F.col("read_id").alias("p"), F.col("r_min").alias("q"), F.col("kmer").alias("u"), F.lit(False).alias("quiet"))


def from_read_links(kmers: DataFrame, stars: DataFrame) -> DataFrame:
    """The contracted start: a self row per read and one link row per distinct (read, smaller read).

    Stars of ``sequences.kmer_runs`` are links (src, dst) already; then ``kmers`` are the reads (read_id) to start from.
    """
    if "src" in stars.columns:
        links, own = stars.select(F.col("src").alias("p"), F.col("dst").alias("q")), kmers.select(F.col("read_id").alias("p")).distinct()
        return own.select("p", F.col("p").alias("q"), F.col("p").alias("u")).unionByName(links.withColumn("u", F.lit(None).cast("long"))).withColumn("quiet", F.lit(False))
    links = kmers.select("read_id", "kmer").join(stars.filter("reads > 1") if "reads" in stars.columns else stars, "kmer").filter("read_id <> r_min").select(F.col("read_id").alias("p"), F.col("r_min").alias("q")).distinct()
    own = kmers.select(F.col("read_id").alias("p")).distinct()
    return own.select("p", F.col("p").alias("q"), F.col("p").alias("u")).unionByName(links.select("p", "q", F.lit(None).cast("long").alias("u"))).withColumn("quiet", F.lit(False))
