"""Reads to bins: shared k-mers, star links, labels."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from readbins import runtime
from readbins.functions import graphs, runs, sequences
from readbins.operators import contract, triples
from readbins.plans import labeler
from readbins.plans.report import LabelResult, RunReport


@dataclass
class BinResult:
    bins: DataFrame
    kmer_bins: DataFrame
    report: RunReport
    #: (component, kmers): distinct k-mers of each bin.
    kmer_counts: DataFrame | None = None

    def __post_init__(self):
        if self.kmer_counts is None:
            self.kmer_counts = self.kmer_bins.groupBy("component").agg(F.count(F.lit(1)).alias("kmers"))


def one_name(reads: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(read_id, name) with the smallest name of each read, and links (src, dst) between names of a read id given in several chunks."""
    held = reads.groupBy("read_id").agg(F.min("name").alias("name"), F.max("name").alias("other"))
    several = held.filter("name <> other").select("read_id", F.col("name").alias("dst"))
    return held.select("read_id", "name"), reads.join(several, "read_id").filter("name <> dst").select(F.col("name").alias("src"), "dst").distinct()


def joined_labels(blocks: DataFrame, links: DataFrame, label: Callable[[DataFrame], LabelResult]) -> tuple[DataFrame, DataFrame, RunReport]:
    """(labels (name, component), reads (read_id, name), report) of ``joined`` blocks, of links between names.

    Links are joined within chunks, and ``label`` gets the names that connect chunks; a read id that chunks give different names
    links them.  Names without a link label themselves and have no row."""
    reads = runtime.cut(runs.named(blocks), "names")
    held, again = one_name(reads)
    joined = runtime.cut(contract.chunk_stars(links.unionByName(again)), "chunks")
    result = label(runtime.cut(contract.connecting(joined), "links"))
    labels = runtime.cut(contract.expand(joined, result.labels).withColumnRenamed("id", "name"), "labels")
    return labels, held, result.report


def relabelled(df: DataFrame, labels: DataFrame, name: str = "name") -> DataFrame:
    """``df`` with the component of its names."""
    return df.join(labels.withColumnRenamed("name", name), name, "left").withColumn("component", F.coalesce("component", name))


def bin_runs(blocks: DataFrame, reads: DataFrame, k: int = 31, *, variant: str = "balanced", include_short: bool = True, count_kmers: bool = False, options: labeler.Options | None = None) -> BinResult:
    """Bins from ``joined`` blocks of ``reads``, as ``sequences.joined_runs`` gives: no row per k-mer is shuffled or written.

    Reads that a chunk joins have one name already, and the loop carries names that connect chunks.  ``include_short``: also reads without a k-mer.
    ``count_kmers``: k-mers are counted by their smallest name where links are found, not by rows of k-mers.
    """
    blocks = runtime.cut(blocks, "blocks")
    stars = runtime.cut(runs.counted_links(blocks, k) if count_kmers else graphs.star_edges(blocks, k), "stars")

    def label(links: DataFrame) -> LabelResult:
        return labeler.run(triples.from_read_links(links.select(F.explode(F.array("src", "dst")).alias("read_id")), links), variant, options=options)

    labels, named, report = joined_labels(blocks, stars.filter("src <> dst").select("src", "dst"), label)
    bins = relabelled(named, labels).select("read_id", "component")
    if include_short:
        bins = with_short(reads, bins)
    counts = None
    if count_kmers:
        counts = relabelled(stars.filter("src = dst").select(F.col("src").alias("name"), "n"), labels).groupBy("component").agg(F.sum("n").alias("kmers"))
    return BinResult(bins, relabelled(runs.stars(blocks, k), labels, "r_min").select("kmer", "component"), report, counts)


def bin_payloads(blocks: DataFrame, k: int = 31, *, variant: str = "balanced", options: labeler.Options | None = None) -> BinResult:
    """Bins of the ``payload`` layout from ``joined`` blocks: k-mers go through all sweeps, in groups with one name and one
    smallest name, and reads take the one label of their k-mers."""
    blocks = runtime.cut(blocks, "blocks")
    groups = runtime.cut(runs.grouped_members(blocks, k).withColumn("u", F.monotonically_increasing_id()), "groups")
    named = runtime.cut(runs.named(blocks), "names")
    again = one_name(named)[1].select(F.col("src").alias("p"), F.col("dst").alias("q"), F.lit(None).cast("long").alias("u"), F.lit(False).alias("quiet"))
    result = labeler.run(runtime.cut(triples.from_reads(named, groups).unionByName(again), "triples"), variant, options=options)
    held = runtime.cut(groups.join(result.labels.withColumnRenamed("id", "u"), "u"), "group-bins")

    def one_label(df: DataFrame, key: str, what: str) -> DataFrame:
        seen = df.groupBy(key).agg(F.min("component").alias("component"), F.max("component").alias("other"))
        return seen.select(key, F.when(F.col("component") == F.col("other"), F.col("component")).otherwise(F.raise_error(F.lit(f"{what} has two labels"))).alias("component"))

    # a k-mer is in groups of its smallest name only
    of_kmers = one_label(held, "dst", "a payload").withColumnRenamed("dst", "r_min")
    of_names = one_label(held, "src", "a read").withColumnRenamed("src", "name")
    bins = one_label(named.join(of_names, "name"), "read_id", "a read")
    return BinResult(bins, runs.stars(blocks, k).join(of_kmers, "r_min").select("kmer", "component"), result.report)


def with_short(reads: DataFrame, bins: DataFrame) -> DataFrame:
    """All reads; those without a bin stand alone."""
    every = reads.select("read_id").distinct().join(bins, "read_id", "left")
    return every.select("read_id", F.coalesce("component", "read_id").alias("component"))


def bin_kmers(kmers: DataFrame, *, variant: str = "balanced", layout: str = "split", options: labeler.Options | None = None) -> BinResult:
    """Bins of reads from distinct (read_id, kmer).

    ``split``: the loop carries distinct (read, smallest read) links and each read's own row; k-mers get labels by one join.
    ``payload``: every (read, k-mer) is a row of the loop; reads take the one label of their k-mers.
    """
    kmers = runtime.cut(kmers, "kmers")
    stars = runtime.cut(graphs.read_stars(kmers), "stars")
    if layout == "split":
        result = labeler.run(triples.from_read_links(kmers, stars), variant, options=options)
        bins = runtime.cut(result.labels.withColumnRenamed("id", "read_id"), "bins")
        kmer_bins = stars.join(bins, F.col("r_min") == F.col("read_id")).select("kmer", "component")
    else:
        result = labeler.run(triples.from_reads(kmers, stars.select("kmer", "r_min")), variant, options=options)
        kmer_bins = runtime.cut(result.labels.withColumnRenamed("id", "kmer"), "kmer-bins")
        held = kmers.join(kmer_bins, "kmer").groupBy("read_id").agg(F.min("component").alias("component"), F.max("component").alias("other"))
        bins = held.select("read_id", F.when(F.col("component") == F.col("other"), F.col("component")).otherwise(F.raise_error(F.lit("a read has two labels"))).alias("component"))
    return BinResult(bins, kmer_bins, result.report)


def bin_reads(reads: DataFrame, k: int = 31, *, variant: str = "balanced", layout: str = "split", include_short: bool = True, canonical: bool = False, max_kmer_freq: int | None = None, count_kmers: bool = False, options: labeler.Options | None = None) -> BinResult:
    """(read_id, component): reads that share a k-letter substring fall into one bin, labelled by its smallest read.

    ``include_short``: reads without a k-mer stand alone, labelled by themselves.
    """
    if layout == "split" and not canonical and not max_kmer_freq:
        return bin_runs(sequences.joined_runs(reads, k), reads, k, variant=variant, include_short=include_short, count_kmers=count_kmers, options=options)
    if layout == "payload" and not canonical and not max_kmer_freq:
        result = bin_payloads(sequences.joined_runs(reads, k), k, variant=variant, options=options)
    else:
        result = bin_kmers(sequences.kmers(reads, k, canonical, max_kmer_freq), variant=variant, layout=layout, options=options)
    if include_short:
        result.bins = with_short(reads, result.bins)
    return result
