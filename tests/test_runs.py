"""K-mers that travel as runs: against brute force, and what is shuffled."""

import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from readbins import relational, workloads
from readbins.functions import graphs, runs, sequences
from readbins.operators import triples
from readbins.plans import binning


def odd_reads(seed=3):
    rnd = random.Random(seed)
    word = lambda n, of="ACGT": "".join(rnd.choices(of, k=n))
    common = word(60)
    out = [word(rnd.randint(0, 120)) for _ in range(60)] + [common + word(20) for _ in range(20)] + [word(50, "ACGTN") for _ in range(10)]
    return [*out, "", "A" * 900, "AC" * 400, "acgtacgt" * 8, word(3000), None, out[0], out[0]]


def brute(seqs, k):
    found = [{s[i : i + k] for i in range(len(s or "") - k + 1)} for s in seqs]
    return [{m for m in f if set(m) <= set("ACGT")} for f in found]


def plan_of(df):
    return df._jdf.queryExecution().executedPlan().toString()


@pytest.mark.parametrize("k", [1, 4, 15, 16, 31, 32])
def test_distinct_kmers(spark, monkeypatch, k):
    seqs = odd_reads()
    reads = spark.createDataFrame(list(enumerate(seqs)), "read_id long, seq string").repartition(3)
    got = [r[0] for r in runs.distinct_kmers(reads, k).collect()]
    number = lambda m: int(np.uint64(int(m.translate(str.maketrans("ACGT", "0123")), 4)).astype(np.int64))
    assert sorted(got) == sorted(number(m) for m in set().union(*brute(seqs, k)))


def test_large_buckets_go_in_slices():
    seqs = [s for s in odd_reads() if s]
    data = np.frombuffer("".join(seqs).encode(), np.uint8)
    codes, starts, counts, buckets = runs.runs_of(data, np.cumsum([0, *map(len, seqs)]), 31)
    assert counts.max() <= runs.LONGEST and counts.sum() == sum(len([i for i in range(len(s) - 30) if set(s[i : i + 31]) <= set("ACGT")]) for s in seqs)
    # one k-mer, one bucket
    at = np.repeat(starts, counts) + np.arange(counts.sum()) - np.repeat(np.cumsum(counts) - counts, counts)
    pairs = {(data[a : a + 31].tobytes(), b) for a, b in zip(at.tolist(), np.repeat(buckets, counts).tolist(), strict=True)}
    assert len(pairs) == len({m for m, _ in pairs})


def test_cut_reads_of_odd_texts(spark):
    texts = [(1, "Ab, c-é d"), (2, None), (3, ""), (4, "x" * 1000 + "İ" + "Yz" * 77), (5, "q" * 100), (6, "w" * 160), (7, "w" * 161), (8, "12 34")]
    docs = spark.createDataFrame(texts, "doc_id long, text string")
    got = sorted(tuple(r) for r in sequences.cut_reads(docs, 100, 60, with_start=True).collect())
    want = []
    for doc, text in texts:
        s = "".join(runs.CYCLE[ord(c.lower()) - 97] for c in text or "" if c.isascii() and c.isalpha())
        last = max(len(s) - 100, 0)
        want += [(doc * sequences.ROOM + j, s[min(j * 60, last) :][:100], doc, min(j * 60, last)) for j in range(-(-last // 60) + 1)]
    assert got == want


def test_approx_distinct_kmers_shuffles_runs(spark, sf):
    plan = plan_of(relational.QUERIES["approx_distinct_kmers"](spark, sf))
    assert "hashpartitioning(bucket" in plan and "hashpartitioning(kmer" not in plan


def test_kmer_pack_shuffles_runs(spark, sf):
    df = workloads.QUERIES["kmer_pack"](spark, sf)
    assert "hashpartitioning(bucket" in plan_of(df) and "hashpartitioning(packed" not in plan_of(df)
    rows = df.withColumn("back", sequences.pack(F.col("kmer"))).withColumn("again", sequences.unpack(F.col("packed"), 31))
    assert rows.filter("back <> packed or again <> kmer").isEmpty() and df.count() == df.select("packed").distinct().count()


@pytest.mark.parametrize("k", [1, 4, 8])
def test_short_counts(spark, k):
    seqs = [s for s in odd_reads()]
    reads = spark.createDataFrame([(s,) for s in seqs], "seq string").repartition(3)
    want = {}
    for s in seqs:
        for i in range(len(s or "") - k + 1):
            if set(s[i : i + k]) <= set("ACGT"):
                want[s[i : i + k]] = want.get(s[i : i + k], 0) + 1
    assert dict(map(tuple, runs.short_counts(reads, k).collect())) == want


def test_kmer_alphabet_filter_counts_before_it_sends_rows(spark, sf):
    assert "Generate" not in plan_of(relational.QUERIES["kmer_alphabet_filter"](spark, sf))


def test_runs_with_reads_against_rows(spark):
    reads = spark.createDataFrame([(i // 2 * 7 - 40, s) for i, s in enumerate(odd_reads(5))], "read_id long, seq string").repartition(3)
    kmers, blocks = sequences.kmers(reads, unique_ids=False).cache(), sequences.kmer_runs(reads)
    same = lambda a, b: sorted(map(tuple, a.collect())) == sorted(map(tuple, b.collect()))
    spell = lambda df, c: df.withColumn(c, sequences.unpack(F.col(c), 31))
    assert same(graphs.star_edges(blocks), graphs.star_edges(kmers))
    assert same(graphs.pair_members(blocks), spell(graphs.pair_members(kmers), "kmer"))
    stars = graphs.read_stars(kmers).select("kmer", "r_min")
    assert same(triples.from_reads(blocks, graphs.read_stars(blocks)), spell(triples.from_reads(kmers, stars), "u"))


@pytest.mark.parametrize("k", [5, 31])
def test_bins_of_runs_against_rows(spark, monkeypatch, k):
    reads = spark.createDataFrame([(i * 7 - 40, s) for i, s in enumerate(odd_reads(5))], "read_id long, seq string").repartition(3)
    old = binning.bin_kmers(sequences.kmers(reads, k))
    monkeypatch.setattr(sequences, "kmers", None)
    new, short = binning.bin_reads(reads, k, include_short=False, count_kmers=True), binning.bin_reads(reads, k)
    same = lambda a, b: sorted(map(tuple, a.collect())) == sorted(map(tuple, b.collect()))
    assert same(new.bins, old.bins) and same(new.kmer_bins, old.kmer_bins) and same(new.kmer_counts, old.kmer_counts)
    assert same(short.kmer_counts, old.kmer_counts)
    held = {r.read_id for r in old.bins.collect()}
    assert same(short.bins.filter(F.col("read_id").isin(held)), old.bins)
    assert {r.component == r.read_id for r in short.bins.collect() if r.read_id not in held} <= {True}
    assert short.bins.count() == reads.count()


@pytest.mark.parametrize("k", [3, 31])
def test_distinct_counts(spark, k):
    seqs = odd_reads(7)
    reads = spark.createDataFrame([(i, s) for i, s in enumerate(seqs)], "read_id long, seq string").repartition(3)
    assert sum(r.n for r in runs.distinct_counts(reads, k).collect()) == sum(map(len, brute(seqs, k)))


def test_dataset_sizes_without_rows_of_kmers(spark, sf, monkeypatch):
    reads = workloads.mixed_reads(spark, sf, 1)
    n, triples_ = reads.count(), sequences.kmers(reads).count()
    monkeypatch.setattr(sequences, "kmers", None)
    got = {r.dataset: r for r in workloads.dataset_sizes(spark, sf).collect()}
    assert len(got) == 6 and (got["D1"].reads, got["D1"].triples) == (n, triples_)


def test_doc_bins_of_runs(spark, sf, monkeypatch):
    texts = ["".join(" " + c if i % 7 == 0 else c for i, c in enumerate(s)) if s else s for s in odd_reads(6)]
    docs = spark.createDataFrame([(i * 3 - 20, s) for i, s in enumerate(texts)], "doc_id long, text string").repartition(3)
    old = sorted(map(tuple, binning.bin_kmers(sequences.char_grams(docs)).bins.collect()))
    monkeypatch.setattr(sequences, "kmers", None)
    assert sorted(map(tuple, binning.bin_reads(sequences.whole_texts(docs), include_short=False).bins.collect())) == old
    assert workloads.QUERIES["doc_bins_char31"](spark, sf).count() == 195


@pytest.mark.parametrize("name", ["read_star_links", "read_pair_members", "read_init_triples"])
def test_queries_shuffle_runs(spark, sf, name):
    plan = plan_of(workloads.QUERIES[name](spark, sf))
    assert "hashpartitioning(bucket" in plan and "hashpartitioning(kmer" not in plan
