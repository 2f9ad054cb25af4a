"""K-mers and reads joined within chunks before they are shuffled, against brute force."""

import collections

import pytest
from pyspark.sql import functions as F

from readbins import metrics, workloads
from readbins.functions import graphs, sequences
from readbins.plans import binning, labeler
from readbins.streaming import BinStore

from .helpers import labels_of, union_find
from .test_runs import brute, odd_reads


def number(kmer):
    return int(kmer.translate(str.maketrans("ACGT", "0123")), 4)


def graph_of(seqs, k):
    nodes, wider = brute(seqs, k), brute(seqs, k + 1)
    return union_find({number(m) for f in nodes for m in f}, {(number(m[:k]), number(m[1:])) for f in wider for m in f})


@pytest.mark.parametrize("k", [1, 6, 16, 31])
def test_kmer_graph_joined_in_chunks(spark, k):
    seqs = odd_reads(8)
    reads = spark.createDataFrame([(i * 7 - 40 if i % 9 else None, s) for i, s in enumerate(seqs)], "read_id long, seq string").repartition(5)
    want = graph_of(seqs, k)
    nodes, edges, members = graphs.debruijn_joined(reads, k)
    labels = labeler.label_components(nodes.select("id"), edges, layout="split").labels
    sizes = {r.component: r.size for r in metrics.component_sizes(nodes.join(labels, "id")).collect()}
    assert sizes == collections.Counter(want.values())
    comps = labels_of(labels)
    held = {(r.read_id, comps[r.id]) for r in members.collect()}
    assert held == {(i * 7 - 40, want[number(m)]) for i, f in enumerate(brute(seqs, k)) if i % 9 for m in f}


def test_debruijn_components_without_rows_of_kmers(spark, sf, monkeypatch):
    monkeypatch.setattr(sequences, "kmer_occurrences", None)
    monkeypatch.setattr(sequences, "packed_kmers", None)
    got = workloads.QUERIES["debruijn_components"](spark, sf).agg(F.sum(F.col("size") * F.col("components")).alias("kmers")).first().kmers
    assert got == workloads.kmer_pack(spark, sf).count()


@pytest.mark.parametrize("options", [{}, {"layout": "payload", "variant": "full"}])
def test_bins_joined_in_chunks(spark, options):
    seqs = odd_reads(11)
    rows = [(i * 7 - 40, s) for i, s in enumerate(seqs)] + [(2, "G" * 40), (2, "C" * 40), (2, "TG" * 30), (1000, "TG" * 20), (-99, "C" * 33), (3, "GNG" * 30)]
    reads = spark.createDataFrame(rows, "read_id long, seq string").repartition(6)
    of = collections.defaultdict(list)
    for (i, _), f in zip(rows, brute([s for _, s in rows], 31), strict=True):
        for m in f:
            of[m].append(i)
    want = union_find([i for v in of.values() for i in v], [(v[0], x) for v in of.values() for x in v])
    got = binning.bin_reads(reads, include_short=False, **options)
    assert {r.read_id: r.component for r in got.bins.collect()} == want
    assert {r.kmer: r.component for r in got.kmer_bins.collect()} == {number(m): want[v[0]] for m, v in of.items()}


def test_claim4_without_rows_of_kmers(spark, sf, monkeypatch):
    for name in ("kmers", "kmer_occurrences", "packed_kmers"):
        monkeypatch.setattr(sequences, name, None)
    got = workloads.QUERIES["claim4_equivalence"](spark, sf).first()
    assert got.split_bins == got.split_components == 0 and got.bins == got.kmer_components == workloads.kmer_bins(spark, sf).count()
    # what is no read graph is told apart: letters outside the alphabet break a path, not a read
    word = "ACGTTGCA" * 5
    broken = lambda s, d: s.createDataFrame([(1, word + "N" + "GGCATTCA" * 5), (2, word)], "read_id long, seq string")
    assert tuple(workloads.claim4(spark, sf, broken).select("bins", "split_bins", "kmer_components", "split_components").first()) == (1, 1, 2, 0)


def test_read_bins_payload_sweeps_groups_of_kmers(spark, sf, monkeypatch):
    for name in ("kmers", "kmer_occurrences", "packed_kmers"):
        monkeypatch.setattr(sequences, name, None)
    reads = workloads.mixed_reads(spark, sf).filter("origin < 60")
    got = binning.bin_reads(reads, layout="payload", variant="full")
    assert got.report.initial_triples < reads.count()
    assert sorted(map(tuple, got.bins.collect())) == sorted(map(tuple, binning.bin_reads(reads).bins.collect()))


def test_bin_store_has_no_row_per_kmer(spark, tmp_path, monkeypatch):
    rows = [(i, s) for i, s in enumerate(odd_reads(4)) if s is not None]
    k = 9
    of = collections.defaultdict(list)
    for (i, _), f in zip(rows, brute([s for _, s in rows], k), strict=True):
        for m in f:
            of[m].append(i)
    want = union_find([i for i, _ in rows], [(v[0], x) for v in of.values() for x in v[1:]])
    monkeypatch.setattr(sequences, "kmers", None)
    store, frame = BinStore(spark, f"file://{tmp_path}/store", k=k), lambda r: spark.createDataFrame(r, "read_id long, seq string")
    batches = [rows[1::3], rows[::3] + rows[1:40:3], rows[2::3]]  # the second one brings some reads again
    for i, batch in enumerate(batches):
        assert store.add(frame(batch).repartition(3), 7 - i)
    assert store.add(frame(rows), 6) is False
    assert sorted(map(tuple, store.bins().collect())) == sorted(want.items())
    assert sorted(map(tuple, store.kmer_table().collect())) == sorted((number(m), want[v[0]]) for m, v in of.items())
    stored = sum(spark.read.parquet(f"file://{tmp_path}/store/v={v}/{t}").count() for v in range(3) for t in ("blocks", "names"))
    assert stored < len(of) / 2
