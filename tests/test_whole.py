import collections
import itertools
import random

import pyarrow as pa
import pyarrow.parquet as pq
import pytest

import __spark_entry__ as entry
from readbins.functions import graphs, sequences
from tests.helpers import labels_of, union_find

CYCLE = str.maketrans("abcdefghijklmnopqrstuvwxyz", sequences.CYCLE)


@pytest.fixture(scope="module")
def data(tmp_path_factory):
    """Documents and order lines of which those with small ids or large quantities are the lesser part."""
    rng = random.Random(8)
    shared = "".join(rng.choice("abcdefgh") for _ in range(150))
    texts = ["".join(rng.choice("abcdefgh") for _ in range(rng.randint(20, 260))) + (shared if i % 3 == 0 else "") for i in range(18)]
    ids = [1, 2, 59, *range(300, 315)]
    d = tmp_path_factory.mktemp("whole")
    langs = ["en", "de", "es"]
    pq.write_table(pa.table({"doc_id": ids, "text": texts, "lang": [langs[i // 2 % 3] for i in range(18)], "source": [f"s{i % 4}" for i in range(18)], "n_chars": [len(x) for x in texts]}), d / "documents.parquet")
    pq.write_table(pa.table({"l_orderkey": [rng.randrange(40) for _ in range(60)], "l_partkey": [rng.randrange(30) for _ in range(60)], "l_quantity": [float(rng.randint(1, 51)) for _ in range(60)]}), d / "lineitem.parquet")
    return str(d)


def documents(data):
    return {r["doc_id"]: r for r in pq.read_table(f"{data}/documents.parquet").to_pylist()}


def reads_of(spark, data):
    """(read_id, seq, doc, start) as the library cuts them."""
    return [(r.read_id, r.seq, r.origin, r.start) for r in entry.workloads.mixed_reads(spark, data, with_start=True).collect()]


def grams(seq, k):
    return {seq[i : i + k] for i in range(len(seq) - k + 1)}


def bins_of(reads, k=31):
    held = collections.defaultdict(list)
    for i, seq, *_ in reads:
        for g in grams(seq, k):
            held[g].append(i)
    return union_find([r[0] for r in reads], [(v[0], x) for v in held.values() for x in v[1:]])


def test_pair_members_say_what_pairs_say(spark, data):
    kmers = sequences.kmers(entry.workloads.mixed_reads(spark, data))
    want = {(r.src, r.dst) for r in graphs.read_pairs(kmers).collect()}
    held = collections.defaultdict(set)
    for r in entry.queries()["read_pair_members"](spark, data).collect():
        held[r.kmer].add(r.read_id)
        assert r.r_min <= r.read_id
    assert {p for v in held.values() for p in itertools.combinations(sorted(v), 2)} == want
    assert any(a // sequences.ROOM >= 60 for a, _ in want)


def test_overlaps_and_language_sets_take_all_documents(spark, data):
    q, docs, reads = entry.queries(), documents(data), reads_of(spark, data)
    assert {r[2] for r in reads} == set(docs)
    want = {(a[0], b[0]) for a in reads for b in reads if a[2] == b[2] and a[0] < b[0] and min(a[3] + len(a[1]), b[3] + len(b[1])) - max(a[3], b[3]) >= 31}
    got = [(r.a, r.b) for r in q["read_interval_overlap"](spark, data).collect()]
    assert len(got) == len(set(got)) and set(got) == want
    of = {x: collections.Counter(r[1][i : i + 12] for r in reads if docs[r[2]]["lang"] == x for i in range(len(r[1]) - 11)) for x in ("en", "de", "es")}
    assert {r.kmer for r in q["intersect_kmers_lang"](spark, data).collect()} == set(of["en"]) & set(of["de"])
    assert {r.kmer for r in q["except_kmers_lang"](spark, data).collect()} == set(of["es"] - of["en"])


def test_incremental_bins_take_all_documents(spark, data):
    got = {r.read_id: r.component for r in entry.queries()["incremental_bins"](spark, data).collect()}
    assert got == bins_of(reads_of(spark, data))


def test_orders_take_all_lines(spark, data):
    lines = pq.read_table(f"{data}/lineitem.parquet").to_pylist()
    want = union_find([], [(2 * r["l_orderkey"], 2 * r["l_partkey"] + 1) for r in lines])
    q = entry.queries()
    assert labels_of(q["cc_sorted_order_part"](spark, data)) == want
    done = labels_of(q["completed_after_3_sweeps"](spark, data))
    assert all(want[i] == c for i, c in done.items())
    for name in ("load_stats_active", "load_stats_balanced"):
        assert q[name](spark, data).count() > 0


def test_scalars_take_whole_texts(spark, data):
    got = {r.doc_id: r.letters for r in entry.queries()["scalar_functions"](spark, data).collect()}
    assert got == {i: sum(map(len, r["text"].split(" "))) for i, r in documents(data).items()}


def test_queries_over_overlapping_reads(spark, data):
    q, reads = entry.queries(), reads_of(spark, data)
    bins = bins_of(reads)
    long = {r[0] for r in reads if len(r[1]) >= 31}
    mapped = {i: r["text"].translate(CYCLE) for i, r in documents(data).items()}
    assert {r.read_id: r.component for r in q["read_bins"](spark, data).collect()} == bins
    assert {r.read_id: r.component for r in q["read_bins_payload"](spark, data).collect()} == bins
    assert len({bins[r[0]] for r in reads if r[0] in long}) <= len(mapped)  # reads of a document hang together
    every = collections.Counter(r[1][i : i + 31] for r in reads for i in range(len(r[1]) - 30))
    assert {r.kmer for r in q["kmer_pack"](spark, data).collect()} == set(every)
    assert q["distinct_kmers"](spark, data).first().kmers == len(every)
    assert {r.multiplicity: r.kmers for r in q["kmer_spectrum"](spark, data).collect()} == collections.Counter(every.values())
    counts = q["claim4_equivalence"](spark, data).first()
    assert counts.split_bins == counts.split_components == 0 and counts.bins == len({bins[i] for i in long})
    assert {(r.src, r.dst) for r in q["debruijn_edges"](spark, data).collect()} == {(g[:15], g[1:]) for r in reads for g in grams(r[1], 16)}
    assert sum(r.reads for r in q["bin_shards"](spark, data).collect()) == len(reads)


def test_reads_reach_the_end_of_texts(spark, data):
    mapped = {i: r["text"].translate(CYCLE) for i, r in documents(data).items()}
    seen = {i: set() for i in mapped}
    for i, seq, doc, start in reads_of(spark, data):
        assert i // sequences.ROOM == doc and mapped[doc][start : start + len(seq)] == seq
        seen[doc].update(range(start, start + len(seq)))
    assert all(seen[i] == set(range(len(x))) for i, x in mapped.items())
    assert entry.queries()["reads_cut"](spark, data).count() == len(reads_of(spark, data))


def test_ids_do_not_run_into_the_next_document(spark):
    docs = spark.createDataFrame([(1, "abcd" * 150_100), (2, "abcd" * 30)], "doc_id long, text string")
    with pytest.raises(Exception, match="more than 10000 reads"):
        sequences.cut_reads(docs, room=10_000).collect()
    ids = [r.read_id for r in sequences.cut_reads(docs).select("read_id").collect()]
    assert len(ids) == len(set(ids)) > 10_000
