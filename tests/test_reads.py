import random

from pyspark.sql import functions as F

from readbins import metrics, sources, verify
from readbins.functions import graphs, powerlaw, sequences, udfs
from readbins.operators import triples
from readbins.plans import binning, labeler
from readbins.sources.readers import register_reads_source
from readbins.sources.sinks import write_bins, write_labels, write_report
from readbins.streaming import BinStore, chain_links, incremental_bins, tumbling_windows
from tests.helpers import labels_of, union_find

FIVE = [(1, "ACGTACGGT"), (2, "TTGACCATG"), (3, "ACGGTTCA"), (4, "CCATGAAAC"), (5, "GTTCAGGCA")]


def reads_frame(spark, rows):
    return spark.createDataFrame([(i, s, i) for i, s in rows], "read_id long, seq string, origin long")


def test_five_reads(spark):
    reads = reads_frame(spark, FIVE)
    kmers = sequences.kmers(reads, 5)
    stars = graphs.read_stars(kmers)
    assert triples.from_reads(kmers, stars.select("kmer", "r_min")).count() == 24
    assert {(r.src, r.dst) for r in graphs.star_edges(kmers).collect()} == {(3, 1), (4, 2), (5, 3)}
    for layout in ("split", "payload"):
        got = binning.bin_reads(reads, 5, layout=layout, variant="active")
        assert {r.read_id: r.component for r in got.bins.collect()} == {1: 1, 3: 1, 5: 1, 2: 2, 4: 2}


def test_short_reads_stand_alone(spark):
    reads = reads_frame(spark, [(1, "ACG"), (2, ""), (3, "ACGTNACG"), (4, None)])
    got = binning.bin_reads(reads, 5)
    assert {r.read_id: r.component for r in got.bins.collect()} == {1: 1, 2: 2, 3: 3, 4: 4}


def test_pack_round_trip(spark):
    for k in (1, 5, 31):
        rows = ["A" * k, "T" * k, ("ACGT" * 8)[:k]]
        df = spark.createDataFrame([(r,) for r in rows], "s string").select("s", sequences.pack(F.col("s")).alias("n"))
        for r in df.withColumn("back", sequences.unpack(F.col("n"), k)).collect():
            assert r.back == r.s
            assert r.n == int("".join(str("ACGT".index(c)) for c in r.s), 4)
    seqs = spark.createDataFrame([("ACGTNACGTACG",)], "s string")
    fast = seqs.select(udfs.pack_kmers(4)("s").alias("k")).first().k
    slow = [r.kmer for r in sequences.kmer_strings(seqs.select(F.lit(1).alias("read_id"), F.col("s").alias("seq")), 4).orderBy("pos").select(sequences.pack(F.col("kmer")).alias("kmer")).collect()]
    assert fast == slow


def test_star_and_pair_edges_give_one_partition(spark):
    rng = random.Random(4)
    reads = reads_frame(spark, [(i, "".join(rng.choice("ACGT") for _ in range(14))) for i in range(40)])
    kmers = sequences.kmers(reads, 5)
    a = labeler.label_components(reads.select(F.col("read_id").alias("id")), graphs.star_edges(kmers), options=labeler.Options(tail_rows=10**6)).labels
    b = labeler.label_components(reads.select(F.col("read_id").alias("id")), graphs.read_pairs(kmers), options=labeler.Options(tail_rows=10**6)).labels
    assert verify.same_labels(a, b).isEmpty() and verify.same_partition(a, b).isEmpty()


def test_debruijn_equivalence(spark):
    rng = random.Random(9)
    reads = reads_frame(spark, [(i, "".join(rng.choice("ACGT") for _ in range(20))) for i in range(30)])
    bins = {r.read_id: r.component for r in binning.bin_reads(reads, 6).bins.collect()}
    nodes, edges = graphs.debruijn(reads, 6)
    comps = labels_of(labeler.label_components(nodes, edges).labels)
    pairs = {(bins[r.read_id], comps[r.kmer]) for r in sequences.kmers(reads, 6).collect()}
    assert len(pairs) == len({a for a, _ in pairs}) == len({b for _, b in pairs})


def test_canonical_joins_strands(spark):
    reads = reads_frame(spark, [(1, "ACGGTTCAGG"), (2, "CCTGAACCGT")])
    assert metrics.component_sizes(binning.bin_reads(reads, 7, canonical=True).bins.withColumnRenamed("read_id", "id")).count() == 1
    assert metrics.component_sizes(binning.bin_reads(reads, 7).bins.withColumnRenamed("read_id", "id")).count() == 2


def test_powerlaw_shape(spark):
    e = powerlaw.edges(spark, 10, 16)
    assert e.count() == 16 << 10
    labels = labeler.label_components(None, e, options=labeler.Options(tail_rows=10**6)).labels
    assert labels.count() == 896


def test_record_files_and_source(spark, tmp_path):
    (tmp_path / "a.fq").write_text("".join(f"@r{i}\n{s}\n+\n{'I' * len(s)}\n" for i, s in FIVE))
    (tmp_path / "b.fa").write_text("".join(f">r{i}\n{s[:4]}\n{s[4:]}\n" for i, s in FIVE))
    for name in ("a.fq", "b.fa"):
        assert sorted(r.seq for r in sources.read_records(spark, str(tmp_path / name)).collect()) == sorted(s for _, s in FIVE)
    (tmp_path / "lines.txt").write_text("".join(f"{s}\n" for _, s in FIVE))
    register_reads_source(spark)
    got = spark.read.format("reads").option("length", "9").option("step", "3").option("blocksize", "13").load(f"file://{tmp_path}/lines.txt")
    assert sorted(r.seq for r in got.collect()) == sorted(s for _, s in FIVE)
    spark.createDataFrame([(1, 2), (3, 4)], "src long, dst long").write.csv(str(tmp_path / "e"), sep="\t")
    assert sources.edge_list(spark, str(tmp_path / "e"), "csv").count() == 2


def test_sinks(spark, tmp_path):
    reads = reads_frame(spark, FIVE)
    got = binning.bin_reads(reads, 5)
    write_bins(reads, got.bins, str(tmp_path / "bins"), min_reads=3, shards=4)
    assert sorted(r.read_id for r in spark.read.parquet(str(tmp_path / "bins")).collect()) == [1, 3, 5]
    write_labels(got.bins.withColumnRenamed("read_id", "id"), str(tmp_path / "labels"), 4)
    assert spark.read.parquet(str(tmp_path / "labels")).count() == 5
    write_report(spark, got.report, str(tmp_path / "report"))
    assert "sweeps" in spark.read.text(str(tmp_path / "report")).first()[0]


def test_udtf_and_small_components(spark):
    spark.udtf.register("cut_reads", udfs.cut_reads_udtf())
    assert [r.seq for r in spark.sql("select * from cut_reads(7L, 'ACGTACGT', 4, 2)").collect()] == ["ACGT", "GTAC", "ACGT"]
    edges = spark.createDataFrame([(1, 2, 0), (2, 3, 0), (7, 8, 1)], "src long, dst long, g int")
    assert labels_of(udfs.small_components(edges, "g")) == {1: 1, 2: 1, 3: 1, 7: 7, 8: 7}
    labels = spark.createDataFrame([(1, 1), (2, 1), (5, 5)], "id long, component long")
    assert {r.component: r.x for r in labels.groupBy("component").agg(udfs.component_checksum()("id").alias("x")).collect()} == {1: 3, 5: 5}


def test_incremental_bins_stream(spark, tmp_path):
    rng = random.Random(2)
    rows = [(i, "".join(rng.choice("ACGT") for _ in range(12))) for i in range(24)]
    folder = tmp_path / "in"
    reads_frame(spark, rows[:12]).coalesce(1).write.parquet(str(folder))
    store = BinStore(spark, f"file://{tmp_path}/store", k=5)

    def drain():
        stream = spark.readStream.schema("read_id long, seq string, origin long").parquet(str(folder))
        incremental_bins(stream, store, str(tmp_path / "cp")).awaitTermination()

    drain()
    reads_frame(spark, rows[12:]).coalesce(1).write.mode("append").parquet(str(folder))
    drain()
    kmers = {}
    for i, s in rows:
        for j in range(len(s) - 4):
            kmers.setdefault(s[j : j + 5], []).append(i)
    want = union_find([i for i, _ in rows], [(v[0], x) for v in kmers.values() for x in v[1:]])
    assert {r.read_id: r.component for r in store.bins().collect()} == want
    assert store.add(reads_frame(spark, rows), 0) is False


def test_event_streams(spark, sf, tmp_path):
    table = spark.read.parquet(f"{sf}/events.parquet").limit(200).withColumn("ts", F.col("ts").cast("timestamp"))
    table.coalesce(1).write.parquet(str(tmp_path / "e"))
    stream = spark.readStream.schema(table.schema).parquet(str(tmp_path / "e"))
    for name, df, mode in (("links", chain_links(stream), "append"), ("hours", tumbling_windows(stream, delay="3650 days"), "complete")):
        df.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", str(tmp_path / name)).trigger(availableNow=True).start().awaitTermination()
    rows = spark.read.parquet(str(tmp_path / "e")).collect()
    users = {}
    for r in sorted(rows, key=lambda r: (r.ts, r.event_id)):
        users.setdefault(r.user_id, []).append(r.event_id)
    want = {(a, b) for v in users.values() for a, b in zip(v, v[1:], strict=False)}
    assert {(r.src, r.dst) for r in spark.table("links").collect()} == want
    assert spark.table("hours").agg(F.sum("events")).first()[0] == 200
