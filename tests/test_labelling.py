import math
import random

import pytest
from pyspark.sql import functions as F

from readbins import verify
from readbins.operators import completion, scans, sorter, sweep, triples
from readbins.functions import udfs
from readbins.plans import bfs, flooding, hooking, hybrid, labeler
from tests.helpers import labels_of, union_find

EDGE = "src long, dst long"


def frame(spark, edges):
    return spark.createDataFrame(edges, EDGE)


def ids(spark, vertices):
    return spark.createDataFrame([(v,) for v in vertices], "id long")


def many_graphs(count, seed=3):
    """Random graphs side by side in one id space: one Spark run checks them all."""
    rng, edges, vertices = random.Random(seed), [], []
    for g in range(count):
        base, n = g * 100, rng.randint(1, 40)
        vertices += [base + i for i in range(n)]
        edges += [(base + rng.randrange(n), base + rng.randrange(n)) for _ in range(rng.randint(0, 2 * n))]
    return vertices, edges


@pytest.mark.parametrize(("variant", "layout", "mode", "policy"), [("full", "payload", "hash", "partial_agg"), ("active", "split", "hash", "single_exchange"), ("balanced", "payload", "hash", "partial_agg"), ("active", "payload", "sorted", "partial_agg")])
def test_variants_on_200_random_graphs(spark, variant, layout, mode, policy):
    vertices, edges = many_graphs(200)
    got = labeler.label_components(ids(spark, vertices), frame(spark, edges), variant=variant, layout=layout, mode=mode, options=labeler.Options(policy=policy))
    assert labels_of(got.labels) == union_find(vertices, edges)


def test_tail_and_shuffled_ids(spark):
    vertices, edges = many_graphs(60, seed=8)
    want = union_find(vertices, edges)
    for options in (labeler.Options(tail_rows=10**6), labeler.Options(shuffle_ids=True)):
        got = labeler.label_components(ids(spark, vertices), frame(spark, edges), layout="split", options=options)
        assert labels_of(got.labels) == want


def test_path_and_island_trace(spark):
    got = labeler.label_components(ids(spark, [9]), frame(spark, [(1, 2), (2, 3)]), variant="active", layout="payload")
    assert labels_of(got.labels) == {1: 1, 2: 1, 3: 1, 9: 9}
    assert got.report.sweeps_used == 5
    assert got.report.initial_triples == 8


def test_first_sweep_rows(spark):
    state = triples.from_graph(ids(spark, [9]), frame(spark, [(1, 2), (2, 3)]))
    rows = {(r.p, r.q, r.u) for r in sweep.rewrite(sweep.attach_summary(state), False).collect()}
    assert rows == {(1, 1, 1), (2, 1, 1), (1, 1, 2), (2, 1, 2), (3, 1, 2), (2, 2, 3), (3, 2, 3), (9, 9, 9), (2, 1, None), (1, 2, None), (3, 2, None), (2, 3, None)}


def test_edge_cases(spark):
    assert labels_of(labeler.label_components(None, frame(spark, [])).labels) == {}
    assert labels_of(labeler.label_components(ids(spark, [5, 7]), frame(spark, [])).labels) == {5: 5, 7: 7}
    big = (1 << 62) - 5
    got = labeler.label_components(ids(spark, [1]), frame(spark, [(2, 2), (3, 4), (4, 3), (3, 4), (-8, big)]))
    assert labels_of(got.labels) == {1: 1, 2: 2, 3: 3, 4: 3, -8: -8, big: -8}
    with pytest.raises(Exception, match="NULL end"):
        labeler.label_components(None, frame(spark, [(1, None)]))
    with pytest.raises(RuntimeError):
        labeler.label_components(None, frame(spark, [(i, i + 1) for i in range(50)]), options=labeler.Options(max_sweeps=2))


@pytest.mark.parametrize("shuffled", [False, True])
def test_sweep_bound_on_chains(spark, shuffled):
    n = 1000
    got = labeler.label_components(None, spark.range(n - 1).select(F.col("id").alias("src"), (F.col("id") + 1).alias("dst")), variant="active", layout="split", options=labeler.Options(shuffle_ids=shuffled))
    assert got.labels.agg(F.max("component"), F.count("id")).first() == (0, n)
    assert got.report.sweeps_used <= 2 * math.ceil(math.log2(n)) + 4
    assert got.report.peak_ratio <= math.log2(n)


def test_invariants_over_sweeps(spark):
    vertices, edges = many_graphs(20, seed=5)
    want = union_find(vertices, edges)
    state = triples.from_graph(ids(spark, vertices), frame(spark, edges))
    assert verify.triples_preserve(frame(spark, edges), state).isEmpty()
    before = None
    for _ in range(4):
        rows = [(r.p, r.q) for r in state.collect()]
        held = union_find([], rows)
        assert all(want[a] == want[b] for a, b in rows)
        groups = len(held)
        assert before is None or groups <= before
        before = groups
        state = spark.createDataFrame(sweep.rewrite(sweep.attach_summary(state), False).collect(), state.schema)


def test_settled_slices_hold_whole_components(spark):
    vertices, edges = many_graphs(30, seed=6)
    want = union_find(vertices, edges)
    state, seen = triples.from_graph(ids(spark, vertices), frame(spark, edges)), {}
    for _ in range(4):
        joined = spark.createDataFrame(sweep.attach_summary(state).collect(), sweep.attach_summary(state).schema)
        done, _ = completion.split(joined)
        for r in done.collect():
            seen[r.id] = r.component
        state = sweep.rewrite(joined, True)
    assert seen and all(want[k] == v for k, v in seen.items())
    whole = {c for c in seen.values()}
    assert {v for v, c in want.items() if c in whole} == set(seen)


def test_baselines_agree(spark):
    edges = [(i, i + 1) for i in range(0, 12)] + [(20, 21), (21, 22), (30, 30), (2, 9)]
    want = union_find([], edges)
    for method in (bfs.components_by_seed, hooking.label, flooding.label, hybrid.label):
        assert labels_of(method(None, frame(spark, edges)).labels) == want
    with pytest.raises(RuntimeError, match="components"):
        bfs.components_by_seed(None, frame(spark, [(i * 2, i * 2 + 1) for i in range(4)]), max_components=2)


def test_border_scans_and_summaries(spark):
    rows = [(p, q, None, False) for p, q in [(1, 9), (1, 4), (1, 7), (1, 2), (2, 8), (2, 5), (3, 3), (4, 1)]]
    ordered = spark.createDataFrame(rows, "p long, q long, u long, quiet boolean").repartitionByRange(4, "p", "q").sortWithinPartitions("p", "q")
    want = {1: 2, 2: 5, 3: 3, 4: 1}
    for borders in (scans.task_borders(scans.task_partials(ordered)), udfs.borders_of(udfs.task_summaries(ordered))):
        got = scans.boundary_minima(borders).collect()
        assert got
        for r in got:
            assert r.first_min == want[r.first_p] and r.last_min == want[r.last_p]


def test_regular_splitters_balance(spark):
    df = spark.range(10_000).select((F.col("id") * F.col("id") % 7919).alias("v"))
    cuts = sorter.regular_splitters(df, "v", 8)
    sizes = [r["count"] for r in df.groupBy(sorter.assign_range("v", cuts).alias("r")).count().collect()]
    assert len(sizes) == 8 and max(sizes) <= 2 * 10_000 / 8


def test_load_is_even_when_balanced(spark):
    edges = [(i * 10, i * 10 + j) for i in range(300) for j in range(1, 1 + i % 7)] + [(5000 + i, 5001 + i) for i in range(0, 200)]
    runs = {v: labeler.label_components(None, frame(spark, edges), variant=v, options=labeler.Options(track_load=True, tasks=6)).report for v in ("active", "balanced")}
    assert sum(x["skew"] for x in runs["balanced"].load) <= sum(x["skew"] for x in runs["active"].load) + 1e-9
    assert runs["active"].sweeps[-1]["rows"] < runs["active"].sweeps[0]["rows"]


def test_resume_from_a_sweep(spark, tmp_path):
    edges = spark.createDataFrame([(i, i + 1) for i in range(20)] + [(i, i + 1) for i in range(40, 43)] + [(70, 71)], "src long, dst long")
    for variant in ("full", "active"):
        home = f"file://{tmp_path}/{variant}"
        first = labels_of(labeler.label_components(None, edges, variant=variant, layout="split", options=labeler.Options(keep_sweeps=True, home=home)).labels)
        assert labels_of(labeler.resume(spark, home, 2, variant).labels) == first == union_find([], [(r.src, r.dst) for r in edges.collect()])
