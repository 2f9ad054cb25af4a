import random

import pyarrow as pa
import pyarrow.parquet as pq
import pytest

import __spark_entry__ as entry
from readbins.operators import blocks, triples
from readbins.plans import labeler
from tests.helpers import labels_of, union_find
from tests.test_labelling import frame, ids, many_graphs


@pytest.fixture
def small(monkeypatch):
    """Ranges, blocks and entries so small that buckets span many of each."""
    monkeypatch.setattr(blocks, "RANGE", 40)
    monkeypatch.setattr(blocks, "BLOCK", 16)
    monkeypatch.setattr(blocks, "most_of", lambda rows, tasks: 5)


@pytest.fixture(scope="module")
def graph():
    """Random graphs and a star whose bucket is larger than a range, with negative and large ids."""
    vertices, edges = many_graphs(25, seed=4)
    rng = random.Random(2)
    return vertices, edges + [(9000 + i, 9000) for i in range(1, 200)] + [(9000 + rng.randrange(200), 9300 + i) for i in range(90)] + [(-5, (1 << 62) - 3), (-5, -9)]


@pytest.mark.parametrize(("variant", "layout"), [("full", "payload"), ("active", "payload"), ("balanced", "split")])
def test_sorted_sweeps_go_as_hashed_ones(spark, small, graph, variant, layout):
    vertices, edges = graph
    runs = {m: labeler.label_components(ids(spark, vertices), frame(spark, edges), variant=variant, layout=layout, mode=m, options=labeler.Options(track_load=True, tasks=3)) for m in ("hash", "sorted")}
    assert labels_of(runs["sorted"].labels) == labels_of(runs["hash"].labels) == union_find(vertices, edges)
    counts = ("rows", "non_root", "settled", "quiet", "links", "open")
    assert [[s[k] for k in counts] for s in runs["sorted"].report.sweeps] == [[s[k] for k in counts] for s in runs["hash"].report.sweeps]
    assert [x["mean"] for x in runs["sorted"].report.load] == [x["mean"] for x in runs["hash"].report.load]


def test_a_sorted_sweep_shuffles_rows_once(spark, graph):
    state = triples.from_graph(None, frame(spark, graph[1]))
    rows = state.count()
    made = labeler._sorted_join(blocks.from_rows(spark.createDataFrame(state.collect(), state.schema)), rows, 3, True)
    plan = made._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange") == 1 and "Join" not in plan


def test_load_stats_count_all_rows(spark, tmp_path):
    """Loads of the queries are those of the sweeps by hash, and even where balanced."""
    rng = random.Random(5)
    lines = [(rng.randrange(3000), rng.randrange(900)) for _ in range(6000)]
    pq.write_table(pa.table({"l_orderkey": [x for x, _ in lines], "l_partkey": [y for _, y in lines], "l_quantity": [1.0] * len(lines)}), tmp_path / "lineitem.parquet")
    edges = entry.workloads.order_part(None)(spark, str(tmp_path))
    want = labeler.label_components(None, edges, variant="active", options=labeler.Options(track_load=True, tasks=12)).report.load
    for name in ("load_stats_active", "load_stats_balanced"):
        got = entry.queries()[name](spark, str(tmp_path)).orderBy("sweep").collect()
        assert [(r.sweep, r.mean_rows) for r in got] == [(x["sweep"], x["mean"]) for x in want]
        assert all(r.min_rows <= r.mean_rows <= r.max_rows for r in got)
    assert all(r.max_rows - r.min_rows <= 24 for r in got)


def test_resume_behind_a_sorted_sweep(spark, tmp_path):
    edges = [(i, i + 1) for i in range(20)] + [(i, i + 1) for i in range(40, 43)] + [(70, 71)]
    for variant in ("full", "active"):
        home = f"file://{tmp_path}/{variant}"
        first = labeler.label_components(None, frame(spark, edges), variant=variant, mode="sorted", options=labeler.Options(keep_sweeps=True, home=home, tasks=3))
        assert labels_of(first.labels) == labels_of(labeler.resume(spark, home, 2, variant).labels) == union_find([], edges)


def test_tail_of_sorted_sweeps(spark, graph):
    got = labeler.label_components(None, frame(spark, graph[1]), variant="active", mode="sorted", options=labeler.Options(tail_rows=10**6))
    assert labels_of(got.labels) == union_find([], graph[1])
