"""Component labelling by group-minimum sweeps: a driver loop around one bounded plan per sweep."""

from __future__ import annotations

import time
from collections.abc import Iterator
from dataclasses import dataclass, replace

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from readbins import runtime
from readbins.operators import balance, blocks, completion, labels, scans, sweep, triples
from readbins.plans.report import LabelResult, RunReport

VARIANTS = ("full", "active", "balanced")


@dataclass
class Options:
    max_sweeps: int = 100
    policy: str = "partial_agg"
    shuffle_ids: bool = False
    tasks: int | None = None
    #: Live rows that one task may finish by union-find; 0: sweeps to the end.  Exact either way.
    tail_rows: int = 0
    track_load: bool = False
    keep_sweeps: bool = False
    #: Where sweeps are written, and the sweep a run goes on with.
    home: str | None = None
    first_sweep: int = 0


#: Largest file of a sweep against the mean one, from which ``balanced`` deals rows anew.
SKEW = 1.3

MASK = (1 << 62) - 1
ODD = 0x1D8E4E27C47D124F & MASK | 1


def scramble(column: F.Column) -> F.Column:
    """A bijection of 62-bit ids that breaks any order along chains: odd multiplier, xor-shift."""
    low = column.bitwiseAND(F.lit((1 << 31) - 1))
    high = F.shiftrightunsigned(column, 31).bitwiseAND(F.lit((1 << 31) - 1))
    m_low, m_high = ODD & ((1 << 31) - 1), ODD >> 31
    cross = (low * F.lit(m_high) + high * F.lit(m_low)).bitwiseAND(F.lit((1 << 31) - 1))
    carry = low * F.lit(m_low)
    mixed = (F.shiftleft(cross, 31) + carry).bitwiseAND(F.lit(MASK))
    return mixed.bitwiseXOR(F.shiftrightunsigned(mixed, 29))


def run(state: DataFrame, variant: str = "balanced", mode: str = "hash", options: Options | None = None, report: RunReport | None = None) -> LabelResult:
    """Sweeps ``state`` (rows ``p, q, u, quiet``) until every bucket is its own minimum.

    Each sweep is one job: the joined state is written, settled rows apart from live ones, its counters ride along, and the
    stop test comes before the rewrite, which stays a lazy projection of the next sweep.  Settled slices stay where their
    sweep wrote them.  ``balanced`` deals rows anew where the sweep before left tasks unevenly filled (``SKEW``).  With
    ``report.settled_paths`` and ``keep_sweeps`` a run can go on from any sweep (``resume``).  Labels are NULL-free:
    (payload, component).  Sorted mode sweeps blocks of rows.
    """
    if variant not in VARIANTS:
        raise ValueError(f"unknown variant {variant!r}")
    options = options or Options()
    report = report or RunReport(variant=variant)
    spark, began = state.sparkSession, time.monotonic()
    home = options.home or runtime.scratch_path(spark, f"sweeps-{variant}")
    settled: list[DataFrame] = [_labels(spark.read.parquet(p)) for p in report.settled_paths]
    skew, schema, held = 1.0, None, 0
    if "data" in state.columns:
        mode = "sorted"
    if mode == "sorted":
        n = options.tasks or runtime.default_parallelism(spark)
        if "data" not in state.columns:
            state = runtime.cut(blocks.from_rows(state), "start", f"{home}/start")
        held = blocks.rows_held(state)
    for i in range(options.first_sweep, options.max_sweeps):
        at = time.monotonic()
        if mode == "sorted":
            joined = _sorted_join(state, held, n, variant != "full")
        else:
            joined = sweep.attach_summary(state, options.policy, options.tasks)
        if variant == "balanced" and (skew >= SKEW or options.tasks):
            joined = balance.spread(joined, n if mode == "sorted" else options.tasks)
        joined, seen = completion.watch(joined, f"sweep-{i}")
        if options.track_load:
            joined = joined.withColumn("task", F.spark_partition_id())
        path, schema = f"{home}/sweep={i}", joined.drop("part").schema if variant != "full" else joined.schema
        if variant == "full":
            joined = runtime.cut(joined, "sweep", path)
        else:
            if mode != "sorted":
                done = completion.settles() & F.col("u").isNotNull()
                joined = joined.withColumn("part", F.when(done, "settled").when(completion.settles(), "gone").otherwise("live"))
            runtime.write_parts(joined, path, "part")
            joined = runtime.reread_part(spark, f"{path}/part=live", schema)
        counters = dict(seen.get)
        held = counters["rows"]
        sizes = runtime.file_sizes(spark, path if variant == "full" else f"{path}/part=live")
        skew = max(sizes) * len(sizes) / sum(sizes) if sum(sizes) else 1.0
        if options.track_load:
            _track(joined, report, i, options)
            joined = joined.drop("task")
        report.sweeps.append({"sweep": i, **counters, "skew": round(skew, 3), "bytes": sum(sizes), "seconds": time.monotonic() - at})
        if variant != "full" and counters["settled"] and runtime.exists(spark, f"{path}/part=settled"):
            report.settled_paths.append(f"{path}/part=settled")
            settled.append(_labels(runtime.reread(spark, f"{path}/part=settled", schema)))
        if not counters["rows"] or completion.all_roots(counters):
            last = _labels(joined)
            report.seconds = time.monotonic() - began
            return LabelResult(labels.collect([*settled, last]), report)
        if counters["rows"] <= options.tail_rows:
            report.seconds = time.monotonic() - began
            return LabelResult(labels.collect([*settled, finish_tail(_rows(joined))]), report)
        state = sweep.rewrite(joined, drop_settled=variant != "full")
        if mode == "sorted" and i == options.first_sweep:
            runtime.remove(spark, f"{home}/start")
        if i > options.first_sweep and not options.keep_sweeps:
            for part in ("live", "gone") if variant != "full" else ("",):
                runtime.remove(spark, f"{home}/sweep={i - 1}" + f"/part={part}" * bool(part))
    raise RuntimeError(f"not finished after {options.max_sweeps} sweeps; no partial labels are returned")


def resume(spark: SparkSession, home: str, sweep_number: int, variant: str = "active", report: RunReport | None = None, options: Options | None = None) -> LabelResult:
    """Goes on behind sweep ``sweep_number`` of a run with ``keep_sweeps`` below ``home``, whose driver was lost.

    Later sweeps below ``home`` are written anew.
    """
    options = replace(options or Options(), home=home, first_sweep=sweep_number + 1, keep_sweeps=True)
    report = report or RunReport(variant=variant)
    path = f"{home}/sweep={sweep_number}"
    if variant == "full":
        return run(sweep.rewrite(spark.read.parquet(path), drop_settled=False), variant, options=options, report=report)
    report.settled_paths = [p for i in range(sweep_number + 1) if runtime.exists(spark, p := f"{home}/sweep={i}/part=settled")]
    return run(sweep.rewrite(spark.read.parquet(f"{path}/part=live"), drop_settled=True), variant, options=options, report=report)


def finish_tail(joined: DataFrame) -> DataFrame:
    """Labels of the few live rows left, in one task; the caller has checked how many they are."""

    def one(frame: pd.DataFrame) -> pd.DataFrame:
        parent: dict[int, int] = {}

        def find(x: int) -> int:
            while parent.setdefault(x, x) != x:
                parent[x] = parent[parent[x]]
                x = parent[x]
            return x

        for p, q in zip(frame["p"].tolist(), frame["q"].tolist(), strict=True):
            a, b = find(p), find(q)
            if a != b:
                parent[max(a, b)] = min(a, b)
        held = frame[frame["u"].notna()]
        return pd.DataFrame({"id": held["u"].astype("int64"), "component": [find(p) for p in held["p"].tolist()]}).astype({"component": "int64"})

    known = joined.select("p", "q", F.coalesce("u", F.lit(0)).alias("v"), F.col("u").isNotNull().alias("has"))

    def whole(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        held = list(frames)
        if held:
            frame = pd.concat(held)
            yield one(pd.DataFrame({"p": frame["p"], "q": frame["q"], "u": frame["v"].astype("object").where(frame["has"], None)}))

    return known.coalesce(1).mapInPandas(whole, "id long, component long")


def _track(joined: DataFrame, report: RunReport, i: int, options: Options) -> None:
    held = joined.groupBy("task").agg((F.sum("rows") if "rows" in joined.columns else F.count(F.lit(1))).alias("count")).agg(F.min("count"), F.avg("count"), F.max("count"), F.count(F.lit(1)), F.sum("count")).first()
    n = options.tasks or held[3]
    if held[4]:
        report.load.append({"sweep": i, "min": held[0] if held[3] >= n else 0, "mean": held[4] / n, "max": held[2], "skew": held[2] * n / held[4]})


def _rows(joined: DataFrame) -> DataFrame:
    return blocks.unpacked(joined) if "data" in joined.columns else joined


def _labels(joined: DataFrame) -> DataFrame:
    """(id, component) of payload rows."""
    return _rows(joined).filter("u is not null").select(F.col("u").alias("id"), F.col("p").alias("component"))


def _sorted_join(state: DataFrame, rows: int, n: int, apart: bool) -> DataFrame:
    """Sorted mode: one exchange by ranges of (p, q, u), after which each task finds the buckets of its ranges by a scan.

    Buckets that a splitter cuts span ranges: their partial minima are settled by the two scans before the exchange.
    """
    splitters = blocks.even_splitters(state, rows, blocks.ranges_of(rows, n))
    known = _border_buckets(state, splitters) if splitters else []
    return sweep.sorted_mode(state, n, splitters).mapInArrow(blocks.attach(known, blocks.most_of(rows, n), n, apart), blocks.SORTED)


def _border_buckets(state: DataFrame, splitters: list[tuple]) -> list[tuple[int, int, int, bool]]:
    """(p, mn, mx, was_quiet) of the buckets of splitters, in order."""
    parts = blocks.border_parts(state, splitters).collect()
    found: dict[int, list] = {}
    for r in parts:
        old = found.setdefault(r.p, [r.mn, r.mx, r.was_quiet])
        found[r.p] = [r.mn, max(old[1], r.mx), old[2] or r.was_quiet]
    ends = state.sparkSession.createDataFrame([(r.task, r.p, r.mn) for r in parts], "task long, p long, mn long")
    for r in scans.boundary_minima(scans.task_borders(ends)).collect():
        found[r.first_p][0], found[r.last_p][0] = r.first_min, r.last_min
    return [(p, *found[p]) for p in sorted(found)]


def label_components(vertices: DataFrame | None, edges: DataFrame, *, variant: str = "balanced", layout: str = "payload", mode: str = "hash", options: Options | None = None) -> LabelResult:
    """(id, component) with component = smallest id of its component, for any undirected graph.

    Isolated vertices keep themselves; self-loops, repeated and reversed edges change nothing; endpoints that are not
    listed are added; a NULL end raises.
    """
    options = options or Options()
    report = RunReport(variant=variant, layout=layout)
    names = None
    if options.shuffle_ids:
        edges = edges.select(F.col("src").cast("long"), F.col("dst").cast("long"))
        names = triples.all_vertices(vertices, edges).select(F.col("id").alias("original"), scramble(F.col("id")).alias("id"))
        edges = edges.select(scramble(F.col("src")).alias("src"), scramble(F.col("dst")).alias("dst"))
        vertices = None if vertices is None else vertices.select(scramble(F.col("id").cast("long")).alias("id"))
    began = time.monotonic()
    state = runtime.cut(triples.from_graph(vertices, edges, layout), "triples")
    report.load_seconds = time.monotonic() - began
    result = run(state, variant, mode, options, report)
    if names is not None:
        held = result.labels.join(names, "id")
        least = held.groupBy("component").agg(F.min("original").alias("least"))
        result = LabelResult(held.join(least, "component").select(F.col("original").alias("id"), F.col("least").alias("component")), report)
    return result
