"""Ancestor of the sweeps: hook roots to smaller roots, shortcut to grandparents."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F

from readbins import runtime
from readbins.operators import triples
from readbins.plans import bfs
from readbins.plans.report import LabelResult, RunReport


def label(vertices: DataFrame | None, edges: DataFrame, *, max_rounds: int = 200) -> LabelResult:
    """A parent table; each round hooks every tree to the smallest neighbouring parent and halves paths."""
    began, report = time.monotonic(), RunReport(variant="hooking")
    arcs = runtime.cut(bfs.both_ways(edges), "arcs")
    parent = runtime.cut(triples.all_vertices(vertices, edges).select("id", F.col("id").alias("parent")), "parents")
    for i in range(max_rounds):
        ps = parent.select(F.col("id").alias("s"), F.col("parent").alias("ps"))
        pt = parent.select(F.col("id").alias("t"), F.col("parent").alias("pt"))
        hooks = arcs.join(ps, "s").join(pt, "t").filter("pt < ps").groupBy(F.col("ps").alias("id")).agg(F.min("pt").alias("hook"))
        hooked = runtime.cut(parent.join(hooks, "id", "left").select("id", "parent", F.least("parent", F.coalesce("hook", "parent")).alias("next")), "hooked")
        up = hooked.select(F.col("id").alias("next"), F.col("next").alias("grand"))
        seen = Observation(f"hook-{i}")
        new = hooked.join(up, "next").select("id", F.least("next", "grand").alias("parent_new"), F.col("parent").alias("parent_old")).observe(seen, F.coalesce(F.max(F.col("parent_new") != F.col("parent_old")), F.lit(False)).alias("moved"), F.count(F.lit(1)).alias("rows"))
        parent = runtime.cut(new.select("id", F.col("parent_new").alias("parent"), "parent_old"), "parents").select("id", "parent")
        report.sweeps.append({"sweep": i, "rows": seen.get["rows"], "seconds": time.monotonic() - began})
        if not seen.get["moved"]:
            report.seconds = time.monotonic() - began
            return LabelResult(parent.select("id", F.col("parent").alias("component")), report)
    raise RuntimeError("max_rounds reached")
