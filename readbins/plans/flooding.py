"""Control: every vertex takes the smallest label of its neighbours, once a round."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F

from readbins import runtime
from readbins.operators import triples
from readbins.plans import bfs
from readbins.plans.report import LabelResult, RunReport


def label(vertices: DataFrame | None, edges: DataFrame, *, max_rounds: int = 500) -> LabelResult:
    """As many rounds as the diameter; raises beyond ``max_rounds``."""
    began, report = time.monotonic(), RunReport(variant="flooding")
    arcs = runtime.cut(bfs.both_ways(edges), "arcs")
    held = runtime.cut(triples.all_vertices(vertices, edges).select("id", F.col("id").alias("component")), "flood")
    for i in range(max_rounds):
        heard = arcs.join(held.select(F.col("id").alias("s"), "component"), "s").groupBy(F.col("t").alias("id")).agg(F.min("component").alias("heard"))
        seen = Observation(f"flood-{i}")
        new = held.join(heard, "id", "left").select("id", "component", F.least("component", F.coalesce("heard", "component")).alias("next"))
        new = new.observe(seen, F.coalesce(F.max(F.col("next") < F.col("component")), F.lit(False)).alias("moved"), F.count(F.lit(1)).alias("rows"))
        held = runtime.cut(new.select("id", F.col("next").alias("component"), F.col("component").alias("old")), "flood").select("id", "component")
        report.sweeps.append({"sweep": i, "rows": seen.get["rows"], "seconds": time.monotonic() - began})
        if not seen.get["moved"]:
            report.seconds = time.monotonic() - began
            return LabelResult(held, report)
    raise RuntimeError("max_rounds reached")
