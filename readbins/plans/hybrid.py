"""Search for the giant component first, sweeps for the rest."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from readbins import runtime
from readbins.operators import triples
from readbins.plans import bfs, labeler
from readbins.plans.report import LabelResult


def label(vertices: DataFrame | None, edges: DataFrame, *, seed: str | int = "max_degree", options: labeler.Options | None = None) -> LabelResult:
    """A search from ``seed`` (the vertex of highest degree) takes its component; the sweeps label what is left."""
    arcs = runtime.cut(bfs.both_ways(edges), "arcs")
    every = runtime.cut(triples.all_vertices(vertices, edges), "vertices")
    if seed == "max_degree":
        top = arcs.groupBy("s").count().orderBy(F.desc("count"), "s").first()
        if top is None:
            return labeler.label_components(vertices, edges, options=options)
        seed = top["s"]
    found, _ = bfs.component_of(arcs, int(seed))
    giant = runtime.cut(found.select("id"), "giant")
    least = giant.agg(F.min("id").alias("component"))
    rest_v = every.join(giant, "id", "left_anti")
    rest_e = arcs.filter("s > t").join(giant.select(F.col("id").alias("s")), "s", "left_anti").select(F.col("s").alias("src"), F.col("t").alias("dst"))
    rest = labeler.label_components(rest_v, rest_e, variant="balanced", layout="split", options=options)
    labels = giant.join(least, F.lit(True)).select("id", "component").unionByName(rest.labels)
    return LabelResult(labels, rest.report)
