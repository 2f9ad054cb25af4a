"""Baseline: breadth-first search from one seed after another."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from readbins import runtime
from readbins.operators import triples
from readbins.plans.report import LabelResult, RunReport


def both_ways(edges: DataFrame) -> DataFrame:
    return triples.clean_edges(edges).select(F.explode(F.array(F.struct(F.col("src").alias("s"), F.col("dst").alias("t")), F.struct(F.col("dst").alias("s"), F.col("src").alias("t")))).alias("e")).select("e.*")


def component_of(arcs: DataFrame, seed: int, max_levels: int = 10_000) -> tuple[DataFrame, int]:
    """(id, level) of everything reachable from ``seed``, and the number of levels.  Two joins a level."""
    spark = arcs.sparkSession
    frontier = runtime.cut(spark.createDataFrame([(int(seed), 0)], "id long, level int"), "bfs")
    visited, level = [frontier], 0
    while level < max_levels:
        level += 1
        seen = visited[0]
        for more in visited[1:]:
            seen = seen.unionByName(more)
        reached = arcs.join(frontier, F.col("s") == F.col("id")).select(F.col("t").alias("id")).distinct().join(seen.select("id"), "id", "left_anti")
        frontier = runtime.cut(reached.withColumn("level", F.lit(level)), "bfs")
        if frontier.isEmpty():
            return seen, level - 1
        visited.append(frontier)
        if len(visited) > 16:
            visited = [runtime.cut(seen.unionByName(frontier), "bfs-seen")]
    raise RuntimeError("max_levels reached")


def components_by_seed(vertices: DataFrame | None, edges: DataFrame, *, max_components: int = 200) -> LabelResult:
    """Labels by repeated search from the smallest unvisited vertex; raises beyond ``max_components``."""
    began, report = time.monotonic(), RunReport(variant="bfs")
    arcs = runtime.cut(both_ways(edges), "arcs")
    left = runtime.cut(triples.all_vertices(vertices, edges), "unvisited")
    parts = []
    while (seed := left.agg(F.min("id")).first()[0]) is not None:
        if len(parts) == max_components:
            raise RuntimeError(f"more than {max_components} components; search by seed is the wrong method here")
        at = time.monotonic()
        found, levels = component_of(arcs, seed)
        part = runtime.cut(found.select("id", F.lit(int(seed)).cast("long").alias("component")), "bfs-part")
        left = runtime.cut(left.join(part, "id", "left_anti"), "unvisited")
        parts.append(part)
        report.sweeps.append({"sweep": len(parts) - 1, "rows": 0, "members": part.count(), "levels": levels, "seconds": time.monotonic() - at})
    labels = parts[0] if parts else left.select("id", F.col("id").alias("component"))
    for more in parts[1:]:
        labels = labels.unionByName(more)
    report.seconds = time.monotonic() - began
    return LabelResult(labels, report)
