"""Links joined within chunks, so that sweeps only carry what connects chunks.

A chunk's links become stars to the smallest id of each of its components.  An id of a single chunk takes its star's label;
ids of several chunks connect the stars, and only their links go through the sweeps.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Links of a chunk; rows of a batch.
CHUNK, ROWS = 1 << 21, 1 << 16


def stars_of(src: np.ndarray, dst: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(ids, smallest id of the component of each) over the links (src, dst)."""
    every = np.sort(np.concatenate([src, dst]))
    ids = every[np.append(True, every[1:] != every[:-1])[: len(every)]]
    a, b = np.searchsorted(ids, src), np.searchsorted(ids, dst)
    parent = np.arange(len(ids))
    while len(a):
        low, high = np.minimum(parent[a], parent[b]), np.maximum(parent[a], parent[b])
        open_ = low != high
        a, b, low, high = a[open_], b[open_], low[open_], high[open_]
        np.minimum.at(parent, high, low)
        while (up := parent[parent]).tobytes() != parent.tobytes():
            parent = up
    return ids, ids[parent]


def chunk_stars(links: DataFrame) -> DataFrame:
    """(id, root): every id of a chunk of (src, dst) once, with the smallest id that the chunk connects it to.

    Chunks are ranges of src, where links of neighbours meet."""

    def give(src: list, dst: list) -> Iterator[pa.RecordBatch]:
        ids, roots = stars_of(np.concatenate(src), np.concatenate(dst))
        for i in range(0, len(ids), ROWS):
            yield pa.RecordBatch.from_arrays([pa.array(ids[i : i + ROWS]), pa.array(roots[i : i + ROWS])], ["id", "root"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        src, dst, held = [], [], 0
        for batch in batches:
            src.append(batch["src"].to_numpy())
            dst.append(batch["dst"].to_numpy())
            held += batch.num_rows
            if held >= CHUNK:
                yield from give(src, dst)
                src, dst, held = [], [], 0
        if held:
            yield from give(src, dst)

    return links.repartitionByRange("src").sortWithinPartitions("src").mapInArrow(run, "id long, root long")


def connecting(stars: DataFrame) -> DataFrame:
    """(src, dst): links to the roots from ids that several chunks hold."""
    several = stars.groupBy("id").agg(F.count(F.lit(1)).alias("n")).filter("n > 1").select("id")
    return stars.filter("id <> root").join(several, "id", "left_semi").select(F.col("id").alias("src"), F.col("root").alias("dst")).distinct()


def expand(stars: DataFrame, labels: DataFrame) -> DataFrame:
    """(id, component) of every id of the stars, from labels (id, component) over the connecting links."""
    held = stars.groupBy("id").agg(F.min("root").alias("root"))
    named = labels.select(F.col("id").alias("root"), "component")
    return held.join(named, "root", "left").select("id", F.coalesce("component", "root").alias("component"))
