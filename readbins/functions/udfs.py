"""Python surface: Arrow packing, a reads table function, small-component finisher, checksums."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf, udtf

from readbins.functions.sequences import ROOM


def pack_kmers(k: int = 31):
    """Vectorised UDF: sequence -> packed k-mers in order; substrings with other letters are left out."""
    code = np.full(256, 255, np.uint8)
    code[[65, 67, 71, 84]] = range(4)

    @pandas_udf("array<long>")
    def pack(seqs: pd.Series) -> pd.Series:
        def one(seq):
            values = code[np.frombuffer((seq or "").encode(), np.uint8)]
            n = len(values) - k + 1
            if n <= 0:
                return np.zeros(0, np.int64)
            out = np.zeros(n, np.int64)
            for j in range(k):
                out = (out << 2) | (values[j : j + n] & 3)
            bad = np.concatenate([[0], np.cumsum(values > 3)])
            return out[bad[k:] == bad[:-k]]

        return seqs.map(one)

    return pack


def cut_reads_udtf():
    """Table function (doc_id, seq, length, step) -> (read_id, seq)."""

    @udtf(returnType="read_id long, seq string")
    class CutReads:
        def eval(self, doc_id: int, seq: str, length: int, step: int):
            if seq:
                last = max(0, len(seq) - length)
                if -(-last // step) >= ROOM:
                    raise ValueError(f"a document has more than {ROOM} reads")
                for j in range(-(-last // step) + 1):
                    at = min(j * step, last)
                    yield doc_id * ROOM + j, seq[at : at + length]

    return CutReads


def small_components(edges: DataFrame, group: str, cap: int = 100_000) -> DataFrame:
    """(id, component) by union-find within groups known to hold whole components; a group above ``cap`` edges raises."""

    def one(frame: pd.DataFrame) -> pd.DataFrame:
        if len(frame) > cap:
            raise ValueError("a group is too large for one task")
        parent: dict[int, int] = {}

        def find(x):
            parent.setdefault(x, x)
            while parent[x] != x:
                parent[x] = parent[parent[x]]
                x = parent[x]
            return x

        for a, b in zip(frame["src"], frame["dst"], strict=True):
            x, y = find(int(a)), find(int(b))
            if x != y:
                parent[max(x, y)] = min(x, y)
        return pd.DataFrame({"id": list(parent), "component": [find(v) for v in parent]}, dtype="int64")

    return edges.groupBy(group).applyInPandas(one, "id long, component long")


def component_checksum():
    """Grouped aggregate: exclusive-or of the ids of a component."""

    @pandas_udf("long")
    def checksum(ids: pd.Series) -> int:
        return int(np.bitwise_xor.reduce(ids.to_numpy(np.int64))) if len(ids) else 0

    return checksum


def task_summaries(ordered: DataFrame) -> DataFrame:
    """(task, first_p, first_min, last_p, last_min) of rows in sorted mode, in one pass of Arrow batches."""

    def run(batches: Iterator) -> Iterator:
        import pyarrow as pa
        from pyspark import TaskContext

        first = last = None
        for b in batches:
            p, q = np.asarray(b["p"]), np.asarray(b["q"])
            if not len(p):
                continue
            low, high = int(q[p == p[0]].min()), int(q[p == p[-1]].min())
            first = (int(p[0]), low) if first is None else (first[0], min(first[1], low)) if first[0] == p[0] else first
            last = (int(p[-1]), min(high, last[1]) if last and last[0] == p[-1] else high)
        if first is not None:
            yield pa.RecordBatch.from_pydict({"task": [TaskContext.get().partitionId()], "first_p": [first[0]], "first_min": [first[1]], "last_p": [last[0]], "last_min": [last[1]]})

    return ordered.select("p", "q").mapInArrow(run, "task long, first_p long, first_min long, last_p long, last_min long")


def borders_of(summaries: DataFrame) -> DataFrame:
    return summaries.select("task", F.struct(F.col("first_p").alias("p"), F.col("first_min").alias("mn")).alias("first"), F.struct(F.col("last_p").alias("p"), F.col("last_min").alias("mn")).alias("last"))
