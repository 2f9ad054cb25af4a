"""Pairs of vectors by dot product, block by block."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa

#: Numbers of the vectors of a group; vectors of a group that meet the other group at once; pairs that are summed at once.
GROUP, ROWS, PAIRS = 1 << 19, 512, 1 << 14


def exact(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Dot products of rows, summed in order."""
    out = np.zeros(len(a))
    for i in range(a.shape[1]):
        out += a[:, i] * b[:, i]
    return out


def meet(a: np.ndarray, x: np.ndarray, b: np.ndarray, y: np.ndarray, least: float, same: bool) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Ids (smaller, larger) of pairs above ``least``; ``same``: both sides are one group, each pair once."""
    with np.errstate(all="ignore"):
        short, other = x.astype(np.float32), y.astype(np.float32).T
        lengths = np.sqrt((x * x).sum(1)), np.sqrt((y * y).sum(1)).max(initial=0.0)
        bound = least - (x.shape[1] + 8) * 2.0**-22 * (lengths[0] * lengths[1] + 1e-30)
        for s in range(0, len(a), ROWS):
            i, j = np.nonzero(~(short[s : s + ROWS] @ other <= bound[s : s + ROWS, None]))
            i += s
            if same:
                i, j = i[i < j], j[i < j]
            for c in range(0, len(i), PAIRS):
                p, q = i[c : c + PAIRS], j[c : c + PAIRS]
                dot = exact(x[p], y[q])
                # NaN counts as above, as in SQL
                keep = ((dot > least) | np.isnan(dot)) & (a[p] != b[q])
                p, q = a[p[keep]], b[q[keep]]
                if len(p):
                    yield np.minimum(p, q), np.maximum(p, q)


def above(n: int, least: float) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """Pairs (src, dst) above ``least`` from rows (block, part, id, x) ordered by block; block = part * n + other part."""

    def give(block: int, rows: list[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = pa.Table.from_batches(rows).combine_chunks()
        part, ids = held["part"].to_numpy(), held["id"].to_numpy()
        x = held["x"].chunk(0)
        size = np.diff(x.offsets.to_numpy())
        flat = x.flatten().to_numpy(zero_copy_only=False)
        begin = np.cumsum(size) - size
        low, high = divmod(block, n)
        for length in np.unique(size):
            sides = []
            for of in (low, high):
                at = np.flatnonzero((size == length) & (part == of))
                sides += [ids[at], flat[begin[at][:, None] + np.arange(length)]]
            for src, dst in meet(*sides, least, low == high):
                yield pa.RecordBatch.from_arrays([pa.array(src), pa.array(dst)], ["src", "dst"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows, now = [], None
        for batch in batches:
            block = batch["block"].to_numpy()
            cuts = np.concatenate([[0], np.flatnonzero(block[1:] != block[:-1]) + 1, [len(block)]])
            for a, z in zip(cuts[:-1].tolist(), cuts[1:].tolist(), strict=True):
                if z == a:
                    continue
                if rows and block[a] != now:
                    yield from give(now, rows)
                    rows = []
                now = int(block[a])
                rows.append(batch.slice(a, z - a))
        if rows:
            yield from give(now, rows)

    return run
