"""Whole texts as numpy arrays: words, polynomial hashes, windows, anchors.

A chunk is the UTF-8 bytes of some documents laid end to end with their offsets.  Everything here is vectorised over a
chunk; a chunk holds about ``CHUNK_BYTES`` and always whole documents, so memory follows the longest document.

Words are maximal runs of bytes outside 0x20 and 0x09-0x0D.  Bytes of multi-byte characters are never in that set, so the
rule is the same on bytes as on characters.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from functools import lru_cache

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

CHUNK_BYTES = 1 << 20

SPACE = np.zeros(256, bool)
SPACE[[0x20, *range(0x09, 0x0E)]] = True
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32

U64 = np.uint64


def _random_table(seed: int, n: int = 256) -> np.ndarray:
    return np.random.default_rng(seed).integers(1, 1 << 63, n, dtype=np.int64).astype(U64) * U64(2) + U64(1)


BYTE_TABLE = _random_table(20240607)
BASES = (0x9E3779B97F4A7C15 | 5, 0xC2B2AE3D27D4EB4F | 5)


@lru_cache(maxsize=4)
def _powers(base: int, size: int) -> tuple[np.ndarray, np.ndarray]:
    """base^i and base^-i modulo 2^64 for i < size."""
    with np.errstate(over="ignore"):
        up, down = np.full(size, base, U64), np.full(size, pow(base, -1, 1 << 64), U64)
        up[0] = down[0] = 1
        return np.cumprod(up, dtype=U64), np.cumprod(down, dtype=U64)


def powers(base: int, n: int) -> tuple[np.ndarray, np.ndarray]:
    size = 1 << max(16, int(n).bit_length())
    up, down = _powers(base, size)
    return up[:n], down[:n]


def mix(x: np.ndarray) -> np.ndarray:
    """Spreads every bit over the word."""
    x = x ^ (x >> U64(30))
    x *= U64(0xBF58476D1CE4E5B9)
    x ^= x >> U64(27)
    x *= U64(0x94D049BB133111EB)
    x ^= x >> U64(31)
    return x


class Prefix:
    """Hashes of any span of a sequence in constant time each."""

    def __init__(self, values: np.ndarray, base: int = BASES[0]):
        up, self.down = powers(base, len(values) + 1)
        self.sums = np.zeros(len(values) + 1, U64)
        np.cumsum(values * up[:-1], out=self.sums[1:])

    def spans(self, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
        return mix((self.sums[ends] - self.sums[starts]) * self.down[starts])

    def windows(self, width: int) -> np.ndarray:
        """Hash of every window of ``width``, crossing borders too."""
        n = len(self.sums) - width
        if n <= 0:
            return np.zeros(0, U64)
        return mix((self.sums[width:] - self.sums[:n]) * self.down[:n])


@dataclass
class Chunk:
    rows: slice
    data: np.ndarray
    offsets: np.ndarray

    @property
    def n(self) -> int:
        return len(self.offsets) - 1

    def bytes_of(self, i: int) -> bytes:
        return self.data[self.offsets[i] : self.offsets[i + 1]].tobytes()


def string_parts(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Bytes and offsets of a string or binary column; NULL counts as empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if column.null_count:
        column = pc.fill_null(column, b"" if pa.types.is_binary(column.type) or pa.types.is_large_binary(column.type) else "")
    if not len(column):
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    wide = pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type)
    _, offsets, data = column.buffers()
    offsets = np.frombuffer(offsets, np.int64 if wide else np.int32)[column.offset : column.offset + len(column) + 1].astype(np.int64)
    data = np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)
    return data[offsets[0] : offsets[-1]], offsets - offsets[0]


def chunks(column: pa.Array, limit: int = CHUNK_BYTES) -> Iterator[Chunk]:
    """Whole documents of a batch in groups of about ``limit`` bytes; at least one document each."""
    data, offsets = string_parts(column)
    n, i = len(offsets) - 1, 0
    while i < n:
        j = max(i + 1, int(np.searchsorted(offsets, offsets[i] + limit, "right")) - 1)
        yield Chunk(slice(i, j), data[offsets[i] : offsets[j]], offsets[i : j + 1] - offsets[i])
        i = j


@dataclass
class Words:
    starts: np.ndarray
    ends: np.ndarray
    bounds: np.ndarray  # words of document i are bounds[i]:bounds[i + 1]

    @property
    def counts(self) -> np.ndarray:
        return np.diff(self.bounds)

    def doc_of(self) -> np.ndarray:
        return np.repeat(np.arange(len(self.bounds) - 1), self.counts)


def words(chunk: Chunk, separators: np.ndarray = SPACE) -> Words:
    inside = ~separators[chunk.data]
    n = len(inside)
    if not n:
        return Words(np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(chunk.n + 1, np.int64))
    first = np.empty(n, bool)
    first[0] = True
    np.logical_not(inside[:-1], out=first[1:])
    cuts = chunk.offsets[:-1]
    first[cuts[cuts < n]] = True
    last = np.empty(n, bool)
    last[-1] = True
    last[:-1] = ~inside[1:]
    ends = chunk.offsets[1:] - 1
    last[ends[ends >= 0]] = True
    starts = np.flatnonzero(first & inside)
    return Words(starts, np.flatnonzero(last & inside) + 1, np.searchsorted(starts, chunk.offsets))


def word_hashes(data: np.ndarray, w: Words, base: int = BASES[0]) -> np.ndarray:
    """64 bits of every word; ``data`` may have been lower-cased."""
    prefix = Prefix(BYTE_TABLE[data], base)
    return mix(prefix.spans(w.starts, w.ends) + (w.ends - w.starts).astype(U64))


def valid_windows(bounds: np.ndarray, width: int, n: int) -> np.ndarray:
    """Which of ``n`` window starts lie whole within one document."""
    ok = np.zeros(max(n, 0), bool)
    if n <= 0:
        return ok
    edge = np.zeros(n + 1, np.int32)
    full = np.diff(bounds) >= width
    np.add.at(edge, bounds[:-1][full], 1)
    np.add.at(edge, bounds[1:][full] - width + 1, -1)
    np.greater(np.cumsum(edge[:-1]), 0, out=ok)
    return ok


def sliding_min(keys: np.ndarray, width: int) -> np.ndarray:
    """Smallest of every ``width`` neighbours, by doubling."""
    cur, have = keys, 1
    while have * 2 <= width:
        cur = np.minimum(cur[:-have], cur[have:])
        have *= 2
    if have < width:
        cur = np.minimum(cur[: len(keys) - width + 1], cur[width - have :])
    return cur


@dataclass
class Anchors:
    """Maximal stretches of windows of one document that share their anchor gram."""

    doc: np.ndarray  # row in the chunk
    lo: np.ndarray  # first window start, in units of the chunk
    hi: np.ndarray  # last window start
    at: np.ndarray  # start of the anchor gram


def anchors(grams: np.ndarray, bounds: np.ndarray, gram: int, width: int) -> Anchors:
    """For every window of ``width`` units the leftmost smallest of its grams; equal windows choose alike.

    ``grams[i]`` is the hash of units i..i+gram.  Windows never cross documents.
    """
    n = int(bounds[-1]) - width + 1
    none = np.zeros(0, np.int64)
    if n <= 0:
        return Anchors(none, none, none, none)
    bits = U64(max(20, int(len(grams)).bit_length()))
    keys = ((grams >> bits) << bits) | np.arange(len(grams), dtype=U64)
    at = (sliding_min(keys, width - gram + 1) & ((U64(1) << bits) - U64(1))).astype(np.int64)[:n]
    starts = np.flatnonzero(valid_windows(bounds, width, n))
    if not len(starts):
        return Anchors(none, none, none, none)
    at = at[starts]
    new = np.ones(len(starts), bool)
    new[1:] = (at[1:] != at[:-1]) | (starts[1:] != starts[:-1] + 1)
    first = np.flatnonzero(new)
    last = np.append(first[1:], len(starts)) - 1
    lo = starts[first]
    return Anchors(np.searchsorted(bounds, lo, "right") - 1, lo, starts[last], at[first])


def covered(starts: np.ndarray, ends: np.ndarray, n: int) -> np.ndarray:
    """Mask of the units that lie in any of the spans."""
    edge = np.zeros(n + 1, np.int64)
    np.add.at(edge, starts, 1)
    np.add.at(edge, ends, -1)
    return np.cumsum(edge[:-1]) > 0
