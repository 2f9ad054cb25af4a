"""Sorted sweeps over blocks: one row of a DataFrame (``data``) holds many rows (p, q, u, quiet) as arrays.

Blocks are dealt by ranges of (p, q, u) through one exchange.  A task takes its ranges one after the other, sorts each and finds its
buckets by a scan.  Payloads with equal (p, q, quiet) go the same way through all later sweeps, so the sort joins them to one
entry with several payloads; every payload still travels in its block, and all counts are of payloads and links.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass, fields

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Rows of a range that a task sorts at once, and of a block; most payloads that entries are joined to, within a half.
RANGE, BLOCK, MOST = 1 << 19, 1 << 17, 512
#: Rows sampled for splitters, of all ranges and of each.
SAMPLES, EACH = 48_000, 250
#: Below any payload: where links are in order.
LOW = -(1 << 63)
STATE = "data binary"
SORTED = "part string, turn int, rows long, open boolean, non_root long, settled long, quiet long, links long, data binary"

Batches = Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]


def packed(arrays: list[np.ndarray]) -> bytes:
    """Whole numbers above their least, in as few bytes each as that takes."""
    out = []
    for a in arrays:
        low, high = (int(a.min()), int(a.max())) if len(a) else (0, 0)
        width = next(w for w in (0, 1, 2, 4, 8) if high - low < 1 << 8 * w)
        out.append(np.array([len(a), low, width], np.int64).tobytes())
        if width:
            out.append((a.astype(np.int64).view(np.uint64) - np.array(low, np.int64).view(np.uint64)).astype(f"u{width}").tobytes())
    return b"".join(out)


def arrays(data: bytes) -> list[np.ndarray]:
    out, at = [], 0
    while at < len(data):
        n, low, width = np.frombuffer(data, np.int64, 3, at).tolist()
        at += 24
        if width:
            out.append((np.frombuffer(data, f"u{width}", n, at).astype(np.uint64) + np.array(low, np.int64).view(np.uint64)).view(np.int64))
        else:
            out.append(np.full(n, low, np.int64))
        at += n * width
    return out


@dataclass
class Rows:
    """Entries (p, q, quiet) of ``m`` payloads each, 0 for a link; ``flat`` has the payloads of all entries in order."""

    p: np.ndarray
    q: np.ndarray
    quiet: np.ndarray
    m: np.ndarray
    flat: np.ndarray

    @staticmethod
    def read(data: bytes) -> Rows:
        p, q, quiet, m, flat = arrays(data)
        return Rows(p, q, quiet.astype(bool), m, flat)

    def data(self) -> bytes:
        return packed([getattr(self, f.name) for f in fields(self)])

    @staticmethod
    def together(parts: list[Rows]) -> Rows:
        return parts[0] if len(parts) == 1 else Rows(*(np.concatenate([getattr(x, f.name) for x in parts]) for f in fields(Rows)))

    def first(self) -> np.ndarray:
        """The first payload of each entry, LOW for a link."""
        out, has = np.full(len(self.p), LOW, np.int64), self.m > 0
        out[has] = self.flat[(np.cumsum(self.m) - self.m)[has]]
        return out

    def take(self, at: np.ndarray) -> Rows:
        m = self.m[at]
        starts, ends = (np.cumsum(self.m) - self.m)[at], np.cumsum(m)
        flat = self.flat[np.repeat(starts - (ends - m), m) + np.arange(ends[-1] if len(ends) else 0)]
        return Rows(self.p[at], self.q[at], self.quiet[at], m, flat)


@dataclass
class Swept:
    """Entries in order with their buckets: ``p``, entries, smallest and largest candidate, whether quiet before, and whether
    the bucket's first entry is here."""

    p: np.ndarray
    size: np.ndarray
    mn: np.ndarray
    mx: np.ndarray
    was_quiet: np.ndarray
    head: np.ndarray
    q: np.ndarray
    m: np.ndarray
    flat: np.ndarray

    @staticmethod
    def read(data: bytes) -> Swept:
        got = arrays(data)
        return Swept(*got[:4], got[4].astype(bool), got[5].astype(bool), *got[6:])

    def data(self) -> bytes:
        return packed([getattr(self, f.name) for f in fields(self)])

    def single(self) -> np.ndarray:
        return self.mn == self.mx

    def root(self) -> np.ndarray:
        return self.mn == self.p

    def settles(self) -> np.ndarray:
        return self.single() & self.root() & self.was_quiet

    def buckets(self, which: np.ndarray) -> Swept:
        """Those buckets alone."""
        if which.all():
            return self
        rows = np.repeat(which, self.size)
        return Swept(*(getattr(self, f.name)[which] for f in fields(self)[:6]), self.q[rows], self.m[rows], self.flat[np.repeat(rows, self.m)])

    def between(self, a: int, b: int) -> Swept:
        """Entries from ``a`` up to ``b``."""
        ends = np.cumsum(self.size)
        here = np.clip(np.minimum(ends, b) - np.maximum(ends - self.size, a), 0, None)
        some, x, y = here > 0, int(self.m[:a].sum()), int(self.m[:b].sum())
        head = self.head & (ends - self.size >= a)
        return Swept(self.p[some], here[some], self.mn[some], self.mx[some], self.was_quiet[some], head[some], self.q[a:b], self.m[a:b], self.flat[x:y])


def gathered(batches: Iterator[pa.RecordBatch], most: int = BLOCK * 4) -> Iterator[Rows]:
    """Blocks of a task together, up to so many rows."""
    held, n = [], 0
    for batch in batches:
        for data in batch["data"]:
            held.append(Rows.read(data.as_py()))
            n += len(held[-1].p)
            if n >= most:
                yield Rows.together(held)
                held, n = [], 0
    if held:
        yield Rows.together(held)


def from_rows(state: DataFrame) -> DataFrame:
    """Blocks of rows (p, q, u, quiet)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, n = [], 0

        def give() -> pa.RecordBatch:
            return pa.RecordBatch.from_pydict({"data": pa.array([Rows.together(held).data()], pa.binary())})

        for b in batches:
            has = b["u"].is_valid().to_numpy(zero_copy_only=False)
            held.append(Rows(b["p"].to_numpy(), b["q"].to_numpy(), b["quiet"].fill_null(False).to_numpy(zero_copy_only=False), has.astype(np.int64), b["u"].fill_null(0).to_numpy()[has]))
            n += b.num_rows
            if n >= BLOCK:
                yield give()
                held, n = [], 0
        if n:
            yield give()

    return state.select("p", "q", "u", "quiet").mapInArrow(run, STATE)


def rows_held(state: DataFrame) -> int:
    """Payloads and links of a state."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        n = sum(int(np.maximum(rows.m, 1).sum()) for rows in gathered(batches, 1))
        yield pa.RecordBatch.from_pydict({"n": [n]})

    return state.select("data").mapInArrow(run, "n long").agg(F.coalesce(F.sum("n"), F.lit(0))).first()[0]


def rewritten(s: Swept, drop_settled: bool) -> Rows:
    """``sweep.rewrite`` of one block; the first entry of a bucket gives its links, and repeated links are left to the next sort."""
    if drop_settled:
        s = s.buckets(~s.settles())
    single, root = s.single(), s.root()
    quiet, to = single & root, np.minimum(s.p, s.mn)
    bucket = np.repeat(np.arange(len(s.p)), s.size)
    has = s.m > 0
    own, q = bucket[has], s.q[has]
    p1 = np.where(single[own], to[own], q)
    q1 = np.where(single[own], to[own], s.mn[own])
    moves = ~has & ~single[bucket] & (s.q != s.mn[bucket])
    ask = s.head & ~single & ~root
    p2 = np.concatenate([s.q[moves], s.p[ask], s.mn[ask]])
    q2 = np.concatenate([s.mn[bucket[moves]], s.mn[ask], s.p[ask]])
    none = np.zeros(len(p2), np.int64)
    return Rows(np.concatenate([p1, p2]), np.concatenate([q1, q2]), np.concatenate([quiet[own], none.astype(bool)]), np.concatenate([s.m[has], none]), s.flat)


def rewrite(swept: DataFrame, drop_settled: bool) -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for data in batch["data"]:
                yield pa.RecordBatch.from_pydict({"data": pa.array([rewritten(Swept.read(data.as_py()), drop_settled).data()], pa.binary())})

    return swept.select("data").mapInArrow(run, STATE)


def place(columns: list[np.ndarray], cuts: list[np.ndarray]) -> np.ndarray:
    """How many of the sorted ``cuts`` are not above each row, in order of all columns."""
    left, right = np.searchsorted(cuts[0], columns[0], "left"), np.searchsorted(cuts[0], columns[0], "right")
    if len(columns) == 1:
        return right
    even = np.flatnonzero(left < right)
    starts = left[even]
    for a in np.unique(starts):
        rows = even[starts == a]
        left[rows] = a + place([c[rows] for c in columns[1:]], [c[a : right[rows[0]]] for c in cuts[1:]])
    return left


def columns_of(splitters: list[tuple]) -> list[np.ndarray]:
    return [np.array([s[i] for s in splitters], np.int64) for i in range(3)]


def even_splitters(state: DataFrame, rows: int, n: int) -> list[tuple]:
    """``n - 1`` rows (p, q, u) that cut about ``rows`` rows evenly.  The driver sees ``EACH`` rows of a range: samples, not data."""
    share = min(1.0, max(SAMPLES, n * EACH) / max(1, rows))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rng = np.random.default_rng(7)
        for x in gathered(batches, 1):
            w = np.maximum(x.m, 1)
            some = rng.random(len(w)) < w * share
            yield pa.RecordBatch.from_pydict({"p": x.p[some], "q": x.q[some], "u": x.first()[some], "w": np.maximum(w[some], 1 / share)})

    got = state.select("data").mapInArrow(run, "p long, q long, u long, w double").toArrow()
    p, q, u, w = (got[k].to_numpy() for k in ("p", "q", "u", "w"))
    if not len(p):
        return []
    order = np.lexsort((u, q, p))
    ends = np.cumsum(w[order])
    at = order[np.minimum(np.searchsorted(ends, ends[-1] * np.arange(1, n) / n, "right"), len(p) - 1)]
    return list(zip(p[at].tolist(), q[at].tolist(), u[at].tolist(), strict=True))


def border_parts(state: DataFrame, splitters: list[tuple]) -> DataFrame:
    """(task, p, mn, mx, was_quiet): what each range has of the buckets that splitters cut."""
    cuts = columns_of(splitters)
    groups = np.unique(cuts[0])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for x in gathered(batches):
            near = np.minimum(np.searchsorted(groups, x.p), len(groups) - 1)
            some = np.flatnonzero(groups[near] == x.p)
            if len(some):
                task, near = place([x.p[some], x.q[some], x.first()[some]], cuts), near[some]
                order = np.lexsort((near, task))
                task, near, q, quiet = task[order], near[order], x.q[some][order], x.quiet[some][order]
                at = np.flatnonzero(np.append(True, (task[1:] != task[:-1]) | (near[1:] != near[:-1])))
                yield pa.RecordBatch.from_pydict({"task": task[at], "p": groups[near[at]], "mn": np.minimum.reduceat(q, at), "mx": np.maximum.reduceat(q, at), "was_quiet": np.logical_or.reduceat(quiet, at)})

    parts = state.select("data").mapInArrow(run, "task long, p long, mn long, mx long, was_quiet boolean")
    return parts.groupBy("task", "p").agg(F.min("mn").alias("mn"), F.max("mx").alias("mx"), F.max("was_quiet").alias("was_quiet"))


def dealt(state: DataFrame, n: int, splitters: list[tuple]) -> DataFrame:
    """(range, data): blocks cut at the splitters, ranges in order and as many of them in each of ``n`` tasks."""
    cuts, each = columns_of(splitters), (len(splitters) + n) // n

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for x in gathered(batches):
            to = place([x.p, x.q, x.first()], cuts).astype(np.uint16)
            x = x.take(np.argsort(to, kind="stable"))
            bounds, starts = np.append(0, np.cumsum(np.bincount(to, minlength=len(splitters) + 1))), np.append(0, np.cumsum(x.m))
            for r in np.flatnonzero(np.diff(bounds)):
                a, b = bounds[r], bounds[r + 1]
                part = Rows(x.p[a:b], x.q[a:b], x.quiet[a:b], x.m[a:b], x.flat[starts[a] : starts[b]])
                yield pa.RecordBatch.from_pydict({"range": pa.array([r], pa.int32()), "data": pa.array([part.data()], pa.binary())})

    return state.select("data").mapInArrow(run, "range int, data binary").repartitionById(n, F.floor(F.col("range") / each).cast("int")).sortWithinPartitions("range")


def in_order(x: Rows) -> Rows:
    """By (p, q), links first."""
    if not len(x.p):
        return x
    p, q = x.p - x.p.min(), x.q - x.q.min()
    bits = int(q.max()).bit_length() + 1
    if p.min() < 0 or q.min() < 0 or int(p.max()).bit_length() + bits > 63:
        return x.take(np.lexsort((x.m > 0, x.q, x.p)))
    return x.take(np.argsort((p << bits) | (q << 1) | (x.m > 0)))


def joined(x: Rows, most: int) -> Rows:
    """Entries in order with repeated links left out and payloads of equal (p, q, quiet) joined.

    Entries of ``most`` / 2 payloads and more stay as they are, so none grows beyond 1.5 ``most``."""
    p, q, m = x.p, x.q, x.m
    same = np.append(False, (p[1:] == p[:-1]) & (q[1:] == q[:-1]))[: len(p)]
    link, small = m == 0, (m > 0) & (m * 2 < most)
    repeated, follows = same.copy(), same.copy()
    repeated[1:] &= link[1:] & link[:-1]
    follows[1:] &= small[1:] & small[:-1] & (x.quiet[1:] == x.quiet[:-1])
    # payloads of each stretch that may be joined are counted off by ``most``
    ends = np.cumsum(m)
    first = np.maximum.accumulate(np.where(follows, 0, np.arange(len(p))))
    block = (ends - 1 - (ends - m)[first]) // most
    follows[1:] &= block[1:] == block[:-1]
    at = np.flatnonzero(~follows & ~repeated)
    return Rows(p[at], q[at], x.quiet[at], np.add.reduceat(m, at) if len(at) else m, x.flat)


def most_of(rows: int, tasks: int) -> int:
    """Payloads of an entry, so that a task's share is thousands of entries."""
    return max(1, min(MOST, rows // (tasks * 2048)))


def ranges_of(rows: int, tasks: int) -> int:
    """Ranges of about ``RANGE`` rows, the same number for each task."""
    return tasks * min(-(-rows // (tasks * RANGE)) or 1, (1 << 15) // tasks)


def swept_block(s: Swept, part: str, turn: int) -> dict:
    """A block as a row, with its counts."""
    size = np.add.reduceat(np.maximum(s.m, 1), np.cumsum(s.size) - s.size) if len(s.p) else s.size
    single, root, done = s.single(), s.root(), s.settles()
    count = {"rows": size.sum(), "non_root": size[~root].sum(), "settled": size[done].sum(), "quiet": size[single & root].sum(), "links": (s.m == 0).sum()}
    return {"part": part, "turn": turn, "open": bool((~root).any()), **{k: int(v) for k, v in count.items()}, "data": s.data()}


def attach(known: list[tuple[int, int, int, bool]], most: int, tasks: int, apart: bool) -> Batches:
    """Ranges of a task to blocks with the summary of their buckets.

    ``known`` (p, mn, mx, was_quiet): buckets that splitters cut, in order; any other bucket lies in one range.  ``apart``: settled
    buckets get blocks of their own.  ``turn`` deals equal shares of each range's live rows to all tasks in turn."""
    schema = pa.schema([("part", pa.string()), ("turn", pa.int32()), ("rows", pa.int64()), ("open", pa.bool_()), *((k, pa.int64()) for k in ("non_root", "settled", "quiet", "links")), ("data", pa.binary())])
    known_p = np.array([k[0] for k in known], np.int64)
    known_of = [np.array([k[i] for k in known], kind) for i, kind in ((1, np.int64), (2, np.int64), (3, bool))]

    def sweep_of(x: Rows) -> Swept:
        x = joined(in_order(x), most)
        at = np.flatnonzero(np.append(True, x.p[1:] != x.p[:-1]))
        p, size = x.p[at], np.diff(np.append(at, len(x.p)))
        mn, mx, quiet, first = x.q[at], x.q[at + size - 1], np.logical_or.reduceat(x.quiet, at), np.ones(len(p), bool)
        if len(known_p):
            near = np.minimum(np.searchsorted(known_p, p), len(known_p) - 1)
            there = known_p[near] == p
            mn, mx, quiet = (np.where(there, k[near], own) for k, own in zip(known_of, (mn, mx, quiet), strict=True))
        return Swept(p, size, mn, mx, quiet, first, x.q, x.m, x.flat)

    def blocks(x: Rows, r: int) -> Iterator[pa.RecordBatch]:
        s = sweep_of(x)
        done = s.settles() if apart else np.zeros(len(s.p), bool)
        out = [("settled", s.buckets(done))] if done.any() else []
        live = s.buckets(~done)
        before = np.cumsum(np.maximum(live.m, 1)) - np.maximum(live.m, 1)
        total = int(np.maximum(live.m, 1).sum())
        pieces = max(tasks, -(-len(live.q) // BLOCK))
        cuts = np.searchsorted(before, [total * i // pieces for i in range(pieces + 1)])
        cuts[-1] = len(live.q)
        out += [("live", live.between(a, b)) for a, b in zip(cuts[:-1].tolist(), cuts[1:].tolist(), strict=True) if a < b]
        for turn, (part, piece) in enumerate(out):
            yield pa.RecordBatch.from_pylist([swept_block(piece, part, (r + turn) % tasks)], schema)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, at = [], None
        for batch in batches:
            for r, data in zip(batch["range"].to_pylist(), batch["data"], strict=True):
                if held and r != at:
                    yield from blocks(Rows.together(held), at)
                    held = []
                at = r
                held.append(Rows.read(data.as_py()))
        if held:
            yield from blocks(Rows.together(held), at)

    return run


def unpacked(swept: DataFrame) -> DataFrame:
    """(p, q, u): a row per payload or link of blocks behind a sweep."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for data in batch["data"]:
                s = Swept.read(data.as_py())
                n = np.maximum(s.m, 1)
                has = np.repeat(s.m > 0, n)
                u = np.zeros(len(has), np.int64)
                u[has] = s.flat
                p, q, u = pa.array(np.repeat(np.repeat(s.p, s.size), n)), pa.array(np.repeat(s.q, n)), pa.array(u, mask=~has)
                for i in range(0, len(p), 1 << 16):
                    yield pa.RecordBatch.from_arrays([x[i : i + (1 << 16)] for x in (p, q, u)], ["p", "q", "u"])

    return swept.select("data").mapInArrow(run, "p long, q long, u long")
