"""K-mers that travel as runs: neighbours in a read that share their least m-mer are one string in one bucket.

A k-mer's bucket follows from the k-mer alone, so all its occurrences meet in one bucket, while a run of n k-mers is shuffled
as n + k - 1 letters of two bits instead of n numbers.  A block is the runs of one bucket out of some megabytes of reads.
Buckets are expanded where they arrive, some together if small, in slices by k-mer if large, so memory is bounded.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from readbins.operators import contract

ALPHABET = "ACGT"
#: Fixed value: a-z dealt cyclically over the four letters.
CYCLE = (ALPHABET * 7)[:26]

U32, U64 = np.uint32, np.uint64
BUCKETS = 2048
#: Letters of reads that become blocks together; k-mers that are expanded together; most k-mers of a run.
CHUNK, AT_ONCE, LONGEST = 4 << 20, 1 << 19, 128
ROWS = 1 << 16
#: Letters of texts that become reads together.
TEXT = 1 << 20

CODE = np.full(256, 4, np.uint8)
CODE[np.frombuffer(ALPHABET.encode(), np.uint8)] = range(4)
#: The four letters of a byte, first one highest.
FOUR = (np.arange(256)[:, None] >> np.array([6, 4, 2, 0]) & 3).astype(np.uint8)

#: The same as letters, in one number each.
SPELLED = np.ascontiguousarray(np.frombuffer(ALPHABET.encode(), np.uint8)[FOUR]).view(U32).ravel()


def string_parts(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Bytes and offsets of a string column without NULLs."""
    if not len(column):
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    _, offsets, data = column.cast(pa.large_string()).buffers()
    offsets = np.frombuffer(offsets, np.int64)[column.offset : column.offset + len(column) + 1]
    data = np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)
    return data[offsets[0] : offsets[-1]], offsets - offsets[0]


def packed(codes: np.ndarray, k: int) -> np.ndarray:
    """Two bits a letter of every k letters in a row (k up to 31), by doubling; borders are crossed."""
    kind = U32 if k <= 16 else U64
    power, width, out, have = codes.astype(kind), 1, None, 0
    n = len(codes) - k + 1
    if n <= 0:
        return np.zeros(0, kind)
    left = k
    while left:
        if left & 1:
            # the widths joined so far stand before this one
            part = power if out is None else power[have:]
            out = part if out is None else (out[: len(part)] << kind(2 * width)) | part
            have += width
        left >>= 1
        if left:
            power = (power[:-width] << kind(2 * width)) | power[width:]
            width *= 2
    return out[:n]


def least_of(values: np.ndarray, width: int) -> np.ndarray:
    """The least of every ``width`` neighbours."""
    at, step = values, 1
    while step * 2 <= width:
        at = np.minimum(at[:-step], at[step:])
        step *= 2
    return np.minimum(at[: len(at) - (width - step)], at[width - step :]) if step < width else at


def whole(offsets: np.ndarray, codes: np.ndarray, k: int) -> np.ndarray:
    """Which places begin k letters of one read, all of the alphabet."""
    n = len(codes)
    starts, ends = offsets[:-1], offsets[1:] - k + 1
    long_enough = ends > starts
    edge = np.bincount(starts[long_enough], minlength=n + 1).astype(np.int8) - np.bincount(ends[long_enough], minlength=n + 1).astype(np.int8)
    ok = np.cumsum(edge, dtype=np.int8)[: max(n - k + 1, 0)] > 0
    if (odd := codes > 3).any():
        before = np.concatenate([[0], np.cumsum(odd)])
        ok &= before[k:] == before[:-k]
    return ok


def cut(texts: DataFrame) -> DataFrame:
    """(origin, j, start, seq): windows of the letters of (origin, text, size, hop), ``size`` letters each ``hop`` letters."""
    letter = np.zeros(256, np.uint8)
    letter[97:123] = letter[65:91] = np.frombuffer(CYCLE.encode(), np.uint8)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            data, offsets = string_parts(batch["text"])
            at = 0
            while at < batch.num_rows:
                to = max(at + 1, int(np.searchsorted(offsets, offsets[at] + TEXT, "right")) - 1)
                mapped = letter[data[offsets[at] : offsets[to]]]
                kept = mapped > 0
                ends = np.append(0, np.cumsum(kept))[offsets[at : to + 1] - offsets[at]]
                mapped, base, length = mapped[kept], ends[:-1], np.diff(ends)
                size, hop = (np.asarray(batch[c])[at:to] for c in ("size", "hop"))
                spare = np.maximum(length - size, 0)
                n = (spare + hop - 1) // hop + 1
                of = np.repeat(np.arange(to - at), n)
                j = np.arange(len(of)) - np.repeat(np.cumsum(n) - n, n)
                start = np.minimum(j * hop[of], spare[of])
                long = np.minimum(size, length)[of]
                behind = np.append(0, np.cumsum(long))
                origin = batch["origin"].slice(at, to - at).take(pa.array(of))
                # a long text gives its windows in parts
                a = 0
                while a < len(of):
                    z = max(a + 1, int(np.searchsorted(behind, behind[a] + 2 * TEXT, "right")) - 1)
                    seq = mapped[np.repeat((base[of] + start)[a:z] - (behind[a:z] - behind[a]), long[a:z]) + np.arange(behind[z] - behind[a])]
                    text = pa.Array.from_buffers(pa.string(), z - a, [None, pa.py_buffer((behind[a : z + 1] - behind[a]).astype(np.int32)), pa.py_buffer(seq)])
                    yield pa.RecordBatch.from_arrays([origin.slice(a, z - a), pa.array(j[a:z]), pa.array(start[a:z]), text], ["origin", "j", "start", "seq"])
                    a = z
                at = to

    return texts.mapInArrow(run, "origin long, j long, start long, seq string")


def runs_of(data: np.ndarray, offsets: np.ndarray, k: int) -> tuple[np.ndarray, ...]:
    """(codes, starts, k-mers, buckets) of the runs of some reads laid end to end, in order."""
    codes = CODE[data]
    ok = whole(offsets, codes, k)
    m = min(11, k // 2 + 1)
    h = packed(codes & 3, m).astype(U32)
    h *= U32(0x9E3779B1)
    h ^= h >> U32(15)
    h *= U32(0x2C1B3C6D)
    low = least_of(h, k - m + 1)
    at = np.flatnonzero(ok)
    if not len(at):
        none = np.zeros(0, np.int64)
        return codes, none, none, none
    new = np.ones(len(ok), bool)
    new[1:] = (low[1:] != low[:-1]) | ~ok[:-1]
    heads = offsets[:-1]
    new[heads[heads < len(new)]] = True
    first = np.flatnonzero(new[at])
    starts, counts = at[first], np.diff(np.append(first, len(at)))
    if (counts > LONGEST).any():
        pieces = -(-counts // LONGEST)
        number = np.arange(pieces.sum()) - np.repeat(np.cumsum(pieces) - pieces, pieces)
        starts = np.repeat(starts, pieces) + number * LONGEST
        counts = np.minimum(np.repeat(counts, pieces) - number * LONGEST, LONGEST)
    b = low[starts]
    b ^= b >> U32(16)
    b *= U32(0x85EBCA6B)
    return codes, starts, counts, (b >> U32(32 - BUCKETS.bit_length() + 1)).astype(np.int64)


def words_at(data: np.ndarray) -> np.ndarray:
    """The eight bytes from every place on as one number, first byte highest; zeros behind the end."""
    out = np.append(data, np.zeros(8, np.uint8)).astype(U64)
    for width in (1, 2, 4):
        out = out[:-width] << U64(8 * width) | out[width:]
    return out[: len(data)]


def packed_at(data: np.ndarray, k: int) -> np.ndarray:
    """Like ``packed`` for every letter of four in a byte; k up to 32."""
    high = words_at(data)
    after = np.append(data[8:], np.zeros(min(8, len(data)), np.uint8))
    out = np.empty((len(data), 4), U64)
    for i in range(4):
        out[:, i] = (high << U64(2 * i) | after >> np.uint8(8 - 2 * i) if i else high) >> U64(64 - 2 * k)
    return out.ravel()


def repeats(q: np.ndarray, quads: np.ndarray, counts: np.ndarray) -> np.ndarray:
    """Runs equal to another one: up to 16 bytes long and alike in length, first and last eight bytes."""
    words, first = words_at(q), np.cumsum(quads) - quads
    head, tail = words[first], words[np.maximum(first + quads - 8, 0)]
    order = np.argsort((head * U64(0x9E3779B97F4A7C15)) ^ (tail * U64(0xC2B2AE3D27D4EB4F)) ^ counts.astype(U64))
    a, b = order[:-1], order[1:]
    again = np.zeros(len(counts), bool)
    again[b] = (head[a] == head[b]) & (tail[a] == tail[b]) & (counts[a] == counts[b]) & (quads[b] <= 16)
    return again


def joined_in_chunk(offsets: np.ndarray, codes: np.ndarray, k: int, reads: np.ndarray | None) -> tuple[np.ndarray, ...]:
    """(places, owners, names): heads of the paths of a chunk of reads, the row of each, and the name of each path's component.

    A path is a stretch whose neighbouring k-mers are joined by whole (k+1)-mers.  Paths that share a k-mer are one component,
    and with ``reads`` also paths of one read; its name is then its smallest read, else its smallest k-mer.
    """
    ok = whole(offsets, codes, k)
    head = ok.copy()
    head[1:] &= ~ok[:-1]
    starts = offsets[:-1][offsets[:-1] < len(ok)]
    head[starts] = ok[starts]
    at, places = np.flatnonzero(ok), np.flatnonzero(head)
    owners = np.searchsorted(offsets, places, "right") - 1
    if not len(at):
        return places, owners, np.zeros(0, np.int64)
    values = packed(codes & 3, k)[at].view(np.int64) if k > 16 else packed(codes & 3, k)[at].astype(np.int64)
    first = np.flatnonzero(head[at])
    if reads is None:
        unit, n = np.repeat(np.arange(len(places), dtype=np.int32), np.diff(np.append(first, len(at)))), len(places)
        names = np.minimum.reduceat(values, first)
    else:
        names, n = np.sort(reads), len(reads)
        rank = np.searchsorted(names, reads).astype(np.int32)
        unit = np.repeat(rank[owners], np.diff(np.append(first, len(at))))
    order = np.argsort(values)
    values, unit = values[order], unit[order]
    begin = np.flatnonzero(np.append(True, values[1:] != values[:-1]))
    size = np.diff(np.append(begin, len(values)))
    least = np.repeat(np.minimum.reduceat(unit, begin), size)
    other = least != unit
    ids, roots = contract.stars_of(*np.divmod(once(unit[other].astype(np.int64) * n + least[other]), n))
    root = np.arange(n)
    root[ids] = roots
    if reads is None:
        low = names.copy()
        np.minimum.at(low, root, names)
        return places, owners, low[root]
    return places, owners, names[root[rank[owners]]]


def planes(numbers: np.ndarray) -> bytes:
    """Differences in planes of bytes: the upper ones are mostly zero."""
    return np.diff(numbers, prepend=np.int64(0)).view(np.uint8).reshape(-1, 8).T.tobytes()


def from_planes(raw: np.ndarray) -> np.ndarray:
    return np.cumsum(np.ascontiguousarray(raw.reshape(8, -1).T).view(np.int64).ravel())


def split_runs(reads: DataFrame, k: int, ids: bool, joined: str | None = None) -> DataFrame:
    """(bucket, n, size, data) blocks; ``ids``: with the read of each run, else equal runs of a chunk once.

    ``joined``: with the name of the component that the run has within its chunk (``joined_in_chunk``) in place of the read, by
    "reads" or by "kmers", and equal runs of a chunk once; blocks of bucket -1 have the reads of the chunk (``named``).
    """
    ids = ids or joined is not None

    def blocks(parts: list[tuple]) -> Iterator[pa.RecordBatch]:
        data = np.concatenate([p[0] for p in parts])
        base = np.cumsum([0, *[len(p[0]) for p in parts]])
        offsets = np.concatenate([[0], *[p[1][1:] + b for p, b in zip(parts, base, strict=False)]])
        codes, starts, counts, buckets = runs_of(data, offsets, k)
        if not len(starts):
            return
        if ids:
            names, known = np.concatenate([p[2] for p in parts]), np.concatenate([p[3] for p in parts])
        if joined:
            heads, owners, found = joined_in_chunk(offsets, codes, k, names if joined == "reads" else None)
            kept = known[owners]
            of, to = names[owners][kept], found[kept]
            new = np.append(True, (of[1:] != of[:-1]) | (to[1:] != to[:-1]))[: len(of)]
            held = planes(of[new]) + planes(to[new])
            yield pa.RecordBatch.from_arrays([pa.array([x], kind) for x, kind in ((-1, pa.int32()), (int(new.sum()), pa.int32()), (len(held), pa.int32()), (pa.compress(held, "zstd", asbytes=True), pa.binary()))], ["bucket", "n", "size", "data"])
        order = np.argsort(buckets, kind="stable")
        starts, counts, buckets = starts[order], counts[order], buckets[order]
        quads = (counts + k + 2) // 4
        places = np.repeat(starts - 4 * (np.cumsum(quads) - quads), 4 * quads)
        places += np.arange(len(places))
        q = np.append(codes & 3, np.zeros(4, np.uint8))[places].reshape(-1, 4)
        q = q[:, 0] << 6 | q[:, 1] << 4 | q[:, 2] << 2 | q[:, 3]
        # no letters of what follows
        q[np.cumsum(quads) - 1] &= np.array([0xFF, 0xC0, 0xF0, 0xFC], np.uint8)[(counts + k - 1) % 4]
        if (not ids or joined) and len(counts) > 1:
            # equal runs have one component
            keep = ~repeats(q, quads, counts)
            q = q[np.repeat(keep, quads)]
            starts, counts, buckets, quads = starts[keep], counts[keep], buckets[keep], quads[keep]
        cuts = np.append(np.flatnonzero(np.append(True, buckets[1:] != buckets[:-1])), len(buckets))
        byte = np.append(0, np.cumsum(quads))
        if joined:
            names = found[np.searchsorted(heads, starts, "right") - 1]
        elif ids:
            names = names[np.searchsorted(offsets, starts, "right") - 1]
        lens, out, sizes = counts.astype(np.uint8), [], []
        for a, z in zip(cuts[:-1].tolist(), cuts[1:].tolist(), strict=True):
            held = lens[a:z].tobytes() + q[byte[a] : byte[z]].tobytes()
            if ids:
                held += planes(names[a:z])
            sizes.append(len(held))
            out.append(pa.compress(held, "zstd", asbytes=True))
        for i in range(0, len(out), ROWS):
            j = slice(i, i + ROWS)
            yield pa.RecordBatch.from_arrays([pa.array(buckets[cuts[:-1]][j], pa.int32()), pa.array(np.diff(cuts)[j], pa.int32()), pa.array(sizes[j], pa.int32()), pa.array(out[j], pa.binary())], ["bucket", "n", "size", "data"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        parts, held = [], 0
        for batch in batches:
            data, offsets = string_parts(batch["seq"])
            rows, known = (np.asarray(batch["read_id"].fill_null(0)), np.asarray(batch["read_id"].is_valid())) if ids else (None, None)
            at = 0
            while at < len(offsets) - 1:
                to = max(at + 1, int(np.searchsorted(offsets, offsets[at] + CHUNK - held, "right")) - 1)
                parts.append((data[offsets[at] : offsets[to]], offsets[at : to + 1] - offsets[at], *((rows[at:to], known[at:to]) if ids else ())))
                held += int(offsets[to] - offsets[at])
                at = to
                if held >= CHUNK or at < len(offsets) - 1:
                    yield from blocks(parts)
                    parts, held = [], 0
        if parts:
            yield from blocks(parts)

    held = reads.filter(F.length("seq") >= k)
    if ids and joined != "kmers":
        held = held.filter("read_id is not null")
    held = held.select(F.col("read_id").cast("long").alias("read_id"), "seq") if ids else held.select("seq")
    return held.mapInArrow(run, "bucket int, n int, size int, data binary")


def named(blocks: DataFrame) -> DataFrame:
    """(read_id, name): reads of ``joined`` blocks with the names that their k-mers have in their chunk."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for n, size, data in zip(batch["n"].to_pylist(), batch["size"].to_pylist(), batch["data"], strict=True):
                raw = np.frombuffer(pa.decompress(data.as_buffer(), size, "zstd", asbytes=True), np.uint8)
                reads, names = from_planes(raw[: 8 * n]), from_planes(raw[8 * n :])
                for i in range(0, n, ROWS):
                    yield pa.RecordBatch.from_arrays([pa.array(reads[i : i + ROWS]), pa.array(names[i : i + ROWS])], ["read_id", "name"])

    return blocks.filter("bucket < 0").select("n", "size", "data").mapInArrow(run, "read_id long, name long")


def expanded(rows: list[tuple], k: int, ids: bool) -> Iterator[tuple[np.ndarray, np.ndarray | None]]:
    """(k-mers, reads) of whole buckets, in slices by k-mer that hold all occurrences of each of theirs.

    With ids the rows come in the order of reads.
    """
    lens, bases, names = [], [], []
    for n, size, data in rows:
        raw = np.frombuffer(pa.decompress(data, size, "zstd", asbytes=True), np.uint8)
        lens.append(raw[:n])
        bases.append(raw[n : size - 8 * n * ids])
        if ids:
            names.append(from_planes(raw[size - 8 * n :]))
    counts = np.concatenate(lens).astype(np.int64)
    data = np.concatenate(bases)
    quads = (counts + k + 2) // 4
    first = np.cumsum(quads) - quads
    order = None
    if ids:
        owner = np.concatenate(names)
        order = np.argsort(owner, kind="stable")
    total = int(counts.sum())
    slices = -(-total // (8 * AT_ONCE))
    for s in range(slices):
        kmers, reads = [], []
        step = max(1, len(counts) * AT_ONCE // max(total, 1))
        for i in range(0, len(counts), step):
            pick = order[i : i + step] if ids else np.arange(i, min(i + step, len(counts)))
            c, at = counts[pick], quads[pick]
            if ids:
                held = data[np.repeat(first[pick] - (np.cumsum(at) - at), at) + np.arange(at.sum())]
            else:
                held = data[first[pick[0]] : first[pick[-1]] + at[-1]]
            begin = 4 * (np.cumsum(at) - at)
            places = np.repeat(begin - (np.cumsum(c) - c), c) + np.arange(c.sum())
            values = packed_at(held, k)[places].view(np.int64)
            of = np.repeat(owner[pick], c) if ids else None
            if slices > 1:
                mine = (values * 0x5851F42D4C957F2D >> 33 & 0x3FFFFFFF) % slices == s
                values, of = values[mine], of[mine] if ids else None
            kmers.append(values)
            reads.append(of)
        yield np.concatenate(kmers), np.concatenate(reads) if ids else None


def by_bucket(blocks: DataFrame, k: int, ids: bool, made: Callable[..., list[np.ndarray]], ddl: str) -> DataFrame:
    """``made(k-mers, reads)`` of all buckets, each with all its occurrences: columns of ``ddl``."""
    names = [c.split()[0] for c in ddl.split(", ")]

    def give(rows: list[tuple]) -> Iterator[pa.RecordBatch]:
        for kmers, reads in expanded(rows, k, ids):
            columns = made(kmers, reads) if ids else made(kmers)
            for i in range(0, len(columns[0]), ROWS):
                yield pa.RecordBatch.from_arrays([c.slice(i, ROWS) if isinstance(c, pa.Array) else pa.array(c[i : i + ROWS]) for c in columns], names)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows, held, now = [], 0, None
        for batch in batches:
            for bucket, n, size, data in zip(batch["bucket"].to_pylist(), batch["n"].to_pylist(), batch["size"].to_pylist(), batch["data"], strict=True):
                if bucket != now and held >= AT_ONCE // 8:
                    yield from give(rows)
                    rows, held = [], 0
                rows.append((n, size, data.as_buffer()))
                held, now = held + n, bucket
        if rows:
            yield from give(rows)

    return blocks.filter("bucket >= 0").repartition("bucket").sortWithinPartitions("bucket").mapInArrow(run, ddl)


def once(kmers: np.ndarray) -> np.ndarray:
    """Each value once, in order.  ``np.unique`` hashes here, which takes many times as long as sorting."""
    at = np.sort(kmers)
    return at[np.append(True, at[1:] != at[:-1])] if len(at) else at


def distinct_kmers(reads: DataFrame, k: int) -> DataFrame:
    """(kmer): every k-mer of the reads once, packed."""
    return by_bucket(split_runs(reads, k, False), k, False, lambda kmers: [once(kmers)], "kmer long")


def letters_of(kmers: np.ndarray, k: int) -> pa.Array:
    """Packed k-mers as strings."""
    high_first = (kmers.astype(U64) << U64(64 - 2 * k)).byteswap().view(np.uint8)
    text = np.ascontiguousarray(SPELLED[high_first].view(np.uint8).reshape(len(kmers), 32)[:, :k])
    return pa.Array.from_buffers(pa.string(), len(kmers), [None, pa.py_buffer(np.arange(0, k * len(kmers) + 1, k, np.int32)), pa.py_buffer(text)])


def packed_and_spelled(reads: DataFrame, k: int) -> DataFrame:
    """(packed, kmer): every k-mer of the reads once, as a number and as letters read from the number."""

    def made(kmers: np.ndarray) -> list:
        held = once(kmers)
        return [held, letters_of(held, k)]

    return by_bucket(split_runs(reads, k, False), k, False, made, "packed long, kmer string")


def short_counts(reads: DataFrame, k: int) -> DataFrame:
    """(kmer, n): occurrences of k-mers of up to 8 letters, counted in a table by each task and summed."""
    if not 1 <= k <= 8:
        raise ValueError("k must be 1..8")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = np.zeros(1 << 2 * k, np.int64)
        for batch in batches:
            data, offsets = string_parts(batch["seq"])
            at = 0
            while at < batch.num_rows:
                to = max(at + 1, int(np.searchsorted(offsets, offsets[at] + TEXT, "right")) - 1)
                codes = CODE[data[offsets[at] : offsets[to]]]
                ok = whole(offsets[at : to + 1] - offsets[at], codes, k)
                held += np.bincount(packed(codes & 3, k)[ok], minlength=len(held))
                at = to
        kmers = np.flatnonzero(held)
        yield pa.RecordBatch.from_arrays([letters_of(kmers, k), pa.array(held[kmers])], ["kmer", "n"])

    parts = reads.filter(F.length("seq") >= k).select("seq").mapInArrow(run, "kmer string, n long")
    return parts.groupBy("kmer").agg(F.sum("n").alias("n"))


def least_reads(kmers: np.ndarray, reads: np.ndarray) -> np.ndarray:
    """The smallest read of each occurrence's k-mer."""
    order = np.argsort(kmers)
    at = kmers[order]
    first = np.flatnonzero(np.append(True, at[1:] != at[:-1]))
    out = np.empty_like(reads)
    out[order] = np.repeat(np.minimum.reduceat(reads[order], first), np.diff(np.append(first, len(at))))
    return out


def star_links(blocks: DataFrame, k: int) -> DataFrame:
    """(src, dst): a read and the smallest read of a k-mer of its own, not yet distinct."""

    def made(kmers: np.ndarray, reads: np.ndarray) -> list:
        least = least_reads(kmers, reads)
        other = np.flatnonzero(least != reads)
        src, dst = reads[other], least[other]
        new = np.append(True, (src[1:] != src[:-1]) | (dst[1:] != dst[:-1]))[: len(src)]
        return [src[new], dst[new]]

    return by_bucket(blocks, k, True, made, "src long, dst long")


def counted_links(blocks: DataFrame, k: int) -> DataFrame:
    """(src, dst, n): distinct star links with n = 0, and (read, read, n) of reads that are the smallest of n > 0 k-mers."""

    def made(kmers: np.ndarray, reads: np.ndarray) -> list:
        order = np.argsort(kmers)
        at, of = kmers[order], reads[order]
        first = np.flatnonzero(np.append(True, at[1:] != at[:-1])[: len(at)])
        least = np.minimum.reduceat(of, first) if len(first) else of
        every = np.empty_like(reads)
        every[order] = np.repeat(least, np.diff(np.append(first, len(at))))
        other = np.flatnonzero(every != reads)
        src, dst = reads[other], every[other]
        new = np.append(True, (src[1:] != src[:-1]) | (dst[1:] != dst[:-1]))[: len(src)]
        src, dst, least = src[new], dst[new], np.sort(least)
        head = np.flatnonzero(np.append(True, least[1:] != least[:-1])[: len(least)])
        roots = least[head]
        return [np.append(src, roots), np.append(dst, roots), np.append(np.zeros(len(src), np.int64), np.diff(np.append(head, len(least))))]

    return by_bucket(blocks, k, True, made, "src long, dst long, n long").groupBy("src", "dst").agg(F.sum("n").alias("n"))


def grouped_members(blocks: DataFrame, k: int) -> DataFrame:
    """(src, dst, n): names and the smallest name of n > 0 k-mers of their own, once each."""

    def made(kmers: np.ndarray, names: np.ndarray) -> list:
        # names stand in order, so equal pairs come together and the first name of a k-mer is the smallest
        order = np.argsort(kmers, kind="stable")
        kmers, names = kmers[order], names[order]
        new = np.append(True, (kmers[1:] != kmers[:-1]) | (names[1:] != names[:-1]))[: len(kmers)]
        kmers, names = kmers[new], names[new]
        first = np.flatnonzero(np.append(True, kmers[1:] != kmers[:-1])[: len(kmers)])
        least = np.repeat(names[first], np.diff(np.append(first, len(kmers))))
        order = np.lexsort((least, names))
        names, least = names[order], least[order]
        first = np.flatnonzero(np.append(True, (names[1:] != names[:-1]) | (least[1:] != least[:-1]))[: len(names)])
        return [names[first], least[first], np.diff(np.append(first, len(names)))]

    return by_bucket(blocks, k, True, made, "src long, dst long, n long").groupBy("src", "dst").agg(F.sum("n").alias("n"))


def stars(blocks: DataFrame, k: int) -> DataFrame:
    """(kmer, r_min, reads): each k-mer once, packed, with its smallest read and the number of its reads."""

    def made(kmers: np.ndarray, reads: np.ndarray) -> list:
        # reads stand in order, so equal pairs come together and the first read of a k-mer is the smallest
        order = np.argsort(kmers, kind="stable")
        kmers, reads = kmers[order], reads[order]
        new = np.append(True, (kmers[1:] != kmers[:-1]) | (reads[1:] != reads[:-1]))[: len(kmers)]
        kmers, reads = kmers[new], reads[new]
        first = np.flatnonzero(np.append(True, kmers[1:] != kmers[:-1])[: len(kmers)])
        return [kmers[first], reads[first], np.diff(np.append(first, len(kmers)))]

    return by_bucket(blocks, k, True, made, "kmer long, r_min long, reads long")


def distinct_counts(reads: DataFrame, k: int) -> DataFrame:
    """(n): distinct k-mers of each read, summed over some reads at a time."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            data, offsets = string_parts(batch["seq"])
            at, n = 0, 0
            while at < batch.num_rows:
                to = max(at + 1, int(np.searchsorted(offsets, offsets[at] + TEXT, "right")) - 1)
                here, codes = offsets[at : to + 1] - offsets[at], CODE[data[offsets[at] : offsets[to]]]
                places = np.flatnonzero(whole(here, codes, k))
                kmers, read = packed(codes & 3, k)[places], np.searchsorted(here, places, "right")
                order = np.argsort(kmers, kind="stable")
                kmers, read = kmers[order], read[order]
                n += int(((kmers[1:] != kmers[:-1]) | (read[1:] != read[:-1])).sum()) + (len(kmers) > 0)
                at = to
            yield pa.RecordBatch.from_arrays([pa.array([n], pa.int64())], ["n"])

    return reads.filter(F.length("seq") >= k).select("seq").mapInArrow(run, "n long")


def members(blocks: DataFrame, k: int, shared: bool) -> DataFrame:
    """(read_id, r_min, kmer): each read and k-mer of its own once, with the k-mer's smallest read, k-mers as letters;
    ``shared``: k-mers of several reads only."""

    def made(kmers: np.ndarray, reads: np.ndarray) -> list:
        # reads stand in order, so equal pairs come together and the first read of a k-mer is the smallest
        order = np.argsort(kmers, kind="stable")
        kmers, reads = kmers[order], reads[order]
        new = np.append(True, (kmers[1:] != kmers[:-1]) | (reads[1:] != reads[:-1]))[: len(kmers)]
        kmers, reads = kmers[new], reads[new]
        first = np.flatnonzero(np.append(True, kmers[1:] != kmers[:-1])[: len(kmers)])
        size = np.diff(np.append(first, len(kmers)))
        least = np.repeat(reads[first], size)
        if shared:
            often = np.repeat(size > 1, size)
            kmers, reads, least = kmers[often], reads[often], least[often]
        return [reads, least, letters_of(kmers, k)]

    return by_bucket(blocks, k, True, made, "read_id long, r_min long, kmer string")
