"""Longest-previous-factor dedup of byte strings.

In suffix order, the longest earlier match of a position is found next to it: at the nearest neighbour before or after it
whose text position is smaller (previous and next smaller value).  A position whose longest previous factor reaches
``span`` starts a later copy; the mirrored array gives later matches.

``suffix_array`` and ``lpf_array`` do this for one text.  Over a corpus, only positions whose ``span`` bytes share their
anchor gram with another place can match, so only those suffixes are ordered: the stretches around a shared anchor meet in
one task (whole anchor groups, in blocks), their suffixes, cut at ``span`` bytes, are put in suffix order, and a position
whose nearest smaller (larger) neighbour shares ``span`` bytes has an earlier (later) match.  Groups with more than
``HOT_CONTEXTS`` different stretches are keyed by 128 bits of each window instead, so that no group has to fit a task; so
are all border windows where the first copy stays.

Cases: NULL text is empty; texts shorter than ``span`` lose nothing; repeated rows match each other; an empty table gives
an empty result.  Matches never cross documents; bytes of kept text may end inside a character, so they are binary.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from readbins import runtime
from readbins.llm import spans
from readbins.llm import textkernel as K

SPAN, GRAM = 200, 48
#: Stretches of one anchor that a task takes: about 5 MB of text, 100 MB of arrays.
HOT_CONTEXTS = 16384
BLOCK_BYTES = 2 << 20


def suffix_array(data: np.ndarray, depth: int | None = None) -> tuple[np.ndarray, list[np.ndarray]]:
    """Suffix order by prefix doubling, and the ranks by 1, 2, 4, ... leading bytes.

    With ``depth``: suffixes are cut at ``depth`` bytes, equal ones stand in text order, and only the last ranks are given.
    """
    n = len(data)
    rank = data.astype(np.int64) + 1
    levels, have, order = [rank], 1, np.argsort(rank, kind="stable")
    while n > 1 and (depth is None or have < depth):
        step = have if depth is None else min(have, depth - have)
        second = np.zeros(n, np.int64)
        second[: max(0, n - step)] = rank[step:]
        both = rank * (max(n, 256) + 1) + second
        order = np.argsort(both, kind="stable")
        both = both[order]
        rank = np.empty(n, np.int64)
        rank[order] = np.cumsum(np.concatenate([[1], both[1:] != both[:-1]]))
        have += step
        levels = [*levels, rank] if depth is None else [rank]
        if rank.max() == n:
            break
    return order, levels


def common_prefix(levels: list[np.ndarray], a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Length of the common prefix of suffixes a and b, from the ranks of doubled prefixes."""
    n = len(levels[0])
    a, b, out = a.copy(), b.copy(), np.zeros(len(a), np.int64)
    for level in range(len(levels) - 1, -1, -1):
        step = 1 << level
        fits = (a + step <= n) & (b + step <= n) & (a != b)
        same = np.zeros(len(a), bool)
        same[fits] = levels[level][a[fits]] == levels[level][b[fits]]
        out[same] += step
        a[same] += step
        b[same] += step
    return out


def smaller_before(order: np.ndarray) -> np.ndarray:
    """For every place of ``order`` the nearest place before that holds a smaller value; -1: none."""
    before = np.arange(-1, len(order) - 1)
    left = np.arange(1, len(order))
    while len(left):
        left = left[order[before[left]] > order[left]]
        before[left] = before[before[left]]
        left = left[before[left] >= 0]
    return before


def smaller_neighbours(order: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """For every place of ``order`` the nearest place before and after that holds a smaller value; -1: none."""
    after = len(order) - 1 - smaller_before(order[::-1])[::-1]
    return smaller_before(order), np.where(after == len(order), -1, after)


def lpf_array(data: bytes | np.ndarray) -> np.ndarray:
    """Longest previous factor of every position of one text."""
    data = np.frombuffer(data, np.uint8) if isinstance(data, bytes) else data
    out = np.zeros(len(data), np.int64)
    if len(data) < 2:
        return out
    order, levels = suffix_array(data)
    for side in smaller_neighbours(order):
        has = side >= 0
        here, there = order[has], order[side[has]]
        out[here] = np.maximum(out[here], common_prefix(levels, here, there))
    return out


def contexts(texts: DataFrame, units: spans.Units) -> DataFrame:
    """fp, away, first (window), mode and bytes of each stretch whose windows must be ordered.

    Stretches that repeat as a whole are needed once; a batch emits each once.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for chunk in K.chunks(batch["text"]):
                row, mode, lo, hi, away = spans.unpack(batch["found"].slice(chunk.rows.start, chunk.n))
                pick = np.isin(mode, (spans.MIXED, spans.SINGLE))
                row, mode, lo, hi, away = row[pick], mode[pick], lo[pick], hi[pick], away[pick]
                if not len(row):
                    continue
                prefix = K.Prefix(K.BYTE_TABLE[chunk.data])
                base = chunk.offsets[row]
                start, end = base + lo, base + hi + units.width
                fp = prefix.spans(start + away, start + away + units.gram)
                whole = prefix.spans(start, end) + away.astype(K.U64)
                once = np.zeros(len(row), bool)
                once[np.unique(whole, return_index=True)[1]] = True
                keep = np.flatnonzero(once | (mode == spans.SINGLE))
                row, mode, lo, start, end, fp = row[keep], mode[keep], lo[keep], start[keep], end[keep], fp[keep]
                bounds = np.concatenate([[0], np.cumsum(end - start)])
                step = np.arange(bounds[-1])
                which = np.repeat(np.arange(len(row)), end - start)
                blob = chunk.data[start[which] + step - bounds[:-1][which]]
                stretch = pa.Array.from_buffers(pa.binary(), len(row), [None, pa.py_buffer(bounds.astype(np.int32).tobytes()), pa.py_buffer(blob.tobytes())])
                at = pa.array(row + chunk.rows.start)
                yield pa.RecordBatch.from_arrays([batch["doc_id"].take(at), batch["text_hash"].take(at), spans.signed(fp), pa.array(lo), pa.array(mode.astype(np.int32)), stretch], ["doc_id", "text_hash", "fp", "lo", "mode", "stretch"])

    kind = dict(texts.dtypes)["doc_id"]
    return texts.select(*spans.ROW, "text", "found").mapInArrow(run, f"doc_id {kind}, text_hash int, fp long, lo long, mode int, stretch binary")


def repeated(values: np.ndarray) -> np.ndarray:
    """Which values occur more than once."""
    order = np.argsort(values, kind="stable")
    same = values[order[1:]] == values[order[:-1]]
    out = np.zeros(len(values), bool)
    out[order[1:]] = same
    out[order[:-1]] |= same
    return out


def reaches(order: np.ndarray, rank: np.ndarray) -> np.ndarray:
    """Which positions of ``order`` (suffix order) have a longest previous factor of the depth that ``rank`` stands for.

    The longest earlier match of a position is at its nearest smaller neighbour on either side.
    """
    out = np.zeros(len(rank), bool)
    for side in smaller_neighbours(order):
        has = side >= 0
        here, there = order[has], order[side[has]]
        out[here] |= rank[here] == rank[there]
    return out


def match_block(data: np.ndarray, bounds: np.ndarray, group: np.ndarray, known: np.ndarray, span: int) -> tuple[np.ndarray, np.ndarray]:
    """Which suffixes (all windows of all stretches) have an earlier or later match in their group of stretches.

    A hash of each window only leaves out stretches without a possible match.  What is left is put in suffix order, cut at
    ``span`` bytes; positions whose longest previous factor, or that of the mirrored order, reaches ``span`` match.  Equal
    windows have equal anchors, so no match crosses groups.

    ``known``: stretches that occur more than once, so each of their windows matches.  Returns (stretch, offset) of the
    windows of the other stretches that match.
    """
    which, offset = spans.expand(np.zeros(len(bounds) - 1, np.int64), np.diff(bounds) - span)
    at = bounds[which] + offset
    may = repeated(K.Prefix(K.BYTE_TABLE[data]).spans(at, at + span) + group[which].astype(K.U64) * spans.SPREAD)
    held = np.unique(which[may])
    del which, offset, at, may
    sizes = np.diff(bounds)[held]
    at = np.concatenate([[0], np.cumsum(sizes)])
    data = data[np.repeat(bounds[held] - at[:-1], sizes) + np.arange(at[-1])]
    starts = np.repeat(at[1:] - span, sizes) >= np.arange(at[-1])
    order, levels = suffix_array(data, span)
    order, rank = order[starts[order]], levels[-1]
    matched = reaches(order, rank)
    matched |= reaches(len(rank) - 1 - order, rank[::-1])[::-1]
    place = np.flatnonzero(matched)
    which = np.searchsorted(at, place, "right") - 1
    fresh = ~known[held[which]]
    which, place = which[fresh], place[fresh]
    return held[which], place - at[which]


def matches(stretches: DataFrame, span: int) -> DataFrame:
    """doc_id, text_hash, pack of the stretches' repeated windows.  Whole anchor groups meet in one task."""

    def flush(held: list[pa.RecordBatch]) -> pa.RecordBatch | None:
        table = pa.Table.from_batches(held).combine_chunks().to_batches()[0]
        data, bounds = K.string_parts(table["stretch"])
        _, group = np.unique(np.asarray(table["fp"]), return_inverse=True)
        which, offset = match_block(data, bounds, group, np.asarray(table["mode"]) == spans.MIXED, span)
        if not len(which):
            return None
        new = np.ones(len(which), bool)
        new[1:] = (which[1:] != which[:-1]) | (offset[1:] != offset[:-1] + 1)
        first = np.flatnonzero(new)
        last = np.append(first[1:], len(which)) - 1
        w = which[first]
        lo = np.asarray(table["lo"])[w] + offset[first]
        pack = ((lo << 24) | (offset[last] - offset[first])) << 3
        at = pa.array(w)
        return pa.RecordBatch.from_arrays([table["doc_id"].take(at), table["text_hash"].take(at), pa.array(pack)], ["doc_id", "text_hash", "pack"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, size = [], 0
        for batch in batches:
            fp = np.asarray(batch["fp"])
            i = 0
            while i < len(fp):
                room = max(1, int((BLOCK_BYTES - size) / max(1, batch.nbytes / len(fp)))) if size < BLOCK_BYTES else 1
                j = min(len(fp), i + room)
                if size >= BLOCK_BYTES:
                    last = held[-1]["fp"][-1].as_py()
                    j = i + int(np.searchsorted(fp[i:] != last, True)) if fp[i] == last else i
                    if j == i:
                        out = flush(held)
                        held, size = [], 0
                        if out is not None:
                            yield out
                        continue
                    nxt = np.flatnonzero(fp[i:] != last)
                    j = i + (int(nxt[0]) if len(nxt) else len(fp) - i)
                held.append(batch.slice(i, j - i))
                size += int(batch.nbytes * (j - i) / len(fp))
                i = j
        if held:
            out = flush(held)
            if out is not None:
                yield out

    kind = dict(stretches.dtypes)["doc_id"]
    return stretches.repartition("fp").sortWithinPartitions("fp").mapInArrow(run, f"doc_id {kind}, text_hash int, pack long")


def mark_copies(docs: DataFrame, span: int = SPAN, gram: int = GRAM, hot: int = HOT_CONTEXTS) -> DataFrame:
    """``docs`` with the packs of all windows of ``span`` bytes that also start anywhere else."""
    units = spans.Units("bytes", span, gram)
    occ = spans.occurrences(docs, units)
    keys = runtime.cut(spans.count_keys(occ), "keys")
    verdict = runtime.cut(spans.verdicts(keys, hot), "verdicts")
    found = runtime.cut(spans.hits(occ, verdict), "hits")
    partial = found.filter(F.exists("found", lambda x: x.bitwiseAND(F.lit(7)) > spans.ALL))
    texts = runtime.cut(spans.by_row(spans.keyed(docs), partial, "inner"), "border-texts")
    ordered = matches(contexts(texts, units), span).groupBy(*spans.ROW).agg(F.collect_set("pack").alias("extra"))
    keyed = spans.repeated_windows(spans.single_windows(texts.filter(F.exists("found", lambda x: x.bitwiseAND(F.lit(7)) >= spans.HOT)), units, (spans.HOT, spans.HOT_MIXED)))
    return spans.with_spans(docs, found, ordered, keyed)


def mark_later_copies(docs: DataFrame, span: int = SPAN, gram: int = GRAM) -> DataFrame:
    """``docs`` with the packs of windows that have an earlier match, by (doc_id, text_hash, place): the first stays.

    A row repeated with its id and text counts as one place.
    """
    units = spans.Units("bytes", span, gram)
    occ = spans.occurrences(docs, units)
    place = F.struct("doc_id", "text_hash", "pack")
    keys = runtime.cut(occ.groupBy("fp", "ctx").agg(F.count(F.lit(1)).alias("n"), F.min(place).alias("first")), "keys")
    verdict = spans.verdicts(keys.select("fp", "ctx", "n")).join(keys.select("fp", "ctx", "first"), ["fp", "ctx"])
    judged = occ.join(verdict, ["fp", "ctx"]).filter(~((F.col("mode") == spans.ALL) & place.eqNullSafe(F.col("first"))))
    judged = judged.withColumn("mode", F.when(F.col("mode") == spans.MIXED, spans.SINGLE).otherwise(F.col("mode")))
    found = runtime.cut(judged.groupBy(*spans.ROW).agg(F.collect_set(F.col("pack") * 8 + F.col("mode")).alias("found")), "hits")
    texts = spans.by_row(spans.keyed(docs), found.filter(F.exists("found", lambda x: x.bitwiseAND(F.lit(7)) > spans.ALL)), "inner")
    windows = runtime.cut(spans.single_windows(texts, units, (spans.SINGLE,)), "windows")
    here = F.struct("doc_id", "text_hash", "start")
    least = windows.groupBy("h1", "h2").agg(F.min(here).alias("first"))
    later = windows.join(least, ["h1", "h2"]).filter(~here.eqNullSafe(F.col("first"))).groupBy(*spans.ROW).agg(F.collect_set(F.shiftleft("start", 27)).alias("extra"))
    return spans.with_spans(docs, found, later)


def finish(marked: DataFrame, span: int, gram: int) -> DataFrame:
    """doc_id, kept (binary), n_bytes, n_removed, removed (byte spans [start, end)) of every row."""
    units = spans.Units("bytes", span, gram)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for chunk in K.chunks(batch["text"]):
                gone = spans.removed_mask(batch, chunk, units, chunk.offsets)
                sums = np.concatenate([[0], np.cumsum(gone)])[chunk.offsets]
                sizes = np.diff(chunk.offsets)
                left = chunk.data[~gone].tobytes()
                bounds = chunk.offsets - sums
                kept = pa.Array.from_buffers(pa.binary(), chunk.n, [None, pa.py_buffer(bounds.astype(np.int32).tobytes()), pa.py_buffer(left)])
                yield pa.RecordBatch.from_arrays([batch["doc_id"].slice(chunk.rows.start, chunk.n), kept, pa.array(sizes.astype(np.int64)), pa.array(np.diff(sums).astype(np.int64)), spans.span_lists(gone, chunk.offsets)], ["doc_id", "kept", "n_bytes", "n_removed", "removed"])

    kind = dict(marked.dtypes)["doc_id"]
    return marked.select("doc_id", "text", "found").mapInArrow(run, f"doc_id {kind}, kept binary, n_bytes long, n_removed long, removed array<struct<start:long,end:long>>")


def lpf_dedup(docs: DataFrame, span: int = SPAN, gram: int = GRAM, keep_first: bool = True) -> DataFrame:
    """Removes the bytes covered by later copies of ``span`` bytes (``keep_first``), or by any repeated ones."""
    docs = docs.select("doc_id", "text")
    marked = mark_later_copies(docs, span, gram) if keep_first else mark_copies(docs, span, gram)
    return finish(marked, span, gram)


def op6_suffix_lpf(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = runtime.table(spark, sf_dir, "documents").select("doc_id", "text")
    done = lpf_dedup(docs, keep_first=False)
    return done.select("doc_id", "n_bytes", "n_removed", F.size("removed").cast("long").alias("n_spans"), F.sha2("kept", 256).alias("kept_sha256"))


OP6_SQL = f"""
with d as (select row_number() over () as r, doc_id, hex(encode(coalesce(text, ''))) as digits from documents),
blocks as (select r, len(digits) // 2 as n, unnest(range((len(digits) + {2 * SPAN - 1}) // {2 * SPAN})) as k, digits from d),
parts as (select r, n, k, substr(digits, {2 * SPAN} * k + 1, {4 * SPAN}) as part from blocks),
starts as (select r, {SPAN} * k + i as pos, md5(substr(part, 2 * i + 1, {2 * SPAN})) as mark
    from (select r, n, k, part, unnest(range({SPAN})) as i from parts) where {SPAN} * k + i + {SPAN} <= n),
hits as (select r, pos from starts join (select mark from starts group by mark having count(*) > 1) using (mark)),
edges as (select r, pos, case when pos <= lag(pos) over (partition by r order by pos) + {SPAN} then 0 else 1 end as first_ from hits),
runs as (select r, pos, sum(first_) over (partition by r order by pos) as run from edges),
spans as (select r, run, min(pos) as lo, max(pos) + {SPAN} as hi from runs group by r, run),
holes as (select r, lo, hi, coalesce(lag(hi) over (partition by r order by lo), 0) as before from spans),
kept as (select r, sum(hi - lo) as n_removed, count(*) as n_spans, max(hi) as upto, string_agg(substr(digits, 2 * before + 1, 2 * (lo - before)), '' order by lo) as head
    from holes join d using (r) group by r)
select doc_id, len(digits) // 2 as n_bytes, coalesce(n_removed, 0)::bigint as n_removed, coalesce(n_spans, 0)::bigint as n_spans,
    sha256(unhex(coalesce(head, '') || substr(digits, 2 * coalesce(upto, 0) + 1))) as kept_sha256
from d left join kept using (r)
"""
