"""Exact detection of repeated windows without shuffling every window.

Every window of ``width`` units (words or bytes) picks the leftmost smallest of its grams as its anchor; equal windows
pick the same gram at the same place.  A maximal stretch of windows with one anchor is one *occurrence*:

    fp    64 bits of the anchor gram
    ctx   64 bits of the whole stretch (all its windows) and the place of the anchor in it
    pack  place of the stretch in its document

A repeated window lies in occurrences with equal fp.  Occurrences with equal (fp, ctx) are equal as a whole, so all their
windows repeat ("all").  Only an occurrence whose fp occurs elsewhere with another ctx needs its windows looked at one by
one ("single"; "mixed" where its ctx also repeats).  About 2 / (width - gram + 2) of the windows make an occurrence, and
only the borders of repeated passages need single windows.

Rows are told apart by (doc_id, hash of text): repeated rows and NULL ids are allowed.  Keys are counted with map-side
partial sums, and occurrences meet their verdict in an ordinary join that adaptive execution splits where a key is hot.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from readbins.llm import textkernel as K

ALL, MIXED, SINGLE, HOT, HOT_MIXED = 0, 1, 2, 3, 4
ROW = ["doc_id", "text_hash"]
SPREAD = K.U64(0x9E3779B97F4A7C15)


@dataclass(frozen=True)
class Units:
    """What a window is made of."""

    kind: str  # "words" or "bytes"
    width: int
    gram: int

    def __post_init__(self):
        if not 1 <= self.gram <= self.width or self.width > 4000:
            raise ValueError("need 1 <= gram <= width <= 4000")


def split_units(chunk: K.Chunk, units: Units) -> tuple[np.ndarray, np.ndarray, K.Words | None]:
    """(value of every unit, bounds of the documents in units, words)."""
    if units.kind == "words":
        w = K.words(chunk)
        return K.word_hashes(chunk.data, w), w.bounds, w
    return K.BYTE_TABLE[chunk.data], chunk.offsets, None


def keyed(docs: DataFrame) -> DataFrame:
    """doc_id, text_hash, text; NULL texts leave (they have no windows)."""
    return docs.filter("text is not null").select("doc_id", F.hash("text").alias("text_hash"), "text")


def signed(values: np.ndarray) -> pa.Array:
    return pa.array(values.view(np.int64))


def occurrences(docs: DataFrame, units: Units) -> DataFrame:
    """doc_id, text_hash, fp, ctx, pack of every occurrence."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for chunk in K.chunks(batch["text"]):
                values, bounds, _ = split_units(chunk, units)
                prefix = K.Prefix(values)
                grams = prefix.windows(units.gram)
                a = K.anchors(grams, bounds, units.gram, units.width)
                if not len(a.lo):
                    continue
                away = a.at - a.lo
                ctx = prefix.spans(a.lo, a.hi + units.width) + away.astype(K.U64) * SPREAD
                lo = a.lo - bounds[a.doc]
                pack = (lo << 24) | (away << 12) | (a.hi - a.lo)
                rows = pa.array(a.doc + chunk.rows.start)
                yield pa.RecordBatch.from_arrays([batch["doc_id"].take(rows), batch["text_hash"].take(rows), signed(grams[a.at]), signed(ctx), pa.array(pack)], ["doc_id", "text_hash", "fp", "ctx", "pack"])

    kept = keyed(docs)
    kind = dict(kept.dtypes)["doc_id"]
    return kept.mapInArrow(run, f"doc_id {kind}, text_hash int, fp long, ctx long, pack long")


def count_keys(occ: DataFrame) -> DataFrame:
    """(fp, ctx, n)."""
    return occ.groupBy("fp", "ctx").agg(F.count(F.lit(1)).alias("n"))


def verdicts(keys: DataFrame, hot: int | None = None) -> DataFrame:
    """(fp, ctx, mode) of keys that may hold repeated windows; others hold none.

    ``hot``: fps with more contexts than that get mode HOT instead of SINGLE.
    """
    by_fp = keys.groupBy("fp").agg(F.sum("n").alias("total"), F.count(F.lit(1)).alias("contexts")).filter("total > 1")
    single = F.lit(SINGLE) if hot is None else F.when(F.col("contexts") > hot, HOT).otherwise(SINGLE)
    mode = F.when(F.col("n") == 1, single).when(F.col("contexts") == 1, F.lit(ALL)).otherwise(F.lit(MIXED) if hot is None else F.when(F.col("contexts") > hot, HOT_MIXED).otherwise(MIXED))
    return keys.join(by_fp, "fp").select("fp", "ctx", mode.cast("int").alias("mode"))


def hits(occ: DataFrame, verdict: DataFrame) -> DataFrame:
    """doc_id, text_hash, found (pack * 8 + mode) of all documents with a hit.

    Rows that repeat an id and a text have the same packs; as sets, lists follow the text, not the number of its copies.
    """
    found = occ.join(verdict, ["fp", "ctx"])
    return found.groupBy(*ROW).agg(F.collect_set(F.col("pack") * 8 + F.col("mode")).alias("found"))


def by_row(left: DataFrame, right: DataFrame, how: str) -> DataFrame:
    """Join on (doc_id, text_hash), NULL ids included; the right side's key columns leave."""
    right = right.withColumnsRenamed({k: f"{k}__" for k in ROW})
    on = left["doc_id"].eqNullSafe(right["doc_id__"]) & (left["text_hash"] == right["text_hash__"])
    return left.join(right, on, how).drop(*[f"{k}__" for k in ROW])


def unpack(lists: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(row, mode, first window, last window, place of the anchor after the first window) of list<long> of packs."""
    if isinstance(lists, pa.ChunkedArray):
        lists = lists.combine_chunks()
    sizes = np.asarray(lists.value_lengths().fill_null(0)).astype(np.int64)
    flat = np.asarray(lists.flatten()).astype(np.int64)
    pack = flat >> 3
    lo = pack >> 24
    return np.repeat(np.arange(len(sizes)), sizes), (flat & 7).astype(np.int64), lo, lo + (pack & 0xFFF), (pack >> 12) & 0xFFF


def expand(lo: np.ndarray, hi: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(index of the range, value) of all values of the inclusive ranges."""
    sizes = hi - lo + 1
    which = np.repeat(np.arange(len(lo)), sizes)
    first = np.cumsum(sizes) - sizes
    return which, np.arange(len(which)) - first[which] + lo[which]


def list_of(values: pa.Array, row: np.ndarray, n: int) -> pa.Array:
    """list array of ``n`` rows from values sorted by row."""
    return pa.ListArray.from_arrays(pa.array(np.searchsorted(row, np.arange(n + 1)).astype(np.int32)), values)


def single_windows(texts: DataFrame, units: Units, modes: tuple[int, ...]) -> DataFrame:
    """doc_id, text_hash, start, h1, h2, weight of each window of hits with those modes (weight 2: known to repeat)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for chunk in K.chunks(batch["text"]):
                row, mode, lo, hi, _ = unpack(batch["found"].slice(chunk.rows.start, chunk.n))
                pick = np.isin(mode, modes)
                row, mode, lo, hi = row[pick], mode[pick], lo[pick], hi[pick]
                if not len(row):
                    continue
                values, bounds, _ = split_units(chunk, units)
                which, start = expand(lo, hi)
                base = bounds[row[which]]
                h = [K.Prefix(values, b).spans(base + start, base + start + units.width) for b in K.BASES]
                weight = np.where((mode[which] == MIXED) | (mode[which] == HOT_MIXED), 2, 1)
                at = pa.array(row[which] + chunk.rows.start)
                yield pa.RecordBatch.from_arrays([batch["doc_id"].take(at), batch["text_hash"].take(at), pa.array(start), signed(h[0]), signed(h[1]), pa.array(weight.astype(np.int32))], ["doc_id", "text_hash", "start", "h1", "h2", "weight"])

    kind = dict(texts.dtypes)["doc_id"]
    return texts.select(*ROW, "text", "found").mapInArrow(run, f"doc_id {kind}, text_hash int, start long, h1 long, h2 long, weight int")


def repeated_windows(windows: DataFrame) -> DataFrame:
    """doc_id, text_hash, extra (packs like ``found``, mode ALL) of single windows whose 128 bits occur elsewhere."""
    known = windows.groupBy("h1", "h2").agg(F.sum("weight").alias("seen")).filter("seen > 1").select("h1", "h2")
    again = windows.filter("weight = 1").join(known, ["h1", "h2"])
    return again.groupBy(*ROW).agg(F.collect_set(F.shiftleft("start", 27)).alias("extra"))


def removed_mask(batch: pa.RecordBatch, chunk: K.Chunk, units: Units, bounds: np.ndarray) -> np.ndarray:
    """Which units of the chunk lie in a repeated window (column ``found`` of the batch)."""
    row, mode, lo, hi, _ = unpack(batch["found"].slice(chunk.rows.start, chunk.n))
    sure = (mode == ALL) | (mode == MIXED) | (mode == HOT_MIXED)
    base = bounds[row[sure]]
    return K.covered(base + lo[sure], base + hi[sure] + units.width, int(bounds[-1]))


def with_spans(docs: DataFrame, *found: DataFrame) -> DataFrame:
    """Every row of ``docs`` with all its packs in ``found`` (NULL: none).  Each input has ROW and one list of packs."""
    lists = [f.select(*ROW, F.col([c for c in f.columns if c not in ROW][0]).alias("found")) for f in found]
    both = lists[0]
    for more in lists[1:]:
        both = both.unionByName(more)
    if len(lists) > 1:
        both = both.groupBy(*ROW).agg(F.flatten(F.collect_list("found")).alias("found"))
    return by_row(docs.withColumn("text_hash", F.hash("text")), both, "left")


def span_lists(gone: np.ndarray, bounds: np.ndarray) -> pa.Array:
    """Maximal removed runs of every document as list<struct<start, end>>, in units of the document."""
    edge = np.diff(np.concatenate([[0], gone.astype(np.int8), [0]]))
    inner = np.unique(bounds[1:-1])
    inner = inner[(inner > 0) & (inner < len(gone))]
    cut = inner[gone[inner - 1] & gone[inner]] if len(inner) else inner
    first = np.sort(np.concatenate([np.flatnonzero(edge == 1), cut]))
    last = np.sort(np.concatenate([np.flatnonzero(edge == -1), cut]))
    doc = np.searchsorted(bounds, first, "right") - 1
    return list_of(pa.StructArray.from_arrays([pa.array(first - bounds[doc]), pa.array(last - bounds[doc])], ["start", "end"]), doc, len(bounds) - 1)
