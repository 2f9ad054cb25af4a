"""Quality rules: an isolation forest on rule statistics.

Each document gets rule statistics from its whole text.  A forest of random splits, in which bad rows are kept rare, measures
how few splits set a document apart; the score threshold is calibrated so that at most ``CLEAN_LOSS`` of the clean labelled
rows would go.  A word list, learned from the labelled toxic rows, feeds one of the statistics.

All labelled rows are learned from, whatever their number: the word list counts all of them, every tree draws its rows from
all of them, and the threshold is the exact place among the scores of all clean ones.  A row's score for the threshold comes
from the trees that did not draw it.  What the driver holds does not follow the labels: drawn rows (trees times subsample),
the word list, and counts of ranges of scores.  Statistics and verdicts cover all documents and whole texts.

Cases: NULL or empty text has all statistics 0, fails the base rules and is not kept.  Repeated or conflicting labels of
one id count as the worst of them.  A labelled row repeated with its id and text is learned from once, except in the counts
of words.  Without labelled rows of both kinds only the base rules decide.  An empty table gives an empty result.
"""

from __future__ import annotations

import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from readbins import runtime
from readbins.llm import textkernel as K
from readbins.llm.frames import append_columns

TREES, SUBSAMPLE, BAD_SHARE = 96, 256, 0.04
CLEAN_LOSS = 0.004
MIN_WORDS, MAX_REPEAT_PERCENT, REPEAT_WINDOW = 20, 30, 8
#: Bits of the map of labelled ids that spares most other texts the join; where it fills up, more texts are joined.
MAP_BITS = 1 << 26
#: Different words that a task counts, and scores that the driver looks at, at a time.
HELD_WORDS, HELD_SCORES = 1 << 18, 1 << 14

BASE = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words"]
FEATURES = ["log_words", "word_length", "symbol_rate", "dup_line_share", "repeat_share", "upper_share", "digit_share", "punctuation_rate", "marks_per_word", "short_share", "flagged_rate", "flagged_any"]


def _table(members: bytes) -> np.ndarray:
    out = np.zeros(256, bool)
    out[list(members)] = True
    return out


SYMBOL, DIGIT, UPPER = _table(b"#*$%&|<>"), _table(b"0123456789"), _table(bytes(range(65, 91)))
LETTER = _table(bytes(range(65, 91)) + bytes(range(97, 123)) + bytes(range(128, 256)))
PUNCTUATION, MARK = _table(b".,;:!?\"'()-"), _table(b"!?")
CONTINUATION = _table(bytes(range(128, 192)))


def _per_doc(mask: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    sums = np.zeros(len(mask) + 1, np.int64)
    np.cumsum(mask, out=sums[1:])
    return np.diff(sums[offsets])


def repeated_in_doc(hashes: np.ndarray, doc: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(order that brings equal entries of a document together, first of its group in that order)."""
    marks = hashes + K.mix(doc.astype(K.U64) + K.U64(1))
    order = np.argsort(marks, kind="stable")
    new = np.ones(len(order), bool)
    new[1:] = marks[order[1:]] != marks[order[:-1]]
    return order, new


def statistics(chunk: K.Chunk, lexicon: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(base statistics as whole numbers, features) of every document of a chunk."""
    data, offsets = chunk.data, chunk.offsets
    w = K.words(chunk)
    n_words = w.counts
    lead = np.concatenate([[0], np.cumsum(~CONTINUATION[data])])
    sums = np.concatenate([[0], np.cumsum(lead[w.ends] - lead[w.starts])])
    word_chars = np.diff(sums[w.bounds])
    symbols = _per_doc(SYMBOL[data], offsets)

    prefix = K.Prefix(K.BYTE_TABLE[data])
    breaks = np.flatnonzero(data == 10)
    starts = np.unique(np.concatenate([offsets[:-1], breaks + 1]))
    starts = starts[starts < len(data)]
    ends = np.minimum(np.append(starts[1:], len(data)), len(data))
    ends = ends - (data[np.maximum(ends - 1, 0)] == 10)
    doc = np.searchsorted(offsets, starts, "right") - 1
    wordy = np.searchsorted(w.starts, ends) > np.searchsorted(w.starts, starts)
    s, e, d = starts[wordy], ends[wordy], doc[wordy]
    order, new = repeated_in_doc(prefix.spans(s, e) + (e - s).astype(K.U64), d)
    dup_lines = np.bincount(d[order][~new], minlength=chunk.n)
    lines = np.bincount(d, minlength=chunk.n)

    values = K.mix(prefix.spans(w.starts, w.ends) + (w.ends - w.starts).astype(K.U64))
    repeat_words = np.zeros(chunk.n, np.int64)
    windows = K.Prefix(values).windows(REPEAT_WINDOW)
    at = np.flatnonzero(K.valid_windows(w.bounds, REPEAT_WINDOW, len(windows)))
    if len(at):
        order, new = repeated_in_doc(windows[at], np.searchsorted(w.bounds, at, "right") - 1)
        twice = ~new
        twice[:-1] |= ~new[1:]
        hit = at[order[twice]]
        repeat_words = _per_doc(K.covered(hit, hit + REPEAT_WINDOW, len(values)), w.bounds)

    letters = K.words(chunk, ~LETTER)
    flagged = np.zeros(chunk.n, np.int64)
    if len(lexicon):
        lower = K.Prefix(K.BYTE_TABLE[K.LOWER[data]])
        marks = K.mix(lower.spans(letters.starts, letters.ends) + (letters.ends - letters.starts).astype(K.U64))
        found = lexicon[np.minimum(np.searchsorted(lexicon, marks), len(lexicon) - 1)] == marks
        flagged = _per_doc(found, letters.bounds)

    sizes = np.maximum(np.diff(offsets), 1)
    nw = np.maximum(n_words, 1)
    n_letters = np.maximum(_per_doc(LETTER[data], offsets), 1)
    short = _per_doc((w.ends - w.starts) <= 1, w.bounds)
    features = np.stack(
        [
            np.log1p(n_words), word_chars / nw, symbols / nw, dup_lines / np.maximum(lines, 1), repeat_words / nw,
            _per_doc(UPPER[data], offsets) / n_letters, _per_doc(DIGIT[data], offsets) / sizes, _per_doc(PUNCTUATION[data], offsets) / nw,
            _per_doc(MARK[data], offsets) / nw, short / nw, np.sqrt(flagged / nw), np.minimum(flagged, 4) / 4.0,
        ],
        axis=1,
    )
    return np.stack([n_words, word_chars, symbols, dup_lines, repeat_words], axis=1).astype(np.int64), features


def lexicon_marks(words: list[str]) -> np.ndarray:
    """Sorted hashes of lower-case words, as ``statistics`` looks them up."""
    blob = [w.encode() for w in words]
    offsets = np.concatenate([[0], np.cumsum([len(b) for b in blob])]).astype(np.int64)
    data = np.frombuffer(b"".join(blob), np.uint8)
    return np.sort(K.mix(K.Prefix(K.BYTE_TABLE[data]).spans(offsets[:-1], offsets[1:]) + np.diff(offsets).astype(K.U64))) if blob else np.zeros(0, K.U64)


@dataclass
class Forest:
    """Complete binary trees in arrays; ``depth[t, leaf]`` is the expected path length, 1 on average."""

    feature: np.ndarray
    split: np.ndarray
    depth: np.ndarray
    levels: int

    def scores(self, x: np.ndarray, unseen: np.ndarray | None = None) -> np.ndarray:
        """2^(-mean path / expected path): near 1 is anomalous.

        ``unseen[i, t]``: only these trees judge row i; all of them where there is none.
        """
        if not len(x) or not len(self.feature):
            return np.zeros(len(x))
        unseen = np.ones((len(x), len(self.feature)), bool) if unseen is None else unseen | ~unseen.any(axis=1, keepdims=True)
        total, rows = np.zeros(len(x)), np.arange(len(x))
        for t in range(len(self.feature)):
            node = np.zeros(len(x), np.int64)
            for _ in range(self.levels):
                node = 2 * node + 1 + (x[rows, self.feature[t, node]] >= self.split[t, node])
            total += np.where(unseen[:, t], self.depth[t, node], 0.0)
        return 2.0 ** (-total / unseen.sum(axis=1))


def expected_path(n: int) -> float:
    return 0.0 if n < 2 else 2.0 * (np.log(n - 1) + 0.5772156649015329) - 2.0 * (n - 1) / n


@dataclass
class Draw:
    """Which labelled rows a tree gets: each by its own hash, so tasks agree without talking to each other."""

    clean: float
    bad: float
    trees: int = TREES

    @staticmethod
    def of(n_clean: int, n_bad: int, subsample: int = SUBSAMPLE, bad_share: float = BAD_SHARE) -> Draw:
        """About ``subsample`` rows a tree; half of the clean rows at most, so that the other trees can judge a row."""
        few = min(n_bad, max(1, int(subsample * bad_share)))
        return Draw(min(0.5, (subsample - few) / n_clean), few / n_bad)

    def members(self, marks: np.ndarray, bad: np.ndarray) -> np.ndarray:
        """[row, tree] of rows with 64-bit ``marks``."""
        with np.errstate(over="ignore"):
            keys = K.mix(marks[:, None] + K.mix(np.arange(1, self.trees + 1, dtype=K.U64) * K.U64(0x9E3779B97F4A7C15))[None, :])
        return (keys >> K.U64(11)).astype(np.float64) * 2.0**-53 < np.where(bad, self.bad, self.clean)[:, None]


def grow(x: np.ndarray, members: np.ndarray, subsample: int = SUBSAMPLE, seed: int = 7) -> Forest:
    """Tree t splits the rows ``members[:, t]`` of ``x`` at random features and places; trees with less than two rows tell nothing."""
    rng = np.random.default_rng(seed)
    levels, trees = max(1, int(np.ceil(np.log2(subsample)))) + 2, members.shape[1]
    nodes = (1 << (levels + 1)) - 1
    feature, split, depth = np.zeros((trees, nodes), np.int64), np.full((trees, nodes), np.inf), np.ones((trees, nodes))

    def fill(t, node, value):
        while node < nodes:
            depth[t, node] = value
            node = 2 * node + 1

    for t in range(trees):
        rows = x[members[:, t]]
        if len(rows) < 2:
            continue
        scale = expected_path(len(rows))
        todo = [(0, rows, 0)]
        while todo:
            node, part, level = todo.pop()
            spread = np.flatnonzero(part.max(axis=0) > part.min(axis=0)) if len(part) > 1 else []
            if level >= levels or not len(spread):
                fill(t, node, (level + expected_path(len(part))) / scale)
                continue
            f = int(rng.choice(spread))
            at = rng.uniform(part[:, f].min(), part[:, f].max())
            right = part[:, f] >= at
            feature[t, node], split[t, node] = f, at
            todo += [(2 * node + 1, part[~right], level + 1), (2 * node + 2, part[right], level + 1)]
    return Forest(feature, split, depth, levels)


def base_failed(base: np.ndarray) -> np.ndarray:
    return (base[:, 0] < MIN_WORDS) | (100 * base[:, 4] > MAX_REPEAT_PERCENT * base[:, 0])


@dataclass
class QualityModel:
    forest: Forest | None
    threshold: float
    lexicon: np.ndarray
    words: list[str]

    def judge(self, base: np.ndarray, features: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(base_failed, score, kept)."""
        failed = base_failed(base)
        score = self.forest.scores(features) if self.forest else np.zeros(len(base))
        return failed, score, ~failed & (score <= self.threshold)


def labelled_rows(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """doc_id, text, bad, toxic of all labelled documents.

    Texts meet their labels in a shuffled join, so the driver never holds the labels; a bit map of the labelled ids, of bounded size, keeps most others out of it.
    """
    one = labels.filter("doc_id is not null").groupBy("doc_id").agg(F.min("quality").alias("quality"), F.max(F.coalesce("toxic", F.lit(0))).alias("toxic"))
    picked = runtime.cut(one.filter("quality is not null").select("doc_id", ((F.col("quality") < 1) | (F.col("toxic") > 0)).alias("bad"), (F.col("toxic") > 0).alias("toxic")), "picked")
    bits = min(MAP_BITS, 1 << max(15, (16 * picked.count()).bit_length()))
    slot = F.pmod(F.xxhash64(F.col("doc_id").cast("string")), F.lit(bits))
    place, at = F.shiftright(slot, 15).alias("place__"), slot.bitwiseAND(F.lit((1 << 15) - 1)).alias("at__")
    maps = picked.select(place, at).groupBy("place__").agg(F.bitmap_construct_agg("at__").alias("map__"))
    likely = docs.select("doc_id", "text", place, at).join(F.broadcast(maps), "place__")
    likely = likely.filter("(cast(conv(hex(substring(map__, cast(at__ div 8 as int) + 1, 1)), 16, 10) as int) & shiftleft(1, cast(at__ % 8 as int))) <> 0")
    return runtime.cut(likely.select("doc_id", "text").join(picked.hint("merge"), "doc_id"), "labelled")


def learn_lexicon(rows: DataFrame) -> list[str]:
    """Words of letters that labelled toxic documents hold far more often than the others do."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        letters, seen = re.compile(rb"[a-z\x80-\xff]+"), (Counter(), Counter())

        def held() -> pa.RecordBatch:
            other, toxic = seen
            found = list(other.keys() | toxic.keys())
            out = pa.RecordBatch.from_arrays([pa.array([m.decode() for m in found], pa.string()), pa.array([toxic[m] for m in found], pa.int64()), pa.array([other[m] for m in found], pa.int64())], ["word", "t", "o"])
            other.clear(), toxic.clear()
            return out

        for batch in batches:
            for text, toxic in zip(batch["text"].to_pylist(), batch["toxic"].to_pylist(), strict=True):
                seen[toxic].update(set(letters.findall((text or "").encode().lower())))
                if len(seen[0]) + len(seen[1]) >= HELD_WORDS:
                    yield held()
        yield held()

    counts = rows.groupBy().agg(F.sum(F.col("toxic").cast("int")).alias("t"), F.sum((~F.col("toxic")).cast("int")).alias("o")).first()
    if not counts["t"] or not counts["o"]:
        return []
    words = rows.select("text", "toxic").mapInArrow(run, "word string, t long, o long").groupBy("word").agg(F.sum("t").alias("t"), F.sum("o").alias("o"))
    rate = (F.col("t") / counts["t"]) / ((F.col("o") + 0.5) / counts["o"])
    least = max(3, counts["t"] // 50)
    return sorted(r["word"] for r in words.filter((F.col("t") >= least) & (rate > 20)).select("word").collect())


def labelled_statistics(rows: DataFrame, lexicon: np.ndarray) -> DataFrame:
    """bad, failed (the base rules), mark (64 bits of the row), features (doubles as bytes), once for each id and text."""

    def make(batch: pa.RecordBatch) -> list[pa.Array]:
        held = [statistics(c, lexicon) for c in K.chunks(batch["text"])]
        return [pa.array(np.concatenate([base_failed(base) for base, _ in held])), pa.array([x.tobytes() for _, part in held for x in part], pa.binary())]

    marked = rows.withColumn("mark", F.xxhash64("doc_id", "text"))
    return runtime.cut(append_columns(marked, make, "failed boolean, features binary", keep=["doc_id", "bad", "mark"]).dropDuplicates(["doc_id", "mark"]).drop("doc_id"), "statistics")


def _unpacked(batch: pa.RecordBatch | pa.Table) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(marks, bad, features)"""
    x = np.frombuffer(b"".join(batch["features"].to_pylist()), np.float64).reshape(batch.num_rows, len(FEATURES))
    return np.asarray(batch["mark"]).view(K.U64), np.asarray(batch["bad"].to_pylist(), bool), x


def drawn_rows(seen: DataFrame, draw: Draw) -> tuple[np.ndarray, np.ndarray]:
    """(features, members) of the rows that any tree draws, in an order of their own."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            marks, bad, _ = _unpacked(batch)
            yield batch.filter(pa.array(draw.members(marks, bad).any(axis=1)))

    held = seen.select("mark", "bad", "features").mapInArrow(run, "mark long, bad boolean, features binary").toArrow()
    marks, bad, x = _unpacked(held)
    order = np.lexsort((*x.T[::-1], marks))
    return x[order], draw.members(marks[order], bad[order])


def at_share(bits: DataFrame, share: float) -> float | None:
    """The smallest of the scores, of which ``share`` are not above it; exact.  None without scores.

    ``bits``: positive doubles, as their 64 bits in one column of long, which have the same order.  The driver sees counts of
    ranges, ever narrower around the place.
    """
    name, rank, shift = bits.columns[0], None, 44
    while True:
        counts = sorted(tuple(r) for r in bits.groupBy(F.shiftright(name, shift).alias("range")).count().collect())
        if not counts:
            return None
        if rank is None:
            rank = max(0, int(np.ceil(sum(n for _, n in counts) * share)) - 1)
        for held, n in counts:
            if rank < n:
                break
            rank -= n
        if not shift:
            return float(np.array([held], np.int64).view(np.float64)[0])
        bits = bits.filter(F.shiftright(name, shift) == held)
        shift = 0 if n <= HELD_SCORES or shift == 14 else shift - 10


def fit(docs: DataFrame, labels: DataFrame, clean_loss: float = CLEAN_LOSS) -> QualityModel:
    """Learns the word list, grows the forest and calibrates the threshold, from all labelled rows."""
    rows = labelled_rows(docs, labels)
    words = learn_lexicon(rows)
    lexicon = lexicon_marks(words)
    seen = labelled_statistics(rows, lexicon)
    kinds = {r["bad"]: r["count"] for r in seen.groupBy("bad").count().collect()}
    if len(kinds) < 2:
        return QualityModel(None, 1.0, lexicon, words)
    draw = Draw.of(kinds[False], kinds[True])
    forest = grow(*drawn_rows(seen, draw))

    def judge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            marks, bad, x = _unpacked(batch)
            yield pa.RecordBatch.from_arrays([pa.array(forest.scores(x, ~draw.members(marks, bad)).view(np.int64))], ["bits"])

    clean = seen.filter("not bad and not failed").select("mark", "bad", "features")
    threshold = at_share(runtime.cut(clean.mapInArrow(judge, "bits long"), "clean-scores"), 1 - clean_loss)
    return QualityModel(forest, 1.0 if threshold is None else threshold, lexicon, words)


def quality_filter(docs: DataFrame, model: QualityModel, keep: list[str] | None = None) -> DataFrame:
    """``docs`` with its statistics, score, base_failed and quality_kept."""

    def make(batch: pa.RecordBatch) -> list[pa.Array]:
        base, score, failed, kept = [], [], [], []
        for chunk in K.chunks(batch["text"]):
            b, x = statistics(chunk, model.lexicon)
            f, s, k = model.judge(b, x)
            base.append(b), score.append(s), failed.append(f), kept.append(k)
        base = np.concatenate(base)
        return [*[pa.array(base[:, i]) for i in range(len(BASE))], pa.array(np.concatenate(score)), pa.array(np.concatenate(failed)), pa.array(np.concatenate(kept))]

    return append_columns(docs, make, "n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, anomaly double, base_failed boolean, quality_kept boolean", keep)


def clean_corpus(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """``docs`` without rejected rows, in its own columns."""
    model = fit(docs, labels)
    judged = quality_filter(docs.select("doc_id", "text", F.struct(*docs.columns).alias("row")), model, keep=["row"])
    return judged.filter("quality_kept").select(*[F.col(f"row.`{c}`").alias(c) for c in docs.columns])


def op4_isolation_forest(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = runtime.table(spark, sf_dir, "documents").select("doc_id", "text")
    model = fit(docs, runtime.table(spark, sf_dir, "labels"))
    return quality_filter(docs, model, keep=["doc_id"]).withColumnRenamed("quality_kept", "kept")
