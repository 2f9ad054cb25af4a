"""Incremental substring dedup over a log-structured index of window fingerprints.

The index is a set of immutable runs, each sorted by fingerprint and dealt into the same number of buckets.  A new batch
becomes a run of its own; it is merge-joined with the runs of history, the hits are verified window by window on whole
texts, and compaction merges all runs into one.  Runs are bucketed tables of the session's warehouse, so that merges and
compaction shuffle nothing.  A log beside them says which runs hold and which batches they have; a run that was written but
not logged does not count, and an index opened by the name of an earlier one goes on from its log.

Cases: NULL or empty texts, and texts shorter than a window, have nothing removed (NULL text: no words, kept text empty).
Repeated rows repeat each other's windows and both lose them.  An empty table gives an empty result.  Columns beside
doc_id and text pass through ``clean_corpus``.
"""

from __future__ import annotations

import uuid
from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from readbins import runtime
from readbins.llm import spans
from readbins.llm import textkernel as K

WINDOW, GRAM = 35, 8


class FingerprintIndex:
    """Sorted immutable runs of (fp, ctx, n).  A batch id is ingested once; a repeated id changes nothing."""

    def __init__(self, spark: SparkSession, units: spans.Units | None = None, buckets: int | None = None, name: str | None = None):
        self.spark, self.units = spark, units or spans.Units("words", WINDOW, GRAM)
        self.buckets = buckets or runtime.default_parallelism(spark)
        self.name = name or f"substring_index_{uuid.uuid4().hex[:10]}"
        self.runs: list[str] = []
        self.batches: set[str] = set()
        self._written, self._version = 0, 0
        self.log = f"{self.name}_log"
        if spark.catalog.tableExists(self.log):
            self._reopen()

    def _reopen(self) -> None:
        """State as of the last log entry: one row an append or compaction."""
        entries = self.spark.table(self.log).orderBy("version").collect()
        for e in entries:
            self.runs, self._written, self._version = list(e["runs"]), e["written"], e["version"]
        self.batches = {e["batch"] for e in entries if e["batch"] is not None}
        if entries:
            self.buckets = entries[-1]["buckets"]

    def _commit(self, runs: list[str], batch_id: str | None = None) -> None:
        """Makes ``runs`` the valid ones by one more log entry."""
        names = F.array(*[F.lit(r) for r in runs]).cast("array<string>")
        entry = self.spark.range(1).select(F.lit(self._version + 1).cast("long").alias("version"), F.lit(self._written).alias("written"), F.lit(self.buckets).alias("buckets"), names.alias("runs"), F.lit(batch_id).cast("string").alias("batch"))
        entry.coalesce(1).write.format("parquet").mode("append").saveAsTable(self.log)
        self._version, self.runs = self._version + 1, runs

    def _write(self, keys: DataFrame) -> str:
        name = f"{self.name}_{self._written}"
        self._written += 1
        keys.write.format("parquet").mode("overwrite").bucketBy(self.buckets, "fp").sortBy("fp", "ctx").saveAsTable(name)
        return name

    def _merge(self, tables: list[str]) -> DataFrame:
        """Full outer merge-join of sorted runs on (fp, ctx); both sides are already dealt by fp."""

        def two(a: DataFrame, b: DataFrame) -> DataFrame:
            b = b.select(F.col("fp").alias("fp_b"), F.col("ctx").alias("ctx_b"), F.col("n").alias("n_b"))
            both = a.join(b, (a["fp"] == b["fp_b"]) & (a["ctx"] == b["ctx_b"]), "full_outer")
            return both.select(F.coalesce("fp", "fp_b").alias("fp"), F.coalesce("ctx", "ctx_b").alias("ctx"), (F.coalesce("n", F.lit(0)) + F.coalesce("n_b", F.lit(0))).alias("n"))

        return reduce(two, [self.spark.table(t) for t in tables])

    def append(self, docs: DataFrame, batch_id: str) -> str | None:
        """Ingests a batch as one more run; its name, or None if the batch was there already."""
        if batch_id in self.batches:
            return None
        keys = spans.occurrences(docs, self.units).groupBy("fp", "ctx").agg(F.count(F.lit(1)).alias("n"))
        with co_bucketed(self.spark):
            run = self._write(keys.repartition(self.buckets, "fp"))
        self._commit([*self.runs, run], batch_id)
        self.batches.add(batch_id)
        return run

    def probe(self, run: str) -> DataFrame:
        """(fp, ctx, mode) of keys of ``run`` that meet history (all other runs) or repeat within the run."""
        mine = self.spark.table(run)
        others = [r for r in self.runs if r != run]
        joined = spans.verdicts(self._merge([run, *others]) if others else mine)
        return joined.join(mine.select("fp", "ctx"), ["fp", "ctx"], "left_semi")

    def compact(self) -> None:
        """Merges all runs into one and drops them."""
        if len(self.runs) < 2:
            return
        with co_bucketed(self.spark):
            merged = self._write(self._merge(self.runs))
        old = self.runs
        self._commit([merged])
        for run in old:
            self.spark.sql(f"DROP TABLE IF EXISTS {run} PURGE")

    def keys(self) -> DataFrame:
        if not self.runs:
            return self.spark.createDataFrame([], "fp long, ctx long, n long")
        return self._merge(self.runs)

    def drop(self) -> None:
        for table in [self.log, *self.runs]:
            self.spark.sql(f"DROP TABLE IF EXISTS {table} PURGE")
        self.runs, self.batches = [], set()


class co_bucketed:
    """While a merge is planned, rows dealt by fp alone count as dealt for a join on (fp, ctx)."""

    KEY = "spark.sql.requireAllClusterKeysForCoPartition"

    def __init__(self, spark: SparkSession):
        self.spark = spark

    def __enter__(self):
        self.old = self.spark.conf.get(self.KEY)
        self.spark.conf.set(self.KEY, "false")

    def __exit__(self, *_):
        self.spark.conf.set(self.KEY, self.old)


def removals(docs: DataFrame, index: FingerprintIndex) -> DataFrame:
    """``docs`` with text_hash and found: which windows also start elsewhere in what the index holds.

    ``docs`` must hold all rows the index was built from, as windows are verified on texts.
    """
    units = index.units
    with co_bucketed(docs.sparkSession):
        verdict = runtime.cut(spans.verdicts(index.keys()), "verdicts")
    found = runtime.cut(spans.hits(spans.occurrences(docs, units), verdict), "hits")
    partial = found.filter(F.exists("found", lambda x: x.bitwiseAND(F.lit(7)) > spans.ALL))
    texts = spans.by_row(spans.keyed(docs), partial, "inner")
    extra = spans.repeated_windows(spans.single_windows(texts, units, (spans.MIXED, spans.SINGLE)))
    return spans.with_spans(docs, found, extra)


def finish(marked: DataFrame, units: spans.Units) -> DataFrame:
    """doc_id, [row,] kept_text, n_words, n_removed, removed (word spans [start, end)) of every row."""
    fields = [f for f in marked.schema.fields if f.name in ("doc_id", "row")]
    extra = "n_words long, n_removed long, removed array<struct<start:long,end:long>>"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for chunk in K.chunks(batch["text"]):
                w = K.words(chunk)
                gone = spans.removed_mask(batch, chunk, units, w.bounds)
                part = batch.slice(chunk.rows.start, chunk.n)
                texts = join_words(chunk, w, ~gone)
                lists = spans.span_lists(gone, w.bounds)
                sums = np.concatenate([[0], np.cumsum(gone)])[w.bounds]
                yield pa.RecordBatch.from_arrays([*[part[f.name] for f in fields], pa.array(texts, pa.string()), pa.array(w.counts.astype(np.int64)), pa.array(np.diff(sums).astype(np.int64)), lists], [*[f.name for f in fields], "kept_text", "n_words", "n_removed", "removed"])

    head = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in fields)
    return marked.select(*[F.col(f"`{f.name}`") for f in fields], "text", "found").mapInArrow(run, f"{head}, kept_text string, {extra}")


def join_words(chunk: K.Chunk, w: K.Words, keep: np.ndarray) -> list[str]:
    """The kept words of every document, joined by one space."""
    starts, ends = w.starts[keep], w.ends[keep]
    bounds = np.concatenate([[0], np.cumsum(keep)])[w.bounds]
    sizes = ends - starts
    where = np.cumsum(sizes + 1) - (sizes + 1)
    total = int((sizes + 1).sum())
    out = np.full(total, 0x20, np.uint8)
    step = np.arange(total - len(sizes)) if total else np.zeros(0, np.int64)
    first = np.cumsum(sizes) - sizes
    which = np.repeat(np.arange(len(sizes)), sizes)
    within = step - first[which]
    out[where[which] + within] = chunk.data[starts[which] + within]
    blob = out.tobytes()
    cuts = np.append(where, total)[bounds]
    return [blob[cuts[i] : max(cuts[i], cuts[i + 1] - 1)].decode("utf-8") for i in range(chunk.n)]


def substring_dedup(docs: DataFrame, window: int = WINDOW, gram: int = GRAM, batches: int = 2, index: FingerprintIndex | None = None) -> DataFrame:
    """doc_id, kept_text, n_words, n_removed, removed: every row without the words of windows that also start elsewhere.

    The rows enter the index in ``batches`` deliveries (by hash of their id), each merge-joined with the runs before it
    when the runs are compacted.  Without an ``index`` given, its tables go when the repeats are known.
    A column ``row`` passes through; other columns beside doc_id and text leave.
    """
    own = index is None
    index = index or FingerprintIndex(docs.sparkSession, spans.Units("words", window, gram))
    docs = docs.select(*[c for c in ("doc_id", "text", "row") if c in docs.columns])
    part = F.pmod(F.hash("doc_id"), F.lit(batches))
    for b in range(batches):
        index.append(docs.filter(part == b), f"batch-{b}")
        index.compact()
    marked = removals(docs, index)
    if own:
        index.drop()
    return finish(marked, index.units)


def clean_corpus(docs: DataFrame, window: int = WINDOW, gram: int = GRAM) -> DataFrame:
    """``docs`` with its own columns; text without repeated windows, untouched where nothing repeats; wordless rows leave."""
    columns = docs.columns
    done = substring_dedup(docs.select("doc_id", "text", F.struct(*columns).alias("row")), window, gram)
    text = F.when(F.col("n_removed") > 0, F.col("kept_text")).otherwise(F.col("row.text"))
    changed = {"text": text} | ({"n_chars": F.when(F.col("n_removed") > 0, F.char_length("kept_text").cast("long")).otherwise(F.col("row.n_chars"))} if "n_chars" in columns else {})
    return done.filter("n_words > n_removed").select(*[changed.get(c, F.col(f"row.`{c}`")).alias(c) for c in columns])


def op2_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = runtime.table(spark, sf_dir, "documents").select("doc_id", "text")
    return substring_dedup(docs).select("doc_id", "n_words", "n_removed", F.sha2(F.col("kept_text").cast("binary"), 256).alias("kept_sha256"))


OP2_SQL = f"""
with d as (select row_number() over () as r, doc_id, regexp_extract_all(coalesce(text, ''), '[^\\x20\\x09-\\x0D]+') as words from documents),
t as (select r, unnest(words) as word, unnest(range(len(words))) as pos from d),
w as (select r, pos, word, case when count(*) over ahead = {WINDOW} then string_agg(word, ' ') over ahead end as seq
    from t window ahead as (partition by r order by pos rows between current row and {WINDOW - 1} following)),
twice as (select seq from w where seq is not null group by seq having count(*) > 1),
marked as (select r, pos, word, coalesce(bool_or(twice.seq is not null) over (partition by r order by pos rows between {WINDOW - 1} preceding and current row), false) as gone
    from w left join twice using (seq)),
kept as (select r, count(*) filter (gone) as n_removed, string_agg(word, ' ' order by pos) filter (not gone) as text from marked group by r)
select doc_id, len(words)::bigint as n_words, coalesce(n_removed, 0)::bigint as n_removed, sha256(coalesce(kept.text, '')) as kept_sha256
from d left join kept using (r)
"""
