"""Token counts as additive rollups that signed changes maintain.

A batch of changes (insert, delete, revise) becomes signed entries per document and tokenizer version, and their sums per
(source, language, version) become one delta.  Totals are sums of committed deltas.  A batch takes effect when its marker
is created, after everything else is written; a batch id that has a marker is skipped, and what a failed attempt left
without a marker is overwritten, so batches are idempotent.  ``compact`` folds deltas into one snapshot.

Entries are additive too: the counts a delete or revision takes back are what the ledger holds for that id, so revised
texts need not be sent with their old form.

Cases: insert adds a row even where its id is present (a multiset); delete takes back all rows of an id, revise takes them
back and adds the new one; deletes of unknown ids and of NULL ids change nothing.  Within a batch an id is inserted, or
deleted, or revised once; anything else raises.  NULL text has 0 tokens; NULL source or lang are groups of their own.  An empty batch is committed.
"""

from __future__ import annotations

import base64
import hashlib
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from readbins import runtime
from readbins.llm import textkernel as K
from readbins.llm.frames import append_columns

VOCABULARY = "/opt/tokenizers/byte_bpe_50k.tiktoken"
#: Fixed value: the splitting pattern that belongs to the vocabulary.
PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"
GROUP = ["source", "lang", "tokenizer"]


@lru_cache(maxsize=2)
def _encoding(blob: bytes):
    import tiktoken

    ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, blob.splitlines())}
    return tiktoken.Encoding(hashlib.sha1(blob).hexdigest(), pat_str=PATTERN, mergeable_ranks=ranks, special_tokens={})


def bpe_counter(path: str = VOCABULARY):
    """Counts tokens of a byte-level BPE vocabulary; its bytes travel with the job."""
    with open(path, "rb") as f:
        blob = f.read()

    def count(texts: pa.Array) -> np.ndarray:
        encode = _encoding(blob).encode_ordinary
        return np.array([len(encode(t)) if t else 0 for t in texts.to_pylist()], np.int64)

    return count


def word_counter(texts: pa.Array) -> np.ndarray:
    """Counts maximal runs of non-space characters."""
    counts = [K.words(c).counts for c in K.chunks(texts)]
    return np.concatenate(counts).astype(np.int64) if counts else np.zeros(0, np.int64)


def default_tokenizers(path: str = VOCABULARY) -> dict:
    return {"byte-bpe-50k": bpe_counter(path), "words-1": word_counter}


class TokenRollup:
    """Ledger, deltas and commit markers below one shared folder."""

    def __init__(self, spark: SparkSession, root: str | None = None, tokenizers: dict | None = None):
        self.spark = spark
        self.root = root or runtime.scratch_path(spark, "token-rollup")
        self.tokenizers = tokenizers or default_tokenizers()

    def _fs(self, path: str):
        target = self.spark._jvm.org.apache.hadoop.fs.Path(path)
        return target.getFileSystem(self.spark._jsc.hadoopConfiguration()), target

    def _marker(self, batch_id: str) -> str:
        return f"{self.root}/commits/{hashlib.sha1(batch_id.encode()).hexdigest()}"

    def committed(self) -> list[str]:
        """Names of committed batches that are not folded into the snapshot, and of the snapshot."""
        fs, path = self._fs(f"{self.root}/commits")
        names = {s.getPath().getName() for s in fs.listStatus(path)} if fs.exists(path) else set()
        snapshots = sorted((n for n in names if n.startswith("snapshot-")), key=lambda n: int(n.split("-")[1]))
        folded = set()
        if snapshots:
            folded = {r[0] for r in self.spark.read.parquet(f"{self.root}/folded/{snapshots[-1]}").collect()}
        return sorted(n for n in names if not n.startswith("snapshot-") and n not in folded) + snapshots[-1:]

    def _counted(self, rows: DataFrame) -> DataFrame:
        """doc_id, GROUP, tokens, bytes of every row and tokenizer version."""
        counters = self.tokenizers
        names = list(counters)

        def make(batch: pa.RecordBatch) -> list[pa.Array]:
            texts = batch["text"]
            sizes = np.diff(K.string_parts(texts)[1])
            return [*[pa.array(counters[n](texts)) for n in names], pa.array(sizes.astype(np.int64))]

        ddl = ", ".join(f"t{i} long" for i in range(len(names))) + ", n_bytes long"
        wide = append_columns(rows, make, ddl, keep=["doc_id", "source", "lang"])
        versions = F.array(*[F.struct(F.lit(n).alias("tokenizer"), F.col(f"t{i}").alias("tokens")) for i, n in enumerate(names)])
        return wide.select("doc_id", "source", "lang", F.explode(versions).alias("v"), F.col("n_bytes").alias("bytes")).select("doc_id", "source", "lang", "v.tokenizer", "v.tokens", "bytes")

    def ledger(self) -> DataFrame:
        """doc_id, GROUP, docs, tokens, bytes now held."""
        kept = [f"{self.root}/entries/{n}" for n in self.committed()]
        if not kept:
            return self.spark.createDataFrame([], "doc_id long, source string, lang string, tokenizer string, docs long, tokens long, bytes long")
        rows = self.spark.read.parquet(*kept)
        return rows.groupBy("doc_id", *GROUP).agg(*[F.sum(c).cast("long").alias(c) for c in ("docs", "tokens", "bytes")]).filter("docs <> 0")

    def apply(self, batch_id: str, changes: DataFrame) -> bool:
        """Commits (change, doc_id, text, source, lang) once; False if that batch was committed before."""
        name = self._marker(batch_id).rsplit("/", 1)[1]
        fs, marker = self._fs(self._marker(batch_id))
        if fs.exists(marker):
            return False
        kinds = changes.filter("doc_id is not null").groupBy("doc_id").agg(*[F.sum((F.col("change") == k).cast("long")).alias(k) for k in ("insert", "delete", "revise")])
        if not kinds.filter("(insert > 0 and delete + revise > 0) or revise > 1 or (revise > 0 and delete > 0)").isEmpty():
            raise ValueError("within a batch an id is inserted, or deleted, or revised once")
        fresh = self._counted(changes.filter("change in ('insert', 'revise')")).withColumn("docs", F.lit(1).cast("long"))
        gone = changes.filter("change in ('delete', 'revise') and doc_id is not null").select("doc_id").distinct()
        back = self.ledger().join(gone, "doc_id").select("doc_id", *GROUP, *[(-F.col(c)).alias(c) for c in ("tokens", "bytes", "docs")]) if self.committed() else None
        entries = fresh if back is None else fresh.unionByName(back)
        entries = runtime.cut(entries.select("doc_id", *GROUP, "docs", "tokens", "bytes"), "entries", f"{self.root}/entries/{name}")
        sums = entries.groupBy(*GROUP).agg(*[F.sum(c).cast("long").alias(c) for c in ("docs", "tokens", "bytes")])
        sums.write.mode("overwrite").parquet(f"{self.root}/deltas/{name}")
        return bool(fs.createNewFile(marker))

    def totals(self) -> DataFrame:
        """GROUP, docs, tokens, bytes: the sum of all committed deltas."""
        kept = [f"{self.root}/deltas/{n}" for n in self.committed()]
        if not kept:
            return self.spark.createDataFrame([], "source string, lang string, tokenizer string, docs long, tokens long, bytes long")
        return self.spark.read.parquet(*kept).groupBy(*GROUP).agg(*[F.sum(c).cast("long").alias(c) for c in ("docs", "tokens", "bytes")]).filter("docs <> 0 or tokens <> 0")

    def compact(self) -> str | None:
        """Folds all committed batches into one snapshot; readers see either the batches or the snapshot."""
        names = self.committed()
        if not names:
            return None
        fs, path = self._fs(f"{self.root}/commits")
        numbers = [int(s.getPath().getName().split("-")[1]) for s in fs.listStatus(path) if s.getPath().getName().startswith("snapshot-")]
        name = f"snapshot-{max(numbers, default=0) + 1}"
        self.ledger().select("doc_id", *GROUP, "docs", "tokens", "bytes").write.mode("overwrite").parquet(f"{self.root}/entries/{name}")
        self.totals().coalesce(1).write.mode("overwrite").parquet(f"{self.root}/deltas/{name}")
        every = [s.getPath().getName() for s in fs.listStatus(path) if not s.getPath().getName().startswith("snapshot-")]
        self.spark.createDataFrame([(n,) for n in every], "name string").coalesce(1).write.mode("overwrite").parquet(f"{self.root}/folded/{name}")
        fs.createNewFile(self.spark._jvm.org.apache.hadoop.fs.Path(f"{self.root}/commits/{name}"))
        return name


def op1_token_rollup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Totals of ``documents`` after loads, revisions, deletes, a repeated batch and compaction.

    Of eight parts of the ids, one is first loaded as drafts and then revised, one is deleted and loaded again.
    """
    docs = runtime.table(spark, sf_dir, "documents").select("doc_id", "text", "source", "lang")
    part = F.when(F.col("doc_id").isNull(), 0).otherwise(F.pmod(F.hash("doc_id"), F.lit(8)))
    draft = docs.withColumns({"text": F.substring("text", 1, 40), "source": F.lit("draft")})

    def change(kind: str, rows: DataFrame) -> DataFrame:
        return rows.select(F.lit(kind).alias("change"), "doc_id", "text", "source", "lang")

    rollup = TokenRollup(spark)
    rollup.apply("load-0", change("insert", docs.filter(part.isin(0, 2, 3))).unionByName(change("insert", draft.filter(part == 1))))
    rollup.apply("load-1", change("insert", docs.filter(part > 3)))
    changes = change("revise", docs.filter(part == 1)).unionByName(change("delete", docs.filter(part == 2)))
    for _ in range(2):
        rollup.apply("changes", changes)
    rollup.apply("again", change("insert", docs.filter(part == 2)))
    rollup.compact()
    return rollup.totals().withColumnsRenamed({"docs": "n_docs", "tokens": "n_tokens", "bytes": "n_bytes"})
