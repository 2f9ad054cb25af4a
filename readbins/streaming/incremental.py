"""Bins kept up to date as reads arrive: k-mers of new reads meet the stored ones as runs, touched components are merged.

Insert-only.  A batch writes the next version folder and then its mark; a replayed batch id is skipped, so exactly one
version per batch takes effect, in the order of commits whatever the batch ids.  A version has the k-mers of its own batch only.  Old labels are flattened through the
merge of touched components, which is the same labelling on a small contracted graph.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.streaming import StreamingQuery

from readbins import runtime
from readbins.functions import graphs, runs, sequences
from readbins.operators import contract
from readbins.plans import binning, labeler


#: Columns of what a version holds.
TABLES = {"blocks": "bucket int, n int, size int, data binary", "reads": "read_id long, name long", "names": "name long, component long"}


class BinStore:
    """Versioned tables below ``root``: of each batch its k-mers as blocks of runs with names and its reads(read_id, name), and
    names(name, component) of all batches so far."""

    def __init__(self, spark: SparkSession, root: str, k: int = 31):
        self.spark, self.root, self.k = spark, root.rstrip("/"), k

    def _marks(self) -> dict[int, int]:
        """Committed batch ids by version: marks are named version-batch, versions count commits."""
        path = self.spark._jvm.org.apache.hadoop.fs.Path(f"{self.root}/done")
        fs = path.getFileSystem(self.spark._jsc.hadoopConfiguration())
        names = [s.getPath().getName() for s in fs.listStatus(path)] if fs.exists(path) else []
        return dict(sorted((int(v), int(b)) for v, b in (n.split("-", 1) for n in names)))

    def _table(self, name: str) -> DataFrame:
        """All batches' rows, of ``names`` those of the last version."""
        done, schema = self._marks(), T.StructType.fromDDL(TABLES[name])
        if not done:
            return self.spark.createDataFrame([], schema)
        versions = [max(done)] if name == "names" else sorted(done)
        return self.spark.read.schema(schema).parquet(*[f"{self.root}/v={v}/{name}" for v in versions])

    def kmer_table(self) -> DataFrame:
        """(kmer, component) of every k-mer stored."""
        return binning.relabelled(runs.stars(self._table("blocks"), self.k), self._table("names"), "r_min").select("kmer", "component")

    def bins(self) -> DataFrame:
        """(read_id, component) of every read stored."""
        return binning.relabelled(self._table("reads"), self._table("names")).select("read_id", "component")

    def add(self, reads: DataFrame, batch_id: int) -> bool:
        """Merges a batch of READS; False if that batch was merged before."""
        done = self._marks()
        if batch_id in done.values():
            return False
        version = max(done, default=-1) + 1
        home = f"{self.root}/v={version}"
        old_blocks, old_reads, old_names = (self._table(n) for n in ("blocks", "reads", "names"))
        fresh = reads
        if done:
            # reads stay in their places, next to those they share k-mers with, unless some are known
            known = runtime.cut(reads.select("read_id").join(old_reads.select("read_id"), "read_id", "left_semi").distinct(), "known")
            fresh = reads if known.isEmpty() else reads.join(known, "read_id", "left_anti")
        blocks = runtime.cut(sequences.joined_runs(fresh, self.k), "blocks", f"{home}/blocks")
        named, again = binning.one_name(runtime.cut(runs.named(blocks), "new-names"))
        alone = fresh.select("read_id").distinct().join(named, "read_id", "left").select("read_id", F.coalesce("name", "read_id").alias("name"))
        runtime.cut(alone, "reads", f"{home}/reads")
        links = graphs.star_edges(old_blocks.unionByName(blocks), self.k).unionByName(again)
        for end in ("src", "dst"):
            links = binning.relabelled(links, old_names, end).drop(end).withColumnRenamed("component", end)
        touched = runtime.cut(links.filter("src <> dst").select(F.greatest("src", "dst").alias("src"), F.least("src", "dst").alias("dst")).distinct(), "touched")
        joined = runtime.cut(contract.chunk_stars(touched), "chunks")
        labels = labeler.label_components(None, contract.connecting(joined), layout="split").labels
        alias = runtime.cut(contract.expand(joined, labels).select(F.col("id").alias("was"), F.col("component").alias("now")), "alias")
        names = old_names.unionByName(named.select("name", F.col("name").alias("component")).distinct())
        runtime.cut(names.join(alias, F.col("component") == F.col("was"), "left").select("name", F.coalesce("now", "component").alias("component")), "names", f"{home}/names")
        mark = self.spark._jvm.org.apache.hadoop.fs.Path(f"{self.root}/done/{version:012d}-{batch_id}")
        mark.getFileSystem(self.spark._jsc.hadoopConfiguration()).createNewFile(mark)
        return True


def incremental_bins(stream: DataFrame, store: BinStore, checkpoint: str, available_now: bool = True) -> StreamingQuery:
    """A query that merges each micro-batch of READS into ``store``."""
    writer = stream.writeStream.foreachBatch(lambda batch, i: (store.add(batch, i), None)[1]).option("checkpointLocation", checkpoint)
    return (writer.trigger(availableNow=True) if available_now else writer).start()
