"""Readers: record files of reads, edge lists, and a Python data source."""

from __future__ import annotations

import io

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from readbins.schema import EDGES, READS


def read_records(spark: SparkSession, path: str, kind: str = "auto") -> DataFrame:
    """READS from text files of four-line (``@``) or headed (``>``) records, split in blocks at record starts.

    The separator is the record mark at a line start, so a block never cuts a record and blocks are read in parallel.
    Ids number the records by file block; they are unique, not dense.
    """
    if kind == "auto":
        first = spark.read.text(path).filter("value <> ''").limit(1).collect()
        kind = "headed" if first and first[0][0].startswith(">") else "four-line"
    mark = ">" if kind == "headed" else "@"
    raw = spark.read.option("lineSep", f"\n{mark}").text(path).withColumn("id", F.monotonically_increasing_id())
    lines = F.split(F.regexp_replace("value", f"^{mark}", ""), "\r?\n")
    body = F.array_join(F.slice(lines, 2, F.greatest(F.size(lines) - 1, F.lit(0))), "") if kind == "headed" else F.get(lines, 1)
    out = raw.select(F.col("id").cast("long").alias("read_id"), F.upper(body).alias("seq"), F.col("id").cast("long").alias("origin"))
    return out.filter("seq is not null and seq <> ''")


def reads_from_lines(lines: DataFrame, column: str = "value") -> DataFrame:
    """READS from one sequence per line."""
    return lines.select(F.monotonically_increasing_id().alias("read_id"), F.upper(F.trim(column)).alias("seq")).filter("seq <> ''").withColumn("origin", F.col("read_id"))


def edge_list(spark: SparkSession, path: str, fmt: str = "parquet", sep: str = "\t") -> DataFrame:
    """EDGES from csv, json, orc or parquet, with a declared schema."""
    reader = spark.read.schema(EDGES)
    if fmt == "csv":
        return reader.option("sep", sep).option("comment", "#").csv(path)
    return reader.format(fmt).load(path)


def register_reads_source(spark: SparkSession) -> None:
    """Registers ``spark.read.format("reads")``: options path, length, step over lines of letters."""
    from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

    class Block(InputPartition):
        def __init__(self, path: str, start: int, end: int):
            self.path, self.start, self.end = path, start, end

    class Reader(DataSourceReader):
        def __init__(self, options):
            self.path, self.block = options["path"], int(options.get("blocksize", str(8 << 20)))
            self.length, self.step = int(options.get("length", "100")), int(options.get("step", "60"))

        def partitions(self):
            from pyarrow import fs

            store, path = fs.FileSystem.from_uri(self.path)
            size = store.get_file_info(path).size
            return [Block(self.path, at, min(size, at + self.block)) for at in range(0, max(size, 1), self.block)]

        def read(self, part):
            from pyarrow import fs

            store, path = fs.FileSystem.from_uri(part.path)
            with io.BufferedReader(store.open_input_file(path), 1 << 16) as f:
                at = part.start
                if at:
                    f.seek(at - 1)
                    at += len(f.readline()) - 1
                f.seek(at)
                while at < part.end:
                    line = f.readline()
                    if not line:
                        return
                    seq = line.decode("ascii", "replace").strip().upper()
                    cuts = max(0, len(seq) - self.length) // self.step + 1 if seq else 0
                    if cuts > max(1, len(line)):
                        raise ValueError("more reads than letters in a line")
                    for j in range(cuts):
                        # a line has at most as many reads as letters, so ids of two lines never meet
                        yield at + j, seq[j * self.step : j * self.step + self.length], at
                    at += len(line)

    class Reads(DataSource):
        @classmethod
        def name(cls):
            return "reads"

        def schema(self):
            return READS

        def reader(self, schema):
            return Reader(self.options)

    spark.dataSource.register(Reads)
