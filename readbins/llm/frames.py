"""Appending computed columns to a table through Arrow batches."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T


def bounded_ids(docs: DataFrame, picked: DataFrame, max_rows: int, order: list[F.Column]) -> DataFrame:
    """The rows of ``picked`` (a bounded table with one row per doc_id), in ``order``, whose rows in ``docs`` number at most
    ``max_rows`` together.  Ids that alone have more rows than that are passed over."""
    rows = docs.select("doc_id").join(F.broadcast(picked.select("doc_id")), "doc_id").groupBy("doc_id").agg(F.count(F.lit(1)).alias("rows__"))
    along = Window.partitionBy(F.lit(0)).orderBy(*order).rowsBetween(Window.unboundedPreceding, 0)
    held = picked.join(rows.filter(F.col("rows__") <= max_rows), "doc_id").withColumn("upto__", F.sum("rows__").over(along))
    return held.filter(F.col("upto__") <= max_rows).drop("rows__", "upto__")


def append_columns(docs: DataFrame, make: Callable[[pa.RecordBatch], list[pa.Array]], ddl: str, keep: list[str] | None = None) -> DataFrame:
    """``docs`` (or its columns ``keep``) with the columns of ``ddl``, made from whole batches of (doc_id, text).

    A column of ``docs`` whose name equals a made one leaves; the others pass through untouched, whatever their names.
    """
    made = T.StructType.fromDDL(ddl)
    taken = {f.name.lower() for f in made.fields}
    passed = [c for c in (docs.columns if keep is None else keep) if c.lower() not in taken]
    packed = docs.select(F.col("doc_id"), F.col("text"), F.struct(*[F.col(f"`{c}`") for c in passed]).alias("row"))
    names = ["row", *made.fieldNames()]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if batch.num_rows:
                yield pa.RecordBatch.from_arrays([batch["row"], *make(batch)], names)

    schema = T.StructType([packed.schema["row"], *made.fields])
    out = packed.mapInArrow(run, schema)
    return out.select(*[F.col(f"row.`{c}`").alias(c) for c in passed], *made.fieldNames())
