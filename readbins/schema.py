"""Declared schemas of the data model."""

from __future__ import annotations

from pyspark.sql import types as T

READS = T.StructType([T.StructField("read_id", T.LongType()), T.StructField("seq", T.StringType()), T.StructField("origin", T.LongType())])
KMERS = T.StructType([T.StructField("read_id", T.LongType()), T.StructField("kmer", T.LongType())])
VERTICES = T.StructType([T.StructField("id", T.LongType())])
EDGES = T.StructType([T.StructField("src", T.LongType()), T.StructField("dst", T.LongType())])
#: p: current group, q: candidate group, u: payload (NULL on posted links), quiet: the bucket was quiet last sweep.
TRIPLES = T.StructType([T.StructField("p", T.LongType()), T.StructField("q", T.LongType()), T.StructField("u", T.LongType()), T.StructField("quiet", T.BooleanType())])
LABELS = T.StructType([T.StructField("id", T.LongType()), T.StructField("component", T.LongType())])
TRIPLE_BYTES = 16
