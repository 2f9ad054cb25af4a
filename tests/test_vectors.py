"""Pairs of vectors against the theta join."""

import math
import random

from pyspark.sql import functions as F

from readbins.functions import graphs, vectors


def theta(embeddings, least):
    a = embeddings.select(F.col("vec_id").alias("src"), F.col("embedding").alias("x"))
    b = embeddings.select(F.col("vec_id").alias("dst"), F.col("embedding").alias("y"))
    dot = F.aggregate(F.zip_with("x", "y", lambda p, q: p.cast("double") * q.cast("double")), F.lit(0.0), lambda s, v: s + v)
    return a.join(b, F.col("src") < F.col("dst")).filter(dot > least).select("src", "dst")


def pairs(df):
    return sorted(map(tuple, df.collect()))


def odd_vectors():
    rnd = random.Random(4)
    word = lambda n: [rnd.gauss(0, 0.2) for _ in range(n)]
    rows = [word(16) for _ in range(150)] + [word(5) for _ in range(20)]
    rows += [rows[0], rows[0], [], [], None, [0.5, None], [math.nan] * 5, [math.inf] + [0.0] * 4, [1e30] * 16, [0.4, 0.0], [1.0, 0.0], [0.8, 0.0], [0.5, 0.0]]
    return [(i * 5 - 100, r) for i, r in enumerate(rows)] + [(-100, word(16)), (None, word(16))]


def test_pairs_of_odd_vectors(spark, monkeypatch):
    monkeypatch.setattr(vectors, "GROUP", 300)
    for kind in ("float", "double"):
        df = spark.createDataFrame(odd_vectors(), f"vec_id long, embedding array<{kind}>")
        for least in (0.4, -0.1):
            assert pairs(graphs.similar_vectors(df, least)) == pairs(theta(df, least))


def test_pairs_without_a_theta_join(spark, sf):
    e = spark.read.parquet(f"{sf}/embeddings.parquet")
    got = graphs.similar_vectors(e)
    plan = got._jdf.queryExecution().executedPlan().toString()
    assert "NestedLoop" not in plan and "CartesianProduct" not in plan
    assert pairs(got) == pairs(theta(e, 0.4))
