"""Links joined in chunks against one union-find."""

import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from readbins.functions import sequences
from readbins.operators import contract
from readbins.plans import binning, labeler

from .helpers import labels_of, union_find


@pytest.mark.parametrize("n", [1, 40, 3000])
def test_stars_of_random_links(n):
    rnd = np.random.default_rng(n)
    src, dst = rnd.integers(-n, n, (2, n)) * 7
    ids, roots = contract.stars_of(src, dst)
    assert dict(zip(ids.tolist(), roots.tolist(), strict=True)) == union_find([], zip(src.tolist(), dst.tolist(), strict=True))
    line = np.arange(n)
    assert not contract.stars_of(line, line + 1)[1].any()


def test_chunks_sweeps_and_stars_are_one_labelling(spark):
    rnd = random.Random(9)
    edges = list({(rnd.randrange(900), rnd.randrange(900)) for _ in range(420)} | {(i, i + 1) for i in range(1000, 1300)})
    links = spark.createDataFrame([(max(e), min(e)) for e in edges if e[0] != e[1]], "src long, dst long")
    chunks = [contract.chunk_stars(links.filter(F.col("src") % 3 == i)) for i in range(3)]
    stars = chunks[0].unionByName(chunks[1]).unionByName(chunks[2]).cache()
    several = contract.connecting(stars)
    assert 0 < several.count() < links.count()
    labels = labeler.label_components(None, several, layout="split").labels
    assert labels_of(contract.expand(stars, labels)) == {k: v for k, v in union_find([], edges).items() if k in {x for e in edges if e[0] != e[1] for x in e}}


def test_chains_of_reads_leave_the_loop(spark):
    rnd = random.Random(2)
    texts = ["".join(rnd.choices("abcdefghijklmnopqrstuvwxyz", k=3000)) for _ in range(6)]
    reads = sequences.cut_reads(spark.createDataFrame([(i, s) for i, s in enumerate(texts)], "doc_id long, text string"), 100, 40)
    got = binning.bin_reads(reads)
    assert got.report.initial_triples < reads.count() / 2
    assert {(r.component, r.n) for r in got.bins.groupBy("component").agg(F.count(F.lit(1)).alias("n")).collect()} == {(i << 28, 74) for i in range(6)}
