import corpus_pipeline
from readbins.llm import decontaminate


def test_stages(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    columns, ids = docs.columns, {r.doc_id for r in docs.collect()}
    assert [name for name, _ in corpus_pipeline.STAGES] == ["quality rules", "minhash near-dedup", "substring dedup", "benchmark decontamination", "mixing sources to target weights"]
    for i, (_, stage) in enumerate(corpus_pipeline.STAGES):
        before = docs
        docs = spark.createDataFrame(stage(spark, docs, sf).collect(), stage(spark, before, sf).schema) if i == 4 else stage(spark, docs, sf)
        rows = docs.collect()
        docs = spark.createDataFrame(rows, docs.schema)
        assert docs.columns[: len(columns)] == columns and {r.doc_id for r in rows} <= ids and rows
        ids = {r.doc_id for r in rows}
        if i == 3:
            assert decontaminate.leaks(docs, spark.read.parquet(f"{sf}/benchmark.parquet")).count() == 0
