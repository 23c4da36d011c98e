"""The pipeline's stages on the smallest tables, and the registered queries."""

import corpus_pipeline as pipeline
from latentgrove.llm import oracles, queries


def test_stages(spark, data):
    docs = spark.read.parquet(f"{data}/documents.parquet")
    for name, stage in pipeline.STAGES:
        out = stage(spark, docs, data)
        if name != "bpe":
            assert out.columns == docs.columns
            assert 0 < out.count() <= docs.count()
            docs = out
        else:
            assert out.count() == docs.count()
    empty = spark.read.parquet(f"{data}/documents.parquet").limit(0)
    for _, stage in pipeline.STAGES:
        assert stage(spark, empty, data).count() == 0


def test_run(spark, data):
    out = pipeline.run(spark, data)
    assert out.columns == ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"]
    assert out.select("doc_id").distinct().count() == out.count() > 0


def test_names():
    assert [int(n[2:].split("_")[0]) for n in queries.queries()] == list(range(1, 11))
    assert set(oracles.oracle_sql()) < set(queries.queries())
