"""The corpus pipeline: five stages over ``documents``, each written and read again.

1. quality classifier: documents below one half go;
2. near-dedup: one document of each class stays;
3. decontamination: words of benchmark windows go, and documents that hardly hold others;
4. secret scans: secrets become a mark;
5. BPE: ids and decoded text of what is left, as digests.

Null and empty texts go in the first stage. An empty table stays empty.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from latentgrove.llm import bpe, dart_minhash, decontam, quality, secrets, store
from latentgrove.llm.queries import table, tokenizer


def quality_classifier(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return quality.keep(docs)


def near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return dart_minhash.representatives(docs)


def benchmark_decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return decontam.remove(docs, table(spark, sf_dir, "benchmark"))


def secret_scans(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return secrets.redact(docs)


def bpe_tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    e = bpe.encode(docs, tokenizer(), decoded=True)
    return e.select("doc_id", F.size("ids").cast("long").alias("n_tokens"), F.sha2(F.concat_ws(",", F.col("ids").cast("array<string>")), 256).alias("ids_sha256"), F.sha2("decoded", 256).alias("decoded_sha256"))


STAGES = [
    ("quality_classifier", quality_classifier),
    ("near_dedup", near_dedup),
    ("benchmark_decontamination", benchmark_decontamination),
    ("secret_scans", secret_scans),
    ("bpe", bpe_tokens),
]

#: The classifier, the forest and the merges have no SQL form.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every stage over ``documents``; stages are handed on as Parquet in the shared folder, where only the last one stays."""
    docs = table(spark, sf_dir, "documents")
    for _, stage in STAGES:
        before, docs = docs, store.table(stage(spark, docs, sf_dir))
        store.discard(before)
    return docs
