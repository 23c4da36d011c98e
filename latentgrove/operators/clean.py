"""Cleaning stage: articles, tokens, dictionary and weighted rows.

Features are rows, never columns. The dictionary is pruned by document
frequency and capped, so it may be broadcast; its size is checked against the
cap before.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from ..functions.text import canonical_url, drop_stopwords, fold_accents, ngrams, page_title, strip_html, tokens
from ..sources.store import load

#: Most dictionary entries that are broadcast; the default cap is below.
BROADCAST_TERMS = 500_000


def page_meta(pages: DataFrame) -> DataFrame:
    """(page_id, url, title, body)."""
    return pages.select("page_id", "url", page_title(F.col("html")).alias("title"), strip_html(F.col("html")).alias("body"))


def ingest_pages(spark: SparkSession, sf_dir: str, corpus: str = "news") -> DataFrame:
    """(page_id, url, title, body, ts, corpus): one record per canonical URL, the smallest page id. Pages hold no time: ts is null."""
    pages = load(spark, sf_dir, "pages").withColumn("url", canonical_url(F.col("url")))
    first = pages.withColumn("n", F.row_number().over(W.partitionBy("url").orderBy("page_id"))).filter(F.col("n") == 1)
    return page_meta(first).select("*", F.lit(None).cast("timestamp_ntz").alias("ts"), F.lit(corpus).alias("corpus"))


def token_rows(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", stop_words: list[str] | None = None, n: int = 1, min_len: int = 1) -> DataFrame:
    """(doc_id, term): one row per token or n-gram."""
    t = docs.select(F.col(doc_id).alias("doc_id"), tokens(fold_accents(F.col(text)), min_len=min_len).alias("t"))
    if stop_words:
        t = t.withColumn("t", drop_stopwords(F.col("t"), stop_words))
    if n > 1:
        t = t.withColumn("t", ngrams(F.col("t"), n))
    # outer: a plain explode would push a filter on the array below and compute it twice
    return t.select("doc_id", F.explode_outer("t").alias("term")).filter(F.col("term").isNotNull())


def term_counts(docs: DataFrame, **more) -> DataFrame:
    """(doc_id, term, tf)."""
    return token_rows(docs, **more).groupBy("doc_id", "term").agg(F.count("*").alias("tf"))


def doc_freq(counts: DataFrame) -> DataFrame:
    """(term, df, total): documents with the term, and its occurrences."""
    return counts.groupBy("term").agg(F.count("*").alias("df"), F.sum("tf").alias("total"))


def prune(df: DataFrame, n_docs: int, min_df: int = 20, max_df_ratio: float = 0.4) -> DataFrame:
    """Terms in at least ``min_df`` documents and in no more than the ratio of them."""
    return df.filter((F.col("df") >= min_df) & (F.col("df") <= F.lit(max_df_ratio) * F.lit(n_docs)))


def build_vocab(counts: DataFrame, n_docs: int, min_df: int = 20, max_df_ratio: float = 0.4, cap: int = 100_000, by: str = "df") -> DataFrame:
    """(term, df, total, feature_id): the most popular terms, numbered from 0; ties by term."""
    kept = prune(doc_freq(counts), n_docs, min_df, max_df_ratio)
    popular = "df" if by == "df" else "total"
    top = kept.orderBy(F.desc(popular), F.asc("term")).limit(cap)
    return top.withColumn("feature_id", (F.row_number().over(W.orderBy(F.desc(popular), F.asc("term"))) - 1).cast("int"))  # at most ``cap`` rows


def weight(counts: DataFrame, vocab: DataFrame, n_docs: int, scheme: str = "tfidf", idf: str = "plain", log_tf: bool = False) -> DataFrame:
    """(doc_id, feature_id, weight): raw counts, or counts times ln(m / df) or its smooth form."""
    small = vocab.count() <= BROADCAST_TERMS
    met = counts.join(F.broadcast(vocab) if small else vocab, "term")
    tf = F.col("tf").cast("double")
    if scheme == "tf":
        return met.select("doc_id", "feature_id", tf.alias("weight"))
    tf = F.log(tf) + 1 if log_tf else tf
    inverse = F.log(F.lit(float(n_docs)) / F.col("df")) if idf == "plain" else F.log((F.lit(1.0) + n_docs) / (F.col("df") + 1)) + 1
    return met.select("doc_id", "feature_id", (tf * inverse).alias("weight"))


def unit_rows(a: DataFrame) -> DataFrame:
    """Rows of unit length; rows of no length are left out (see empty_docs)."""
    size = F.sqrt(F.sum(F.col("weight") * F.col("weight")).over(W.partitionBy("doc_id")))
    return a.withColumn("size", size).filter(F.col("size") > 0).select("doc_id", "feature_id", (F.col("weight") / F.col("size")).alias("weight"))


def pack_rows(a: DataFrame) -> DataFrame:
    """(doc_id, idx, val): a row's features in order."""
    g = a.groupBy("doc_id").agg(F.array_sort(F.collect_list(F.struct("feature_id", "weight"))).alias("x"))
    return g.select("doc_id", F.transform("x", lambda e: e["feature_id"]).alias("idx"), F.transform("x", lambda e: e["weight"]).alias("val"))


def empty_docs(docs: DataFrame, a: DataFrame) -> DataFrame:
    """Documents that keep no term."""
    return docs.select("doc_id").join(a.select("doc_id").distinct(), "doc_id", "left_anti")
