"""Sharding by extendible hashing: a directory of hash prefixes.

Every row has 60 hash bits. The directory starts with one bucket; a bucket over
the byte limit splits on its next bit, any other stays. Levels are found on a
histogram of prefixes, deep enough for the total size; only rows of buckets
that are still too large there get a deeper histogram.

Rows with all bits equal (identical rows) cannot be split by more bits: their
bucket gets overflow pages, counted within each scan partition so that no hot
copy meets in one task. A row larger than the limit is a shard of its own that
does not fit (``fits`` false).

Defined results: null texts weigh nothing; null ids hash like an own value; an
empty table gives no row; other columns take no part.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from .store import keep

BITS = 60


def hash_bits(*cols: Column) -> Column:
    """60 bits of an md5 over the columns, as a long."""
    one = F.concat_ws("|", *[F.coalesce(c.cast("string"), F.lit("\x00")) for c in cols])
    return F.conv(F.substring(F.md5(one), 1, 15), 16, 10).cast("long")


def _prefix(h: Column, depth) -> Column:
    return F.expr(f"shiftright({h}, {BITS} - {depth})") if isinstance(h, str) else F.shiftright(h, BITS - depth)


def directory(rows: DataFrame, limit: int, first: int, depth: int) -> DataFrame:
    """(prefix at ``depth``, local depth, bytes): how deep each prefix of that many bits must be split; depth + 1: deeper still.

    ``rows`` has h and bytes; levels up to ``first`` are taken as split already.
    """
    leaf = rows.groupBy(_prefix(F.col("h"), depth).alias("prefix")).agg(F.sum("bytes").alias("bytes"))
    each = leaf.select("prefix", "bytes", F.explode(F.sequence(F.lit(first), F.lit(depth))).alias("level"))
    each = each.withColumn("node", F.expr(f"shiftright(prefix, {depth} - level)"))
    large = each.groupBy("level", "node").agg(F.sum("bytes").alias("total")).filter(F.col("total") > limit).select("level", "node")
    # sums only fall on the way down, so the split nodes above a leaf are a run that begins at the first level
    return each.join(large, ["level", "node"], "left_semi").groupBy("prefix").agg((F.max("level") + 1).cast("int").alias("local"))


def assign(docs: DataFrame, limit: int, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """One row per document row: doc_id, n_bytes, shard (its prefix as bits), depth, page, shard_bytes, fits."""
    size = F.coalesce(F.octet_length(text), F.lit(0)).cast("long")
    rows = docs.select(F.col(doc_id), size.alias("bytes"), hash_bits(F.col(doc_id), F.md5(F.col(text))).alias("h"), F.spark_partition_id().alias("part"))
    total = rows.agg(F.sum("bytes")).first()[0] or 0
    depth = min(BITS, max(1, math.ceil(math.log2(max(1, total / limit))) + 4))
    found = rows.join(directory(rows, limit, 0, depth).withColumnRenamed("prefix", "q"), _prefix(F.col("h"), depth) == F.col("q"), "left").drop("q")
    found = found.withColumn("local", F.coalesce("local", F.lit(0)))
    while depth < BITS and not found.filter(F.col("local") > depth).isEmpty():
        found = keep(found)  # each round reads the one before twice
        deeper = min(BITS, depth + 16)
        more = directory(found.filter(F.col("local") > depth).select("h", "bytes"), limit, depth, deeper).select(F.col("prefix").alias("q"), F.col("local").alias("next"))
        found = found.join(more, _prefix(F.col("h"), deeper) == F.col("q"), "left").withColumn("local", F.coalesce("next", "local")).drop("q", "next")
        depth = deeper
    over = F.col("local") > BITS
    found = found.withColumn("depth", F.least("local", F.lit(BITS)))
    found = found.withColumn("shard", F.when(F.col("depth") == 0, "").otherwise(F.expr(f"lpad(bin(shiftright(h, {BITS} - depth)), depth, '0')")))
    # identical rows: as many a page as fit
    plain = found.filter(~over).withColumn("page", F.lit(0).cast("long"))
    per = F.greatest(F.lit(1), F.floor(F.lit(limit) / F.greatest("bytes", F.lit(1))))
    copies = found.filter(over).withColumn("n", F.row_number().over(W.partitionBy("h", "part").orderBy("bytes")))
    copies = copies.withColumn("page", (F.col("part").cast("long") * F.lit(1 << 32) + F.floor((F.col("n") - 1) / per)).cast("long")).drop("n")
    every = plain.unionByName(copies) if depth >= BITS else plain
    sums = every.groupBy("shard", "depth", "page").agg(F.sum("bytes").alias("shard_bytes"))
    out = every.join(sums, ["shard", "depth", "page"])
    return out.select(doc_id, F.col("bytes").alias("n_bytes"), "shard", F.col("depth").cast("int").alias("depth"), "page", "shard_bytes", (F.col("shard_bytes") <= limit).alias("fits"))


def write(docs: DataFrame, assigned: DataFrame, path: str, doc_id: str = "doc_id") -> None:
    """The documents as one folder per shard. doc_id must be unique here."""
    key = F.concat_ws("-", F.concat(F.lit("b"), F.col("shard")), F.col("page"))
    out = docs.join(assigned.select(F.col(doc_id).alias("__id"), key.alias("shard_key")), docs[doc_id] == F.col("__id")).drop("__id")
    out.repartition("shard_key").write.mode("overwrite").partitionBy("shard_key").parquet(path)
