"""Benchmark decontamination: n-gram windows of test items found in training text.

The windows of the test items form a hash table that is broadcast in parts of
bounded size; the training texts are scanned once per part (once at all for
usual benchmarks). A hash hit counts only after its words were compared.

Defined results: null or wordless texts have no words and are clean; an empty
benchmark leaves every document clean; repeated rows are each reported; extra
columns, whatever their names, take no part and pass through ``remove``.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .text import WORD_ANY_CASE, ascii_lower, text_of, words

#: Bytes of windows that one broadcast may hold.
BROADCAST_BYTES = 64 << 20
#: The key of the one extra entry that every document row finds, so that one
#: pass over the texts yields the hits and the word counts.
_ROW = -7046029254386353131


def windows(benchmark: DataFrame, n: int = 10, item_id: str = "item_id", text: str = "text") -> DataFrame:
    """(len int, window string, wkey long, items array<string>), one row per distinct window."""
    w = benchmark.select(F.col(item_id).cast("string").alias("item"), words(ascii_lower(text_of(text))).alias("w"))
    w = w.withColumn("len", F.least(F.size("w"), F.lit(n)))
    every = F.transform(F.sequence(F.lit(1), F.size("w") - F.col("len") + 1), lambda i: F.array_join(F.slice("w", i, F.col("len")), " "))
    w = w.select("item", "len", F.explode_outer(F.when(F.col("len") > 0, every)).alias("window")).filter(F.col("window").isNotNull())
    return w.groupBy("len", "window").agg(F.array_sort(F.collect_set("item")).alias("items")).withColumn("wkey", F.xxhash64(F.split("window", " ")))


def _bytes(windows_: DataFrame) -> int:
    size = F.sum(F.lit(64) + F.octet_length("window") + F.aggregate("items", F.lit(0).cast("long"), lambda a, x: a + 16 + F.octet_length(x)))
    return windows_.agg(size).first()[0] or 0


def _starts(w: Column, length: int) -> Column:
    """Hash of every window of that many words; by single items, as slice() would copy the whole array each time."""
    last = F.size(w) - F.lit(length)
    return F.when(last >= 0, F.transform(F.sequence(F.lit(0), last), lambda i: F.xxhash64(*[F.get(w, i + j) for j in range(length)]))).otherwise(F.array().cast("array<bigint>"))


def _found(docs: DataFrame, part: DataFrame, lengths: list[int], rows: bool) -> DataFrame:
    """(key, n_words, start, len, items): verified occurrences, and with rows one row with null start per document."""
    probes = [_starts(F.col("w"), n) for n in lengths] + ([F.array(F.lit(_ROW).cast("long"))] if rows else [])
    scan = docs.withColumn("p", F.concat(*probes)).select("key", "w", F.size("w").alias("n_words"), F.posexplode_outer("p").alias("at", "probe"))  # outer: else a filter on the array is pushed down and computes it again
    table = part.select("len", "window", "items", "wkey")
    if rows:
        own = docs.sparkSession.range(1).select(F.lit(None).cast("int").alias("len"), F.lit(None).cast("string").alias("window"), F.lit(None).cast("array<string>").alias("items"), F.lit(_ROW).cast("long").alias("wkey"))
        table = table.unionByName(own)
    hit = scan.join(F.broadcast(table), F.col("probe") == F.col("wkey"))
    # where the windows of each length begin among the probes
    begin, at = F.lit(0), F.lit(None).cast("int")
    for n in lengths:
        at = F.when(F.col("len") == n, F.col("at") - begin).otherwise(at)
        begin = begin + F.greatest(F.col("n_words") - n + 1, F.lit(0))
    hit = hit.withColumn("start", at)
    same = F.array_join(F.slice("w", F.col("start") + 1, F.col("len")), " ") == F.col("window")
    return hit.filter(F.col("len").isNull() & (F.col("at") == begin) | F.col("len").isNotNull() & (F.col("start") >= 0) & same).select("key", "n_words", "start", "len", "items")


def spans(hits: Column) -> Column:
    """Sorted (start, len) pairs to disjoint (start, stop) pairs."""
    empty = F.array().cast("array<struct<start:int,stop:int>>")

    def add(done: Column, x: Column) -> Column:
        last = F.element_at(done, -1)
        stop = x["start"] + x["len"]
        merged = F.concat(F.slice(done, 1, F.size(done) - 1), F.array(F.struct(last["start"].alias("start"), F.greatest(last["stop"], stop).alias("stop"))))
        return F.when((F.size(done) > 0) & (F.try_element_at(done, F.lit(-1))["stop"] >= x["start"]), merged).otherwise(F.concat(done, F.array(F.struct(x["start"].alias("start"), stop.alias("stop")))))

    return F.aggregate(hits, empty, add)


def covered(hits: Column) -> Column:
    """How many words sorted (start, len) pairs cover."""
    zero = F.struct(F.lit(0).cast("long").alias("n"), F.lit(0).alias("stop"))

    def add(acc: Column, x: Column) -> Column:
        stop = x["start"] + x["len"]
        more = F.greatest(F.lit(0), stop - F.greatest(acc["stop"], x["start"]))
        return F.struct((acc["n"] + more).alias("n"), F.greatest(acc["stop"], stop).alias("stop"))

    return F.aggregate(hits, zero, add, lambda acc: acc["n"])


def scan(docs: DataFrame, benchmark: DataFrame, n: int = 10, doc_id: str = "doc_id", text: str = "text", bound: int = BROADCAST_BYTES) -> DataFrame:
    """One row per distinct document key: key, copies, n_words, hits array<struct<start,len>> (sorted), items array<string> (sorted)."""
    table = windows(benchmark, n)
    parts = max(1, -(-_bytes(table) // bound))
    lengths = sorted((r[0] for r in table.select("len").distinct().collect()), reverse=True)  # n rows at most
    own = docs.select(F.struct(F.col(doc_id).alias("id"), F.xxhash64(F.col(text)).alias("h"), F.col(text).isNull().alias("none")).alias("key"), words(ascii_lower(text_of(text))).alias("w"))
    found = None
    for p in range(parts):
        part = table if parts == 1 else table.filter(F.pmod("wkey", F.lit(parts)) == p)
        one = _found(own, part, lengths, rows=p == 0)
        found = one if found is None else found.unionByName(one)
    return found.groupBy("key").agg(
        F.count(F.when(F.col("start").isNull(), 1)).alias("copies"),
        F.max("n_words").alias("n_words"),
        F.array_sort(F.collect_set(F.when(F.col("start").isNotNull(), F.struct("start", "len")))).alias("hits"),
        F.array_sort(F.array_distinct(F.flatten(F.collect_set("items")))).alias("items"),
    )


def report(docs: DataFrame, benchmark: DataFrame, n: int = 10, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """One row per document row: doc_id, n_words, n_hit, items."""
    s = scan(docs, benchmark, n, doc_id, text)
    s = s.select(F.col("key.id").alias(doc_id), F.col("n_words").cast("long").alias("n_words"), covered(F.col("hits")).alias("n_hit"), "items", "copies")
    return s.withColumn("copy", F.explode(F.sequence(F.lit(1).cast("long"), F.col("copies")))).drop("copy", "copies")


def remove(docs: DataFrame, benchmark: DataFrame, n: int = 10, drop_share: float = 0.8, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """Documents without the words of any occurrence; those with at least drop_share of their words hit go as a whole.

    Other columns stay as they are. A cleaned text keeps what stood between the kept words.
    """
    bad = scan(docs, benchmark, n, doc_id, text).filter(F.size("hits") > 0)
    bad = bad.select(F.col("key").alias("__key"), spans(F.col("hits")).alias("__spans"), (covered(F.col("hits")) >= F.col("n_words") * F.lit(drop_share)).alias("__drop"))
    own = docs.withColumn("__key", F.struct(F.col(doc_id).alias("id"), F.xxhash64(F.col(text)).alias("h"), F.col(text).isNull().alias("none")))
    joined = own.join(bad, own["__key"].eqNullSafe(bad["__key"]), "left").drop(own["__key"]).drop(bad["__key"])
    kept = joined.filter(~F.coalesce("__drop", F.lit(False)))
    body, gaps = F.regexp_extract_all(text, F.lit(WORD_ANY_CASE), F.lit(0)), F.split(F.col(text), WORD_ANY_CASE, -1)
    index = F.sequence(F.lit(0), F.size("__words") - 1)
    cut = lambda i: F.exists("__spans", lambda s: (s["start"] <= i) & (i < s["stop"]))
    left = F.concat(F.element_at("__gaps", 1), F.array_join(F.transform(index, lambda i: F.when(cut(i), F.lit("")).otherwise(F.concat(F.get("__words", i), F.get("__gaps", i + 1)))), ""))
    touched = F.col("__spans").isNotNull()
    kept = kept.withColumns({"__words": F.when(touched, body), "__gaps": F.when(touched, gaps)})
    return kept.withColumn(text, F.when(touched, left).otherwise(F.col(text))).select(*docs.columns)
