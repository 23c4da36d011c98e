"""Event streams: replay, windows, deduplication, joins, limits and the streaming answer engine.

Each has a batch twin; with AvailableNow over finite files a stream ends with
the twin's rows. Event time must be TIMESTAMP, as watermarks refuse NTZ.
"""

from __future__ import annotations

import tempfile
from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState


def shared_dir(spark: SparkSession, name: str) -> str:
    base = spark.conf.get("spark.checkpoint.dir", None)
    return f"{base}/{name}-{pd.Timestamp.now().value}" if base else tempfile.mkdtemp(prefix=name)


def replay(spark: SparkSession, table: DataFrame, ts: str = "ts", files: int = 4, order: str | None = None) -> DataFrame:
    """A file stream over a table's rows, one file after the other in order of ``order`` (else ts); ts becomes TIMESTAMP.

    A file source takes files by their time of writing, so the slices are written in turn.
    """
    path, order = shared_dir(spark, "replay"), order or ts
    out = table.withColumn(ts, F.col(ts).cast("timestamp"))
    at = F.unix_micros(F.col(order).cast("timestamp"))
    cuts = out.agg(F.percentile_approx(at, [i / files for i in range(1, files)])).first()[0] or []
    edges = [None, *sorted(set(cuts)), None]
    for low, high in zip(edges[:-1], edges[1:], strict=True):
        some = out if low is None else out.filter(at > low)
        some = some if high is None else some.filter(at <= high)
        some.coalesce(1).write.mode("append").parquet(path)
    return spark.readStream.schema(out.schema).option("maxFilesPerTrigger", 1).parquet(path)


def finish(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Run a finite stream to its end and read what it wrote; the checkpoint makes a restart exactly-once."""
    spark = stream.sparkSession
    if mode == "append":
        out = shared_dir(spark, "sink")
        stream.writeStream.format("parquet").option("path", out).option("checkpointLocation", shared_dir(spark, "offsets")).outputMode(mode).trigger(availableNow=True).start().awaitTermination()
        return spark.read.schema(stream.schema).parquet(out)
    name = f"t{pd.Timestamp.now().value}"
    stream.writeStream.format("memory").queryName(name).option("checkpointLocation", shared_dir(spark, "offsets")).outputMode(mode).trigger(availableNow=True).start().awaitTermination()
    return spark.table(name)


def tumbling(events: DataFrame, length: str = "1 hour", late: str = "0 seconds") -> DataFrame:
    """(start, event_type, n) of tumbling windows."""
    e = events.withWatermark("ts", late) if events.isStreaming else events
    return e.groupBy(F.window("ts", length), "event_type").agg(F.count("*").alias("n")).select(F.col("window.start").alias("start"), "event_type", "n")


def sliding(events: DataFrame, length: str = "2 hours", step: str = "1 hour", late: str = "0 seconds") -> DataFrame:
    e = events.withWatermark("ts", late) if events.isStreaming else events
    return e.groupBy(F.window("ts", length, step)).agg(F.count("*").alias("n"), F.sum(F.floor(F.col("value") * 100).cast("long")).alias("cents")).select(F.col("window.start").alias("start"), "n", "cents")


def sessions(events: DataFrame, gap: str = "6 hours", late: str = "0 seconds") -> DataFrame:
    """(user_id, start, stop, n): a user's events with no gap between."""
    e = events.withWatermark("ts", late) if events.isStreaming else events
    return e.groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n")).select("user_id", F.col("w.start").alias("start"), F.col("w.end").alias("stop"), "n")


def dedup(events: DataFrame, keys: list[str], within: str = "1 hour") -> DataFrame:
    """First event of each key; in a stream, state is dropped after the watermark."""
    if events.isStreaming:
        return events.withWatermark("ts", within).dropDuplicatesWithinWatermark(keys)
    return events.dropDuplicates(keys)


def static_join(events: DataFrame, table: DataFrame, key: str) -> DataFrame:
    return events.join(table, key)


def interval_join(left: DataFrame, right: DataFrame, within: str = "1 hour") -> DataFrame:
    """Pairs of a user where the right event follows the left one within the interval. Columns l_ and r_."""
    a = left.select(F.col("user_id"), F.col("event_id").alias("l_id"), F.col("ts").alias("l_ts"))
    b = right.select(F.col("user_id").alias("r_user"), F.col("event_id").alias("r_id"), F.col("ts").alias("r_ts"))
    if left.isStreaming:
        a, b = a.withWatermark("l_ts", within), b.withWatermark("r_ts", within)
    on = (F.col("user_id") == F.col("r_user")) & (F.col("r_ts") >= F.col("l_ts")) & (F.col("r_ts") <= F.col("l_ts") + F.expr(f"INTERVAL {within}"))
    return a.join(b, on).select("user_id", "l_id", "r_id")


def rate_limit(requests: DataFrame, most: int, seconds: int = 3600) -> DataFrame:
    """(user_id, seq, allowed) by a counter kept per user; requests arrive in order of time."""

    def run(key: tuple, rows: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        window, n = state.get if state.exists else (-1, 0)
        pdf = pd.concat(list(rows)).sort_values(["ts", "seq"])  # one user's requests of one trigger
        out = []
        for seq, ts in zip(pdf["seq"], pdf["ts"], strict=True):
            own = int(pd.Timestamp(ts).timestamp()) // seconds
            window, n = (own, 1) if own != window else (window, n + 1)
            out.append((key[0], seq, n <= most))
        state.update((window, n))
        yield pd.DataFrame(out, columns=["user_id", "seq", "allowed"])

    return requests.select("user_id", "seq", "ts").groupBy("user_id").applyInPandasWithState(run, "user_id long, seq long, allowed boolean", "window long, n long", "append", "NoTimeout")


def answer_stream(requests: DataFrame, answer: Callable[[DataFrame], DataFrame], path: str) -> None:
    """The answer engine on a stream: each micro-batch is answered like a batch and appended; a batch written twice replaces itself."""

    def one(batch: DataFrame, epoch: int) -> None:
        answer(batch).write.mode("overwrite").parquet(f"{path}/epoch={epoch}")

    requests.writeStream.foreachBatch(one).option("checkpointLocation", shared_dir(requests.sparkSession, "answers")).trigger(availableNow=True).start().awaitTermination()
