"""Files around the engine: requests, dictionaries, raw pages, responses, ingest backups, event logs."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

VOCAB = "term string, df long, total long, feature_id int"


def read_requests(spark: SparkSession, path: str) -> DataFrame:
    """JSON lines of requests, each as one string column for parse_requests; broken lines stay and parse to null."""
    return spark.read.text(path).withColumnRenamed("value", "request")


def write_vocab(vocab: DataFrame, path: str) -> None:
    vocab.select("term", "df", "total", "feature_id").coalesce(1).write.mode("overwrite").option("header", True).csv(path)


def read_vocab(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.schema(VOCAB).option("header", True).csv(path)


def read_raw_pages(spark: SparkSession, path: str) -> DataFrame:
    """(path, modified, html): whole files, one page each."""
    f = spark.read.format("binaryFile").load(path)
    return f.select("path", F.col("modificationTime").alias("modified"), F.decode("content", "UTF-8").alias("html"))


def write_responses(responses: DataFrame, path: str, compression: str = "gzip") -> None:
    """One JSON document a line."""
    responses.write.mode("overwrite").option("compression", compression).json(path)


def backup_stream(articles: DataFrame, path: str, checkpoint: str, every: str | None = None):
    """Append arriving articles to a Parquet backup, exactly once across restarts. Without ``every``, until what is there is done."""
    w = articles.writeStream.format("parquet").option("path", path).option("checkpointLocation", checkpoint).outputMode("append")
    return (w.trigger(processingTime=every) if every else w.trigger(availableNow=True)).start()


def task_log(spark: SparkSession, path: str) -> DataFrame:
    """(stage_id, run_ms, fetch_ms, write_ms, read_bytes, written_bytes) of the tasks in a Spark event log."""
    m = "`Task Metrics`"
    e = spark.read.schema(
        "Event string, `Stage ID` int, `Task Metrics` struct<`Executor Run Time`: bigint, `Shuffle Read Metrics`: struct<`Fetch Wait Time`: bigint, `Remote Bytes Read`: bigint, `Local Bytes Read`: bigint>, `Shuffle Write Metrics`: struct<`Shuffle Bytes Written`: bigint, `Shuffle Write Time`: bigint>>"
    ).json(path)
    t = e.filter("Event = 'SparkListenerTaskEnd'")
    read, write = f"{m}.`Shuffle Read Metrics`", f"{m}.`Shuffle Write Metrics`"
    return t.selectExpr("`Stage ID` AS stage_id", f"{m}.`Executor Run Time` AS run_ms", f"{read}.`Fetch Wait Time` AS fetch_ms", f"{write}.`Shuffle Write Time` div 1000000 AS write_ms", f"{read}.`Remote Bytes Read` + {read}.`Local Bytes Read` AS read_bytes", f"{write}.`Shuffle Bytes Written` AS written_bytes")


def transfer_share(tasks: DataFrame) -> DataFrame:
    """(run_ms, transfer_ms, share, moved_bytes): the part of task time spent on shuffled data."""
    g = tasks.agg(F.sum("run_ms").alias("run_ms"), F.sum(F.col("fetch_ms") + F.col("write_ms")).alias("transfer_ms"), F.sum("written_bytes").alias("moved_bytes"))
    return g.select("run_ms", "transfer_ms", (F.col("transfer_ms") / F.greatest("run_ms", F.lit(1))).alias("share"), "moved_bytes")
