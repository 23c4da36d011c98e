"""Sources, sinks and the answer engine, batch against stream."""

import json

from pyspark.sql import functions as F

from latentgrove.operators import forest as Fo
from latentgrove.operators import serve as S
from latentgrove.sources import files
from latentgrove.streaming import streams as T


def test_requests_are_answered_the_same_in_a_stream(spark, tmp_path):
    pts = spark.createDataFrame([(i, [float(i % 7), float(i % 5), 1.0]) for i in range(60)], "id long, vec array<double>")
    v = Fo.prepare(pts, "id", "vec").persist()
    f = Fo.build_forest(v, 4, 8)
    meta = v.select("point_id", F.concat(F.lit("t"), "point_id").alias("title"), F.lit("u").alias("url"), F.lit(None).cast("timestamp").alias("ts"))
    lines = [json.dumps({"type": 2, "info": json.dumps([1.0, 2.0, i + 0.5])}) for i in range(4)] + ["broken {", json.dumps({"type": 7, "info": "?"})]
    (tmp_path / "in").mkdir()
    (tmp_path / "in" / "r.json").write_text("\n".join(lines))
    r = files.read_requests(spark, str(tmp_path / "in")).withColumn("query_id", F.xxhash64("request"))
    batch = S.answer(r, None, f, v, meta, k=3)
    rows = {x["query_id"]: x["response"] for x in batch.collect()}
    assert len(rows) == 4 and all(len(json.loads(x)) == 3 and set(json.loads(x)[0]) == {"title", "similarity", "page_url", "timestamp"} for x in rows.values())
    s = spark.readStream.schema("value string").text(str(tmp_path / "in")).withColumnRenamed("value", "request").withColumn("query_id", F.xxhash64("request"))
    T.answer_stream(s, lambda b: S.answer(b, None, f, v, meta, k=3), str(tmp_path / "out"))
    assert {x["query_id"]: x["response"] for x in spark.read.parquet(str(tmp_path / "out")).collect()} == rows
    files.write_responses(batch, str(tmp_path / "json"))
    assert spark.read.json(str(tmp_path / "json")).count() == 4


def test_files(spark, tmp_path):
    vocab = spark.createDataFrame([("a,b", 3, 4, 0), ("é", 2, 2, 1)], files.VOCAB)
    files.write_vocab(vocab, str(tmp_path / "v"))
    assert sorted(files.read_vocab(spark, str(tmp_path / "v")).collect()) == sorted(vocab.collect())
    (tmp_path / "p").mkdir()
    (tmp_path / "p" / "1.html").write_text("<p>é</p>")
    assert files.read_raw_pages(spark, str(tmp_path / "p")).first()["html"] == "<p>é</p>"


def test_backup_appends_once(spark, tmp_path):
    src = str(tmp_path / "src")
    spark.range(5).write.parquet(src)
    for _ in range(2):
        s = spark.readStream.schema("id long").parquet(src)
        files.backup_stream(s, str(tmp_path / "b"), str(tmp_path / "c")).awaitTermination()
    assert spark.read.parquet(str(tmp_path / "b")).count() == 5


def test_transfer_share(spark, tmp_path):
    e = {"Event": "SparkListenerTaskEnd", "Stage ID": 1, "Task Metrics": {"Executor Run Time": 100, "Shuffle Read Metrics": {"Fetch Wait Time": 10, "Remote Bytes Read": 5, "Local Bytes Read": 5}, "Shuffle Write Metrics": {"Shuffle Bytes Written": 7, "Shuffle Write Time": 5_000_000}}}
    (tmp_path / "log").write_text(json.dumps(e) + "\n" + json.dumps({"Event": "Other"}) + "\n")
    r = files.transfer_share(files.task_log(spark, str(tmp_path / "log"))).first()
    assert (r["run_ms"], r["transfer_ms"], r["share"], r["moved_bytes"]) == (100, 15, 0.15, 7)
