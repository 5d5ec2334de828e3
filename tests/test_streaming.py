import shutil

import pytest
from pyspark.sql import functions as F

from segspark.functions.script import TSHEG
from segspark.operators import ngram
from segspark.sources import corpus
from segspark.streaming import streams

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def folder(spark, tmp_path_factory):
    """Events as files in order of time."""
    path = str(tmp_path_factory.mktemp("events"))
    rows = corpus.load(spark, SF, "events").select("event_id", F.col("ts").cast("timestamp").alias("ts"), "user_id", "event_type", "value", "props")
    for i in range(3):
        rows.where((F.floor(F.col("event_id") / 334)) == i).coalesce(1).write.mode("append").parquet(path)
    return path


def run(df, name, mode):
    q = df.writeStream.format("memory").queryName(name).outputMode(mode).start()
    try:
        q.processAllAvailable()
    finally:
        q.stop()
    return df.sparkSession.table(name)


def test_segment_stream_equals_batch(spark, tmp_path):
    lex = spark.createDataFrame([("x", k, k.count(TSHEG) + 1, 1) for k in ("ka", TSHEG.join(("kha", "ga")))], "lang string, key string, n_syl int, c long")
    text = spark.createDataFrame([("x", 1, f"ka{TSHEG}kha{TSHEG}ga"), ("x", 2, None)], "lang string, doc_id long, text string")
    text.write.parquet(str(tmp_path / "in"))
    got = run(streams.segment_stream(spark.readStream.schema(text.schema).parquet(str(tmp_path / "in")), lex), "seg", "append").collect()
    assert [(r["doc_id"], r["cuts"]) for r in got] == [(1, [1, 3])]


def test_running_counts(spark, folder):
    words = streams.read_events(spark, folder).select(F.lit("e").alias("lang"), F.col("event_type").alias("w"))
    got = {r["w"]: r["c"] for r in run(streams.running_unigrams(words), "uni", "complete").collect()}
    want = {r["event_type"]: r["count"] for r in corpus.load(spark, SF, "events").groupBy("event_type").count().collect()}
    assert got == want


def test_windows_and_late_rows(spark, folder, tmp_path):
    late = str(tmp_path / "late")
    shutil.copytree(folder, late)
    got = run(streams.windowed_counts(streams.read_events(spark, late)), "win", "append")
    batch = corpus.load(spark, SF, "events").groupBy(F.window("ts", "1 day").alias("w"), "event_type").count()
    ends = batch.agg(F.max("w.end")).first()[0]
    want = {(r["w"]["start"], r["event_type"]): r["count"] for r in batch.collect() if r["w"]["end"] < ends}
    found = {(r["start"], r["event_type"]): r["n"] for r in got.collect()}
    assert found and all(want[k] == n for k, n in found.items())
    sessions = run(streams.session_counts(streams.read_events(spark, folder)), "ses", "append")
    assert sessions.count() > 0 and sessions.agg(F.sum("n")).first()[0] <= 1000


def test_ordered_pairs_equal_batch(spark, folder):
    got = run(streams.ordered_pairs(streams.read_events(spark, folder)), "pairs", "append").groupBy("h", "w").count()
    want = corpus.sequence_pairs(corpus.event_sequences(corpus.load(spark, SF, "events")), "user_id").groupBy("h", "w").count()
    assert {(r[0], r[1], r[2]) for r in got.collect()} == {(r[0], r[1], r[2]) for r in want.collect()}


def test_dedup(spark, tmp_path):
    rows = spark.createDataFrame([("2024-01-01 00:00:00", "x", ["a"]), ("2024-01-01 00:01:00", "x", ["a"]), ("2024-01-01 00:01:00", "x", ["b"])], "ts string, lang string, words array<string>").withColumn("ts", F.to_timestamp("ts"))
    rows.write.parquet(str(tmp_path / "in"))
    assert run(streams.dedup_sentences(spark.readStream.schema(rows.schema).parquet(str(tmp_path / "in"))), "dd", "append").count() == 2


def test_refresh(spark, tmp_path):
    refresh = streams.model_refresher(str(tmp_path))
    one = spark.createDataFrame([("x", "a", "b", 1), ("x", "a", "c", 2)], "lang string, h string, w string, c long")
    refresh(one, 0)
    refresh(one, 1)
    refresh(one, 1)  # a repeated batch changes nothing
    kept = {(r["h"], r["w"]): r["c"] for r in spark.read.parquet(str(tmp_path / "counts/1")).collect()}
    assert kept == {("a", "b"): 2, ("a", "c"): 4}
    want = ngram.discount_table(ngram.count_of_counts(spark.read.parquet(str(tmp_path / "counts/1")))).count()
    assert spark.read.parquet(str(tmp_path / "discounts/1")).count() == want
