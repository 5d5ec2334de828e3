"""Queries over streams: a table's files are taken as they stand, the stream is drained to the shared folder, and the result is read from there.

All files that are there count as one batch (no limit a trigger), so no row comes late; windows and sessions that the watermark has not closed
are not given out. State and results lie in the shared folder, so a lost executor costs a replayed batch.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources.staging import _own, shared_dir
from ..streaming import streams
from . import oracles as O

QUERIES, ORACLES = {}, {}


def query(sql: str):
    def add(f):
        QUERIES[f.__name__], ORACLES[f.__name__] = f, sql
        return f

    return add


def _stream(spark, sf_dir: str, table: str) -> DataFrame:
    """A table that is one file or a folder; a stream takes a file only by a pattern."""
    schema = spark.read.parquet(f"{sf_dir}/{table}.parquet").schema
    return spark.readStream.schema(schema).parquet(f"{sf_dir}/{table}.parque[t]")


def _events(spark, sf_dir: str) -> DataFrame:
    return _stream(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp"))


def _root(spark) -> str:
    return f"{shared_dir(spark)}/stream-{uuid.uuid4().hex}"


def _appended(rows: DataFrame) -> DataFrame:
    """What the stream has appended when its input is used up."""
    spark, root = rows.sparkSession, _root(rows.sparkSession)
    rows.writeStream.format("parquet").option("path", f"{root}/out").option("checkpointLocation", f"{root}/state").outputMode("append").trigger(availableNow=True).start().awaitTermination()
    _own(spark, root)
    return spark.read.schema(rows.schema).parquet(f"{root}/out")


def _last(rows: DataFrame, mode: str, write, table: str) -> DataFrame:
    """The version that write(batch, number) left last under `table`; write(None) gives the folder. A folder without a file has no version and is an error."""
    spark, root, seen = rows.sparkSession, write(None, None), []

    def each(batch: DataFrame, number: int) -> None:
        write(batch, number)
        seen.append(number)

    rows.writeStream.foreachBatch(each).option("checkpointLocation", f"{root}/state").outputMode(mode).trigger(availableNow=True).start().awaitTermination()
    _own(spark, root)
    return spark.read.parquet(f"{root}/{table}/{seen[-1]}")


@query("SELECT event_type AS w, count(*) AS c FROM events GROUP BY event_type")
def stream_running_counts(spark, sf_dir):
    """Running unigrams of event types, complete after the last batch."""
    root = _root(spark)
    words = _events(spark, sf_dir).select(F.lit("events").alias("lang"), F.col("event_type").alias("w"))

    def write(batch, number):
        return root if batch is None else batch.write.mode("overwrite").parquet(f"{root}/out/{number}")

    return _last(streams.running_unigrams(words), "complete", write, "out").select("w", "c")


@query("SELECT start, event_type, count(*) AS n FROM (SELECT time_bucket(INTERVAL '1 hour', ts) AS start, event_type FROM events) WHERE start + INTERVAL '1 hour' <= (SELECT max(ts) - INTERVAL '1 hour' FROM events) GROUP BY start, event_type")
def stream_windowed_counts(spark, sf_dir):
    """Hourly counts of the windows that a watermark of an hour has closed."""
    found = _appended(streams.windowed_counts(_events(spark, sf_dir), "1 hour"))
    return found.withColumn("start", F.col("start").cast("timestamp_ntz"))


@query("SELECT user_id, min(ts) AS start, max(ts) + INTERVAL '30 minutes' AS stop, count(*) AS n FROM (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS s FROM (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) < INTERVAL '30 minutes' THEN 0 ELSE 1 END AS fresh FROM events)) GROUP BY user_id, s HAVING max(ts) + INTERVAL '30 minutes' <= (SELECT max(ts) - INTERVAL '1 hour' FROM events)")
def stream_session_counts(spark, sf_dir):
    """Sessions that a watermark of an hour has closed."""
    found = _appended(streams.session_counts(_events(spark, sf_dir)))
    return found.select("user_id", F.col("start").cast("timestamp_ntz").alias("start"), F.col("end").cast("timestamp_ntz").alias("stop"), "n")


_NAMES = "SELECT 'part' AS lang, h, w, count(*) AS c FROM (SELECT unnest(x[:-2]) AS h, unnest(x[2:]) AS w FROM (SELECT string_split(p_name, ' ') AS x FROM part) WHERE len(x) > 1) GROUP BY h, w"
_PN = O.katz(5, "pn", "lang", "")


@query(O.sql("SELECT lang, CAST(r AS BIGINT) AS r, round(d, 9) AS d, guarded FROM disc", pn=_NAMES, coc=_PN["coc"], disc=_PN["disc"]))
def stream_refreshed_discounts(spark, sf_dir):
    """Discounts over pairs of words in part names, worked out anew after each batch."""
    root = _root(spark)
    refresh = streams.model_refresher(root)
    x = F.split("p_name", " ")
    pairs = _stream(spark, sf_dir, "part").select(x.alias("x")).where("size(x) > 1").select(F.explode(F.expr("transform(sequence(1, size(x) - 1), i -> struct(x[i - 1] AS h, x[i] AS w))")).alias("p"))
    pairs = pairs.select(F.lit("part").alias("lang"), "p.h", "p.w", F.lit(1).cast("long").alias("c"))

    def write(batch, number):
        return root if batch is None else refresh(batch, number)

    return _last(pairs, "append", write, "discounts").select("lang", F.col("r").cast("long").alias("r"), F.round("d", 9).alias("d"), "guarded")
