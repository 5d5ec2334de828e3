"""Structured Streaming around the method: segmenting as text arrives, running counts, windows, ordered pairs, refreshed discounts."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..operators import matching, ngram
from ..plans.pipeline import Options, sentences

EVENTS = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"


def read_events(spark: SparkSession, folder: str, per_trigger: int = 1) -> DataFrame:
    return spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", per_trigger).parquet(folder)


def segment_stream(texts: DataFrame, lex: DataFrame, options: Options = Options(), text_col: str = "text", ids: tuple[str, ...] = ("lang", "doc_id")) -> DataFrame:
    """Stage 1 of arriving text. Stateless and without a shuffle: the Arrow kernel against the broadcast lexicon, row by row of a batch."""
    sents = sentences(texts, text_col, ids, options.profile)
    found = matching.beam_arrow(sents, lex, options.n, options.prune_by, options.oov, options.phrase_cut, options.expand, options.max_syl, ids[0])
    best = matching.select_best(F.col("cands"), options.select_by)
    return found.select(*ids, "sent_no", "syl", best.alias("best")).select(*ids, "sent_no", "syl", F.col("best.cuts").alias("cuts"), "best.n_words")


def running_unigrams(words: DataFrame, by: tuple[str, ...] = ("lang",)) -> DataFrame:
    """words (by, w): counts for update mode."""
    return words.groupBy(*by, "w").agg(F.count("*").alias("c"))


def windowed_counts(events: DataFrame, width: str = "1 day", slide: str | None = None, late: str = "1 hour") -> DataFrame:
    """Counts by window and type; rows later than the watermark are dropped."""
    return events.withWatermark("ts", late).groupBy(F.window("ts", width, slide), "event_type").agg(F.count("*").alias("n")).select(F.col("window.start").alias("start"), "event_type", "n")


def session_counts(events: DataFrame, gap: str = "30 minutes", late: str = "1 hour") -> DataFrame:
    return events.withWatermark("ts", late).groupBy(F.session_window("ts", gap), "user_id").agg(F.count("*").alias("n")).select(F.col("session_window.start").alias("start"), F.col("session_window.end").alias("end"), "user_id", "n")


def dedup_sentences(sents: DataFrame, late: str = "1 hour") -> DataFrame:
    """sents (ts, lang, words): each (lang, words) once within the watermark."""
    return sents.withColumn("key", F.xxhash64("lang", "words")).withWatermark("ts", late).dropDuplicatesWithinWatermark(["key"])


def ordered_pairs(events: DataFrame) -> DataFrame:
    """h, w of neighbours of a user in order of (ts, event_id): the last token is kept as state, batches are sorted inside a key."""

    def pairs(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        last = state.get[0] if state.exists else None
        rows = pd.concat(list(frames)).sort_values(["ts", "event_id"])
        toks = rows["event_type"].tolist()
        state.update((toks[-1],))
        yield pd.DataFrame({"h": [last, *toks[:-1]], "w": toks}).dropna(subset=["h"])

    rows = events.select("user_id", "ts", "event_id", "event_type")
    return rows.groupBy("user_id").applyInPandasWithState(pairs, "h string, w string", "last string", "append", GroupStateTimeout.NoTimeout)


def model_refresher(path: str, k: int = 5) -> Callable[[DataFrame, int], None]:
    """For foreachBatch over bigrams (lang, h, w, c): adds the batch's counts to those stored so far, then works the discounts out anew from all of
    them (a discount is never updated in place). Batches are versions, so a batch that is repeated after a failure writes the same version again."""

    def refresh(batch: DataFrame, number: int) -> None:
        spark = batch.sparkSession
        now = batch.groupBy("lang", "h", "w").agg(F.sum("c").alias("c"))
        if number > 0:
            now = spark.read.parquet(f"{path}/counts/{number - 1}").unionByName(now).groupBy("lang", "h", "w").agg(F.sum("c").alias("c"))
        now.write.mode("overwrite").parquet(f"{path}/counts/{number}")
        kept = spark.read.parquet(f"{path}/counts/{number}")
        ngram.discount_table(ngram.count_of_counts(kept), k).write.mode("overwrite").parquet(f"{path}/discounts/{number}")

    return refresh
