"""Corpora: hand-segmented sentences from the given tables, the split into training and test, mixes, and sequences of other tokens."""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions import script


def load(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def read_lexicon(spark: SparkSession, path: str, kind: str = "text") -> DataFrame:
    """An external word list (text: one key a line; csv, json, parquet: a column `key`) as a lexicon."""
    rows = spark.read.text(path).select(F.col("value").alias("key")) if kind == "text" else spark.read.load(path, format=kind, **({"header": True} if kind == "csv" else {}))
    return rows.select("key").where("key <> ''").distinct().withColumn("n_syl", F.size(F.split("key", script.TSHEG)))


def gold_sentences(docs: DataFrame, id_cols: tuple[str, ...] = ("doc_id", "lang", "source"), symbols: str = "drop", text_col: str = "text") -> DataFrame:
    """id_cols, sent_no, words, syl, cuts (word ends in syllables), gaps (phrase ends in syllables); sentences without a word are left out."""
    def words(sent: Column) -> Column:
        return F.filter(F.transform(F.split(sent, ","), lambda p: script.clean_words(p, symbols)), lambda ws: F.size(ws) > 0)

    sents = docs.select(*id_cols, F.posexplode(F.split(F.lower(text_col), script.SENTENCE_END)).alias("sent_no", "sent"))
    sents = sents.select(*id_cols, "sent_no", words(F.col("sent")).alias("phrases"))
    names = [*id_cols, "sent_no"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        piece = re.compile(script.SYLLABLE)
        for batch in batches:
            yield _syllabified(batch.filter(pc.greater(pc.list_value_length(batch.column("phrases")), 0)), names, piece)

    more = "words array<string>, syl array<string>, cuts array<int>, gaps array<int>"
    return sents.mapInArrow(run, T.StructType([*sents.select(*names).schema.fields, *T.StructType.fromDDL(more).fields]))


def _syllabified(batch: pa.RecordBatch, names: list[str], piece: re.Pattern) -> pa.RecordBatch:
    """names, words, syl, cuts, gaps of a batch with phrases (words of each). Each different word of the batch is cut into syllables once."""

    def listed(sizes: np.ndarray, values) -> pa.Array:
        return pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(sizes)]), pa.int32()), values)

    def sums(values: np.ndarray, sizes: np.ndarray) -> np.ndarray:
        """Sums over runs of so many values."""
        whole = np.concatenate([[0], np.cumsum(values)])
        ends = np.cumsum(sizes)
        return whole[ends] - whole[ends - sizes]

    def lengths(column: pa.Array) -> np.ndarray:
        return pc.list_value_length(column).to_numpy(zero_copy_only=False).astype(np.int64)

    phrases = batch.column("phrases")
    n_phrases, inner = lengths(phrases), phrases.flatten()
    in_phrase, words = lengths(inner), inner.flatten()
    n_words, coded = sums(in_phrase, n_phrases), words.dictionary_encode()
    pieces = [piece.findall(w) for w in coded.dictionary.to_pylist()]
    sizes, code = np.array([len(x) for x in pieces], np.int64), coded.indices.to_numpy(zero_copy_only=False).astype(np.int64)
    per_word, begins = sizes[code], (np.cumsum(sizes) - sizes)[code]
    ends = np.cumsum(per_word)
    syl = pa.array([x for p in pieces for x in p], pa.string()).take(pa.array(np.repeat(begins - ends + per_word, per_word) + np.arange(len(code) and ends[-1])))
    per_phrase, n_syl = sums(per_word, in_phrase), sums(per_word, n_words)
    before = np.cumsum(n_syl) - n_syl
    cuts, gaps = ends - np.repeat(before, n_words), np.cumsum(per_phrase) - np.repeat(before, n_phrases)
    made = [listed(n_words, words), listed(n_syl, syl), listed(n_words, pa.array(cuts, pa.int32())), listed(n_phrases, pa.array(gaps, pa.int32()))]
    return pa.RecordBatch.from_arrays([*(batch.column(c) for c in names), *made], names=[*names, "words", "syl", "cuts", "gaps"])


def is_test(doc_id: Column) -> Column:
    return F.floor(doc_id / 20) % 10 == 9


def _first(rows: DataFrame) -> DataFrame:
    """One row for each (lang, words): that of the least document and sentence. A partial aggregate leaves one row for each sentence and task, so a sentence that a
    third of all documents hold costs no more than any other."""
    rest = [c for c in rows.columns if c not in ("lang", "words", "doc_id", "sent_no")]
    x = F.struct("doc_id", "sent_no", *rest)
    return rows.groupBy("lang", "words").agg(F.min_by(x, F.struct("doc_id", "sent_no")).alias("x")).select("lang", "words", "x.*").select(*rows.columns)


def split(gold: DataFrame, dedup: bool = True) -> tuple[DataFrame, DataFrame]:
    """Training and test sentences; with dedup each (lang, words) once, and no test sentence that occurs in training."""
    train, test = gold.where(~is_test(F.col("doc_id"))), gold.where(is_test(F.col("doc_id")))
    if dedup:
        train, test = _first(train), _first(test)
        test = test.join(train.select("lang", "words"), ["lang", "words"], "left_anti")
    return train, test.select(*gold.columns)


def mix_corpus(docs: DataFrame, shares: dict[str, float], by: str = "source", size: Column | None = None) -> DataFrame:
    """docs cut so that the domains' sizes stand to each other as the shares, as many as there are: domains not named are left out.

    The mix is as large as the scarcest domain allows. A domain keeps documents in order of the md5 of their id, those that begin before its target, so the cut errs by one
    document at most. The running sum is over 256 buckets of each domain and then inside the bucket at the target only: no domain is sorted in one task. size: what is
    measured (by default the number of characters).
    """
    level = F.lit(None).cast("double")
    for name, share in shares.items():
        level = F.when(F.col(by) == name, F.lit(float(share))).otherwise(level)
    key = F.md5(F.coalesce(F.col("doc_id").cast("string"), F.lit("")).cast("binary"))
    size = F.coalesce(F.length("text") if size is None else size, F.lit(0)).cast("long")
    rows = docs.withColumn("__share", level).where("__share > 0").withColumn("__key", key).withColumn("__bucket", F.substring("__key", 1, 2)).withColumn("__size", size)
    sums = rows.groupBy(by, "__share", "__bucket").agg(F.sum("__size").alias("__n"))  # at most 256 rows a domain
    domains = sums.groupBy(by, "__share").agg(F.sum("__n").alias("__whole"))
    scale = domains.agg(F.min(F.col("__whole") / F.col("__share")).alias("__scale"))
    before = Window.partitionBy(by).orderBy("__bucket").rowsBetween(Window.unboundedPreceding, -1)
    plan = sums.withColumn("__before", F.coalesce(F.sum("__n").over(before), F.lit(0))).crossJoin(F.broadcast(scale))
    plan = plan.select(by, "__bucket", "__before", "__n", F.floor(F.col("__scale") * F.col("__share") + 1e-6).alias("__target")).where("__before < __target")
    rows = rows.join(plan, [by, "__bucket"])
    whole = rows.where("__before + __n <= __target")
    inside = Window.partitionBy(by, "__bucket").orderBy("__key", "doc_id", "__size").rowsBetween(Window.unboundedPreceding, -1)
    cut = rows.where("__before + __n > __target").withColumn("__inside", F.coalesce(F.sum("__size").over(inside), F.lit(0))).where("__before + __inside < __target")
    return whole.select(*docs.columns).unionByName(cut.select(*docs.columns))


def event_sequences(events: DataFrame) -> DataFrame:
    """user_id, pos, tok in order of (ts, event_id)."""
    return events.select("user_id", F.row_number().over(Window.partitionBy("user_id").orderBy("ts", "event_id")).alias("pos"), F.col("event_type").alias("tok"))


def order_sequences(lineitem: DataFrame, part: DataFrame, fine: bool = False) -> DataFrame:
    """l_orderkey, pos, tok: brand (or brand/type) in line order, ties by part, supplier and all other columns."""
    tok = F.concat_ws("/", "p_brand", "p_type") if fine else F.col("p_brand")
    order = Window.partitionBy("l_orderkey").orderBy("l_linenumber", "l_partkey", "l_suppkey", "l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_shipdate")
    rows = lineitem.join(part.select(F.col("p_partkey").alias("l_partkey"), tok.alias("tok")), "l_partkey")
    return rows.select("l_orderkey", F.row_number().over(order).alias("pos"), "tok")


def sequence_pairs(rows: DataFrame, key: str) -> DataFrame:
    """h, w of neighbours, without boundary tokens (the carriers of counting only)."""
    return rows.select(F.lag("tok").over(Window.partitionBy(key).orderBy("pos")).alias("h"), F.col("tok").alias("w")).where("h IS NOT NULL")
