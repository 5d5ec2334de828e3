"""The flagship query: script text in, words out, by matching and Katz re-ranking."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import script
from . import corpus as C
from . import oracles as O
from .pipeline import Options, segment


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """doc_id, sent_no, words, n_words, weight of the held-out sentences, from text in the script (word marks erased)."""
    test = C.test(spark, sf_dir)
    text = test.select("lang", F.concat_ws("-", "doc_id", "sent_no").alias("doc_id"), script.encode(F.col("syl"), F.col("gaps")).alias("text"))
    done = segment(text, C.lex(spark, sf_dir), C.staged_model(spark, sf_dir), Options())
    return done.select("lang", "doc_id", "rendered", "n_words", "weight")


_WORDS = f"array_to_string(list_transform(range(1, len(k.cuts) + 1), lambda i: array_to_string(syl[(CASE WHEN i = 1 THEN 0 ELSE k.cuts[i - 1] END) + 1:k.cuts[i]], '{script.TSHEG}')), ' ')"
ORACLE = O.sql(
    f"SELECT k.lang, concat_ws('-', doc_id, sent_no) AS doc_id, {_WORDS} AS rendered, CAST(len(k.cuts) AS INTEGER) AS n_words, -b.neg_weight AS weight FROM katz k JOIN b1 b USING (lang, doc_id, sent_no) JOIN test t USING (lang, doc_id, sent_no)",
    "katz", heavy=True, b1=O.picked("cands"),
)
