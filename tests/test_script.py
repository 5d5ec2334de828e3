import pytest
from pyspark.sql import functions as F

from segspark.functions import script
from segspark.plans.pipeline import Options, sentences
from segspark.sources import corpus

T, NB, S = script.TSHEG, script.TSHEG_NB, script.SHAD


def one(spark, text, fn):
    return spark.createDataFrame([(text,)], "t string").select(fn(F.col("t")).alias("x")).first()["x"]


def test_sentences_and_phrases(spark):
    df = spark.createDataFrame([(1, f"ka{T}kha ga{S}nga{S}{S} "), (2, None), (3, ""), (4, f"{S}{S}")], "id int, text string")
    got = sorted((r["id"], r["sent"]) for r in script.split_sentences(df).collect())
    assert got == [(1, f"ka{T}kha ga"), (1, "nga")]
    assert one(spark, f"ka{T}kha  ga ", script.split_phrases) == [f"ka{T}kha", "ga"]


def test_mark_kinds(spark):
    assert one(spark, f"ka{T}kha{T}", script.split_syllables) == ["ka", "kha"]
    assert one(spark, f"ka{NB}kha", script.split_syllables) == [f"ka{NB}kha"]
    assert one(spark, f"ka{NB}kha", lambda c: script.split_syllables(c, script.FOLDED)) == ["ka", "kha"]
    assert one(spark, None, script.split_syllables) is None


def test_render(spark):
    row = spark.createDataFrame([(["a", "b", "c"], [1, 3])], "syl array<string>, cuts array<int>")
    assert row.select(script.render(F.col("syl"), F.col("cuts"), " | ").alias("x")).first()["x"] == f"a | b{T}c"


def test_round_trip_and_invariants(spark, duck):
    docs = corpus.load(spark, "/root/testdata/sf0.001", "documents")
    gold = corpus.gold_sentences(docs).cache()
    bad = gold.where((F.array_join("words", "") != F.array_join("syl", "")) | (F.element_at("cuts", -1) != F.size("syl")) | (F.element_at("gaps", -1) != F.size("syl")) | (F.size("cuts") != F.size("words")))
    assert gold.count() > 1000 and bad.count() == 0
    assert gold.where(F.size(F.array_except("gaps", "cuts")) > 0).count() == 0
    text = gold.select("lang", F.concat_ws("-", "doc_id", "sent_no").alias("id"), "syl", "gaps", script.encode(F.col("syl"), F.col("gaps")).alias("text"))
    back = sentences(text, "text", ("id",), script.TIBETAN).withColumnRenamed("syl", "syl2").withColumnRenamed("gaps", "gaps2")
    assert text.join(back, "id").where((F.col("syl") == F.col("syl2")) & (F.col("gaps") == F.col("gaps2"))).count() == gold.count()


def test_split_has_no_leak(spark):
    gold = corpus.gold_sentences(corpus.load(spark, "/root/testdata/sf0.001", "documents"))
    train, test = corpus.split(gold)
    assert train.join(test, ["lang", "words"], "left_semi").count() == 0
    assert train.count() == train.dropDuplicates(["lang", "words"]).count()


def test_symbols(spark):
    docs = spark.createDataFrame([(1, "en", "s", "Ab3 c*d, ef! 12 | x.")], "doc_id long, lang string, source string, text string")
    words = lambda s: [r["words"] for r in corpus.gold_sentences(docs, symbols=s).orderBy("sent_no").collect()]
    assert words("drop") == [["ab", "cd", "ef"], ["x"]]
    assert words("keep") == [["ab3", "c*d", "ef"], ["12", "|", "x"]]


def test_options_are_checked():
    for bad in ({"n": 0}, {"prune_by": "x"}, {"oov": "x"}, {"oov": "span"}, {"strategy": "x"}, {"expand": "x"}):
        with pytest.raises(ValueError):
            Options(**bad)


def test_each_word_of_a_batch_is_syllabified_once():
    import re

    import pyarrow as pa

    from segspark.functions import script

    class Piece:
        asked = []

        def findall(self, word):
            Piece.asked.append(word)
            return re.findall(script.SYLLABLE, word)

    batch = pa.RecordBatch.from_arrays([pa.array([0, 1]), pa.array([[["banana", "be"], ["banana"]], [["be"]]])], names=["sent_no", "phrases"])
    got = corpus._syllabified(batch, ["sent_no"], Piece()).to_pylist()
    assert sorted(Piece.asked) == ["banana", "be"]
    assert got[0] == {"sent_no": 0, "words": ["banana", "be", "banana"], "syl": ["ba", "na", "na", "be", "ba", "na", "na"], "cuts": [3, 4, 7], "gaps": [4, 7]}
    assert got[1] == {"sent_no": 1, "words": ["be"], "syl": ["be"], "cuts": [1], "gaps": [1]}
