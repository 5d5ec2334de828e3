"""The experiment's shared stages on the given tables: gold sentences, split, lexicon, candidates, model."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import lattice, lexicon, matching, ngram
from ..sources import corpus
from ..sources.staging import stage

IDS = ("lang", "doc_id", "sent_no")
#: Settings of the experiments: chains kept, discount cutoff.
N, K = 20, 5


def gold(spark: SparkSession, sf: str) -> DataFrame:
    return stage(spark, sf, "gold", lambda: corpus.gold_sentences(corpus.load(spark, sf, "documents")))


def train(spark: SparkSession, sf: str) -> DataFrame:
    return stage(spark, sf, "train", lambda: corpus.split(gold(spark, sf))[0])


def test(spark: SparkSession, sf: str) -> DataFrame:
    return stage(spark, sf, "test", lambda: corpus.split(gold(spark, sf))[1])


def lex(spark: SparkSession, sf: str) -> DataFrame:
    return stage(spark, sf, "lexicon", lambda: lexicon.build_lexicon(train(spark, sf)))


def edges(spark: SparkSession, sf: str) -> DataFrame:
    return stage(spark, sf, "edges", lambda: lattice.lattice_edges(test(spark, sf), lex(spark, sf)))


def exact(spark: SparkSession, sf: str) -> DataFrame:
    """Test sentences with the exact fewest-word chain `best`: pruned by count, one chain a position is enough."""
    found = lambda: matching.search(test(spark, sf), lex(spark, sf), 1, "count", counters=True)
    return stage(spark, sf, "exact", lambda: found().withColumn("best", matching.select_best(F.col("cands"))))


def cands(spark: SparkSession, sf: str) -> DataFrame:
    """All test sentences, of any length, with N chains each; the lexicon is broadcast or, if too large, joined."""
    return stage(spark, sf, "cands", lambda: matching.search(test(spark, sf), lex(spark, sf), N, counters=True))


def counts(spark: SparkSession, sf: str) -> tuple[DataFrame, DataFrame]:
    """Bigrams and unigrams of the training sentences."""
    rows = train(spark, sf)
    return stage(spark, sf, "bigrams", lambda: ngram.count_bigrams(rows)), stage(spark, sf, "unigrams", lambda: ngram.count_unigrams(rows))


def level(percents: tuple[int, ...]) -> Column:
    """The least of the percents whose part of the documents holds the row: parts are nested, and each has about its share of every source and side of the split."""
    at = F.expr("(doc_id div 20 * 37 + doc_id * 11) % 100")
    out = F.lit(None).cast("int")
    for p in sorted(percents, reverse=True):
        out = F.when(at < p, F.lit(p)).otherwise(out)
    return out


def counts_by_part(spark: SparkSession, sf: str, percents: tuple[int, ...]) -> tuple[DataFrame, DataFrame]:
    """Counts by the part that a document enters first: those of a part are sums over the levels up to it."""
    rows = train(spark, sf).withColumn("level", level(percents))
    name = "-".join(map(str, percents))
    return stage(spark, sf, f"bigrams-{name}", lambda: ngram.count_bigrams(rows, ("lang", "level"))), stage(spark, sf, f"unigrams-{name}", lambda: ngram.count_unigrams(rows, ("lang", "level")))


def up_to(rows: DataFrame, percent: int) -> DataFrame:
    keys = [c for c in rows.columns if c not in ("level", "c")]
    return rows.where(F.col("level") <= percent).groupBy(*keys).agg(F.sum("c").alias("c"))


def whole_counts(spark: SparkSession, sf: str) -> DataFrame:
    """Bigrams with the count of their history, which all models share."""
    bigrams = counts(spark, sf)[0]
    return stage(spark, sf, "bigrams-whole", lambda: ngram.with_history(bigrams))


def staged_model(spark: SparkSession, sf: str, kind: str = "katz", k: int = K, asked: DataFrame | None = None) -> ngram.Model:
    """Every table is written once and read by the next; but seen pairs are read from the shared counts, as a narrow step. asked: see katz_from_counts."""
    bi, uni = whole_counts(spark, sf) if kind != "unigram" else None, counts(spark, sf)[1]

    def keep(df: DataFrame, name: str) -> DataFrame:
        return df if name == "bigram" else stage(spark, sf, f"{kind}-{name}" if name == "unigram" else f"{kind}{k}-{name}", lambda: df)

    if kind == "katz":
        return ngram.katz_from_counts(bi, uni, k, keep=keep, asked=asked)
    made = {"mle": lambda: ngram.mle_from_counts(bi, uni, asked=asked), "add_one": lambda: ngram.add_one_from_counts(bi, uni, asked=asked), "unigram": lambda: ngram.unigram_from_counts(uni)}[kind]()
    return ngram.Model(made.bigram, keep(made.history, "history"), keep(made.unigram, "unigram"), kind)
