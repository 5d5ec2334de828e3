"""Lexicon: building, statistics, extensions, and the reports about what it lacks."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import script


def tokens(sents: DataFrame, *keep: str) -> DataFrame:
    """keep, w (word), key, n_syl: one row for each word of each sentence."""
    keys = script.words_of(F.col("syl"), F.col("cuts"))
    rows = sents.select(*keep, F.explode(F.arrays_zip(F.col("words").alias("w"), keys.alias("key"))).alias("x"))
    return rows.select(*keep, F.col("x.w").alias("w"), F.col("x.key").alias("key"), F.size(F.split("x.key", script.TSHEG)).alias("n_syl"))


def build_lexicon(sents: DataFrame, min_count: int = 1, by: tuple[str, ...] = ("lang",)) -> DataFrame:
    """by, key, n_syl, c. Counted with a partial aggregate before the shuffle."""
    return tokens(sents, *by).groupBy(*by, "key", "n_syl").agg(F.count("*").alias("c")).where(F.col("c") >= min_count)


def lexicon_stats(lex: DataFrame, by: tuple[str, ...] = ("lang",)) -> DataFrame:
    """Entries, longest entry, tokens behind them."""
    return lex.groupBy(*by).agg(F.count("*").alias("entries"), F.max("n_syl").cast("long").alias("longest"), F.sum("c").alias("tokens"))


def length_histogram(lex: DataFrame, by: tuple[str, ...] = ("lang",)) -> DataFrame:
    return lex.groupBy(*by, F.col("n_syl").cast("long").alias("n_syl")).agg(F.count("*").alias("n_words"))


def extend_suffixes(lex: DataFrame, suffixes: DataFrame, by: tuple[str, ...] = ("lang",)) -> DataFrame:
    """Adds every entry with every suffix (by, suffix: one syllable). The suffixes are a short list per language and are joined, not crossed."""
    more = lex.join(suffixes, list(by)).select(*by, F.concat_ws(script.TSHEG, "key", "suffix").alias("key"), (F.col("n_syl") + 1).alias("n_syl"), F.lit(0).cast("long").alias("c"))
    return lex.unionByName(more.dropDuplicates([*by, "key"]).join(lex, [*by, "key"], "left_anti").select(*lex.columns))


def extend_variants(lex: DataFrame, pairs: DataFrame, by: tuple[str, ...] = ("lang",)) -> DataFrame:
    """Adds the short spelling of every listed full form (by, key, short) that is in the lexicon."""
    more = lex.join(pairs, [*by, "key"]).select(*by, F.col("short").alias("key"), F.size(F.split("short", script.TSHEG)).alias("n_syl"), F.lit(0).cast("long").alias("c"))
    return lex.unionByName(more.dropDuplicates([*by, "key"]).join(lex, [*by, "key"], "left_anti").select(*lex.columns))


def annotation_conflicts(sents: DataFrame, longest: int = 4, by: tuple[str, ...] = ("lang",)) -> DataFrame:
    """by, key, n_ways, c: syllable strings up to `longest` that the corpus segments in several ways.

    A string's occurrence counts where both its ends are word ends; a way is its inner cuts.
    """
    def spans_of(ends: Column) -> Column:
        return F.flatten(F.transform(F.sequence(F.lit(0), F.size(ends) - 2), lambda i: F.transform(F.filter(F.slice(ends, i + 2, longest), lambda e: e - F.get(ends, i) <= longest), lambda e: F.struct(F.get(ends, i).alias("a"), e.alias("b")))))

    spans = script.let(F.concat(F.array(F.lit(0)), F.col("cuts")), spans_of)
    rows = sents.select(*by, "syl", "cuts", F.explode(spans).alias("x"))
    way = F.array_join(F.transform(F.filter("cuts", lambda c: (c > F.col("x.a")) & (c < F.col("x.b"))), lambda c: (c - F.col("x.a")).cast("string")), ",")
    rows = rows.select(*by, F.array_join(F.slice("syl", F.col("x.a") + 1, F.col("x.b") - F.col("x.a")), script.TSHEG).alias("key"), way.alias("way"))
    ways = rows.groupBy(*by, "key", "way").agg(F.count("*").alias("c"))
    return ways.groupBy(*by, "key").agg(F.count("*").alias("n_ways"), F.sum("c").alias("c")).where("n_ways > 1")


def oov_report(sents: DataFrame, lex: DataFrame, by: tuple[str, ...] = ("lang",), lex_by: tuple[str, ...] = ("lang",)) -> DataFrame:
    """by, n_syl, n_tokens, n_unknown. The lexicon side is distinct by key, so the join cannot multiply tokens."""
    known = lex.select(*lex_by, "key").distinct().withColumn("known", F.lit(1))
    keep = list(dict.fromkeys([*by, *lex_by]))
    rows = tokens(sents, *keep).groupBy(*keep, "key", "n_syl").agg(F.count("*").alias("c")).join(known, [*lex_by, "key"], "left")
    return rows.groupBy(*by, F.col("n_syl").cast("long").alias("n_syl")).agg(F.sum("c").alias("n_tokens"), F.sum(F.when(F.col("known").isNull(), F.col("c")).otherwise(0)).alias("n_unknown"))
