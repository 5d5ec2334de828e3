"""Surfaces for SQL users: SQL-bodied functions, an Arrow UDF, a table function."""

from __future__ import annotations

from collections.abc import Iterable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import lattice, matching
from . import script


def register_sql(spark: SparkSession) -> None:
    """split_syllables(text), render_words(syllables, cuts), span_hits(gold, predicted), as temporary functions with SQL bodies: Catalyst inlines them."""
    starts = "concat(array(0), slice({c}, 1, greatest(size({c}) - 1, 0)))"
    spans = f"zip_with({starts}, {{c}}, (a, b) -> a * 1048576L + b)"
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION split_syllables(t STRING) RETURNS ARRAY<STRING> RETURN filter(split(translate(t, '{script.TSHEG_NB}', '{script.TSHEG}'), '{script.TSHEG}'), x -> x <> '')")
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION render_words(syl ARRAY<STRING>, cuts ARRAY<INT>) RETURNS STRING RETURN array_join(zip_with({starts.format(c='cuts')}, cuts, (a, b) -> array_join(slice(syl, a + 1, b - a), '{script.TSHEG}')), ' ')")
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION span_hits(gold ARRAY<INT>, pred ARRAY<INT>) RETURNS BIGINT RETURN size(array_intersect({spans.format(c='gold')}, {spans.format(c='pred')}))")


#: Entries of a lexicon that a function may hold in each Python worker.
LIMIT = 1_000_000


def fits(lex: DataFrame, limit: int | None = None) -> bool:
    """Whether a function may hold the lexicon; a larger one goes to it sentence by sentence (with_entries)."""
    return lex.count() <= (LIMIT if limit is None else limit)


def with_entries(sents: DataFrame, lex: DataFrame, phrase_cut: bool = True, ids: tuple[str, ...] = ("lang", "doc_id", "sent_no")) -> DataFrame:
    """sents with `entries`: what each sentence holds of a lexicon of any size, found by a shuffled join."""
    edges = lattice.lattice_edges(sents, lex, None, "syllable", phrase_cut, ids, broadcast_entries=0).where("known")
    found = edges.groupBy(*ids).agg(F.collect_set("key").alias("entries"))
    return sents.join(found, list(ids), "left").withColumn("entries", F.coalesce("entries", F.expr("cast(array() as array<string>)")))


def _longest(keys: Iterable[str]) -> int:
    return max((k.count(script.TSHEG) + 1 for k in keys), default=1)


def _entries(lex: DataFrame | None, limit: int) -> tuple[set[str], int]:
    if lex is None:
        return set(), 1
    if not fits(lex, limit):
        raise ValueError("lexicon too large for a function to hold; give it each sentence's entries (with_entries)")
    keys = set(lex.select("key").distinct().toArrow().column("key").to_pylist())
    return keys, _longest(keys)


def segment_udf(lex: DataFrame | None, n: int = 20, limit: int = LIMIT):
    """Arrow UDF: script text of one sentence to words joined by a space. Null stays null. Without a lexicon it takes two columns, the text and its entries."""

    def one(text: str | None, keys: set[str], longest: int) -> str | None:
        if text is None:
            return None
        phrases = [[s for s in p.replace(script.TSHEG_NB, script.TSHEG).split(script.TSHEG) if s] for p in text.replace(script.SHAD, " ").split()]
        syl = [s for p in phrases for s in p]
        gaps = pd.Series([len(p) for p in phrases]).cumsum().tolist()
        found, _ = matching.beam(matching.edges_of(syl, gaps, keys, longest), n)
        cuts = min(found)[2] if found else ()
        return " ".join(script.TSHEG.join(syl[a:b]) for a, b in zip((0, *cuts), cuts, strict=False))

    if lex is None:

        @F.pandas_udf("string")
        def segment_with(texts: pd.Series, entries: pd.Series) -> pd.Series:
            return pd.Series([one(t, set(k), _longest(k)) for t, k in zip(texts, entries, strict=True)], dtype=object)

        return segment_with
    shared = lex.sparkSession.sparkContext.broadcast(_entries(lex, limit))

    @F.pandas_udf("string")
    def segment(texts: pd.Series) -> pd.Series:
        keys, longest = shared.value
        return texts.map(lambda t: one(t, keys, longest))

    return segment


def register_segmentations(spark: SparkSession, lex: DataFrame | None, name: str = "segmentations", limit: int = LIMIT) -> None:
    """Table function name(syllables array, n[, entries]): rank, words, n_words, weight of the best n chains by fewest words; for LATERAL joins. The entries are the sentence's
    own where no lexicon is given."""
    shared = spark.sparkContext.broadcast(_entries(lex, limit))

    @F.udtf(returnType="rank int, words string, n_words int, weight int")
    class Segmentations:
        def eval(self, syl: list, n: int, entries: list | None = None) -> Iterator[tuple]:
            keys, longest = shared.value if entries is None else (set(entries), _longest(entries))
            found, _ = matching.beam(matching.edges_of(list(syl), [], keys, longest), n, "count")
            for rank, (words, neg, cuts) in enumerate(sorted(found)):
                yield rank, " ".join(script.TSHEG.join(syl[a:b]) for a, b in zip((0, *cuts), cuts, strict=False)), words, -neg

    spark.udtf.register(name, Segmentations)


def _perplexity(logp: pd.Series, n: pd.Series) -> float:
    import math

    return math.exp(-logp.sum() / n.sum()) if n.sum() else float("nan")


def perplexity_udaf(scores: DataFrame, by: str = "lang") -> DataFrame:
    """The grouped-aggregate form of evaluate.perplexity; the built-in form is preferred, as it pre-aggregates."""
    return scores.groupBy(by).agg(F.pandas_udf(_perplexity, "double")("logp", "n_pairs").alias("perplexity"))
