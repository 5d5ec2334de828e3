"""Lattice: every syllable run up to the longest entry, looked up in the lexicon, as edges with weights.

The DataFrame form places the compact sentence rows first, explodes after that, and gathers edges by the same key, so exploded rows
never cross the network. The Arrow form (matching) probes a broadcast set and has no shuffle at all.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import script

OOV = ("syllable", "span")


def longest(lex: DataFrame) -> int:
    return lex.agg(F.max("n_syl")).first()[0] or 1


def candidate_spans(syl: Column, gaps: Column, max_len: int, phrase_cut: bool = True) -> Column:
    """Array of (s, e, key): runs of at most max_len syllables; with phrase_cut none that crosses a phrase gap."""

    def ends(s: Column) -> Column:
        top = F.least(s + max_len, F.size(syl))
        if phrase_cut:
            top = F.least(top, F.coalesce(F.array_min(F.filter(gaps, lambda g: g > s)), F.size(syl)))
        return F.transform(F.sequence(s + 1, top), lambda e: F.struct(s.cast("int").alias("s"), e.cast("int").alias("e"), F.array_join(F.slice(syl, s + 1, e - s), script.TSHEG).alias("key")))

    return F.when(F.size(syl) > 0, F.flatten(F.transform(F.sequence(F.lit(0), F.size(syl) - 1), ends))).otherwise(F.expr("cast(array() as array<struct<s:int,e:int,key:string>>)"))


def span_weight(known: Column, n_syl: Column) -> Column:
    """Square of the syllables of an entry, else 0."""
    return F.when(known, n_syl * n_syl).otherwise(0)


def lattice_edges(sents: DataFrame, lex: DataFrame, max_len: int | None = None, oov: str = "syllable", phrase_cut: bool = True, ids: tuple[str, ...] = ("lang", "doc_id", "sent_no"), by: tuple[str, ...] = ("lang",), broadcast_entries: int = 10_000_000) -> DataFrame:
    """ids, s, e, key, known, weight. Unknown pieces: single syllables, or with oov="span" all runs.

    The lexicon is broadcast up to broadcast_entries rows (checked), else both sides are shuffled by key.
    """
    if oov not in OOV:
        raise ValueError(f"oov must be one of {OOV}")
    n, top = lex.agg(F.count("*"), F.max("n_syl")).first()
    size = max_len or top or 1
    known = lex.select(*by, "key").distinct().withColumn("known", F.lit(True))
    known = F.broadcast(known) if n <= broadcast_entries else known
    spans = sents.select(*ids, F.explode(candidate_spans(F.col("syl"), F.col("gaps"), size, phrase_cut)).alias("x")).select(*ids, "x.s", "x.e", "x.key")
    rows = spans.join(known, [*by, "key"], "left").withColumn("known", F.coalesce("known", F.lit(False)))
    if oov == "syllable":
        rows = rows.where(F.col("known") | (F.col("e") - F.col("s") == 1))
    return rows.select(*ids, "s", "e", "key", "known", span_weight(F.col("known"), F.col("e") - F.col("s")).alias("weight"))


def collect_edges(sents: DataFrame, edges: DataFrame, ids: tuple[str, ...] = ("lang", "doc_id", "sent_no")) -> DataFrame:
    """sents with `edges`: array of (e, s, weight) sorted. A sentence's edges are few (its length times the longest entry)."""
    grouped = edges.groupBy(*ids).agg(F.array_sort(F.collect_list(F.struct("e", "s", "weight"))).alias("edges"))
    return sents.join(grouped, list(ids), "left").withColumn("edges", F.coalesce("edges", F.expr("cast(array() as array<struct<e:int,s:int,weight:int>>)")))


def ambiguity(lat: DataFrame, ids: tuple[str, ...] = ("lang", "doc_id", "sent_no")) -> DataFrame:
    """ids, n_edges, n_paths, fewest (words), n_fewest (paths tied there): one fold over positions. Numbers of paths are exact up to 38 digits, null beyond."""
    m = F.size("syl")
    one, none = F.lit(1).cast("decimal(38,0)"), F.lit(0).cast("decimal(38,0)")
    zero = F.array(F.struct(one.alias("paths"), F.lit(0).alias("best"), one.alias("ties")))

    def step(cells: Column, e: Column) -> Column:
        into = F.filter("edges", lambda x: x["e"] == e)
        best = F.array_min(F.transform(into, lambda x: F.get(cells, x["s"])["best"])) + 1
        add = lambda f, g: F.aggregate(F.filter(into, f), none, lambda acc, x: (acc + F.get(cells, x["s"])[g]).cast("decimal(38,0)"))
        new = F.struct(add(lambda x: F.lit(True), "paths").alias("paths"), best.alias("best"), add(lambda x: F.get(cells, x["s"])["best"] + 1 == best, "ties").alias("ties"))
        return F.concat(cells, F.array(new))

    last = F.element_at(F.aggregate(F.sequence(F.lit(1), m), zero, step), -1)
    return lat.where(m > 0).select(*ids, F.size("edges").cast("long").alias("n_edges"), last.alias("x")).select(*ids, "n_edges", F.col("x.paths").alias("n_paths"), F.col("x.best").cast("long").alias("fewest"), F.col("x.ties").alias("n_fewest"))
