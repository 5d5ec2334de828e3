"""Maximal matching: chains of words over the lattice, a bounded list of them, and the choice of the fewest words.

Three executions of one search, with equal results: `fold` (one Catalyst expression a sentence), `arrow` (record batches
against a broadcast lexicon, no shuffle; the way at scale) and `iterate` (a DataFrame round for each position, for checking).
A chain is (n_words, neg_weight, cuts); every order is total (ties fall to the cuts), so results never depend on the plan.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions import script
from . import lattice

CHAIN = "struct<n_words:int,neg_weight:int,cuts:array<int>>"
KEYS = ("weight", "count")


def check(n: int | None, prune_by: str, select_by: str, oov: str = "syllable", expand: str = "word") -> None:
    if n is not None and n < 1:
        raise ValueError("n must be at least 1, or None for all chains")
    if prune_by not in KEYS or select_by not in KEYS:
        raise ValueError(f"prune_by and select_by must be of {KEYS}")
    if oov not in lattice.OOV or expand not in ("word", "syllable"):
        raise ValueError("unknown oov or expand")
    if oov == "span" and select_by == "count":
        raise ValueError("oov='span' needs select_by='weight': the fewest words would be chunks of the greatest length")


def _order(chain: Column, key: str) -> Column:
    a, b = (chain["neg_weight"], chain["n_words"]) if key == "weight" else (chain["n_words"], chain["neg_weight"])
    return F.struct(a.alias("k1"), b.alias("k2"), chain["cuts"].alias("cuts"))


def _chains(ordered: Column, key: str) -> Column:
    def back(x: Column) -> Column:
        words, weight = (x["k2"], x["k1"]) if key == "weight" else (x["k1"], x["k2"])
        return F.struct(words.alias("n_words"), weight.alias("neg_weight"), x["cuts"].alias("cuts"))

    return F.transform(ordered, back)


def beam_fold(lat: DataFrame, n: int | None = 20, prune_by: str = "weight") -> DataFrame:
    """lat (syl, edges) with cands: the survivors at the sentence's end, in pruning order."""
    m = F.size("syl")
    start = F.expr(f"array(array(cast(named_struct('n_words', 0, 'neg_weight', 0, 'cuts', array()) as {CHAIN})))")

    def step(cells: Column, e: Column) -> Column:
        def extend(edge: Column) -> Column:
            return F.transform(F.get(cells, edge["s"]), lambda c: F.struct((c["n_words"] + 1).alias("n_words"), (c["neg_weight"] - edge["weight"]).alias("neg_weight"), F.concat(c["cuts"], F.array(e)).alias("cuts")))

        new = F.array_sort(F.transform(F.flatten(F.transform(F.filter("edges", lambda x: x["e"] == e), extend)), lambda c: _order(c, prune_by)))
        return F.concat(cells, F.array(_chains(F.slice(new, 1, n) if n else new, prune_by)))

    cells = F.aggregate(F.sequence(F.lit(1), m), start, step)
    none = F.expr(f"cast(array() as array<{CHAIN}>)")
    return lat.withColumn("cands", F.when(m > 0, F.element_at(cells, -1)).otherwise(none))


def select_best(cands: Column, select_by: str = "count") -> Column:
    """The chain with the fewest words (or greatest weight), ties by the other, then by cuts. Null for none."""
    best = F.array_min(F.transform(cands, lambda c: _order(c, select_by)))
    return F.get(_chains(F.array(best), select_by), F.lit(0))


def greedy_longest(lat: DataFrame, reverse: bool = False) -> DataFrame:
    """lat with cuts_greedy: the longest edge from the left (or from the right) again and again."""
    names = [c for c in lat.columns if c != "cuts_greedy"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            sizes = pc.list_value_length(batch.column("syl")).to_numpy(zero_copy_only=False).astype(np.int64)
            edges, held = batch.column("edges").flatten(), pc.list_value_length(batch.column("edges")).to_numpy(zero_copy_only=False).astype(np.int64)
            base = np.cumsum(sizes + 1) - sizes - 1
            at, s, e = np.repeat(base, held), edges.field("s").to_numpy(zero_copy_only=False), edges.field("e").to_numpy(zero_copy_only=False)
            far = np.full(int(sizes.sum()) + len(sizes), 1 << 30 if reverse else -1)
            if reverse:
                np.minimum.at(far, at + e, s)
            else:
                np.maximum.at(far, at + s, e)
            far, found = far.tolist(), []
            for b, m in zip(base.tolist(), sizes.tolist(), strict=True):
                cuts, x = [], m if reverse else 0
                while x > 0 if reverse else x < m:
                    to = far[b + x]
                    if to >= x if reverse else to <= x:
                        raise ValueError("a place of the lattice has no edge")
                    cuts.append(x if reverse else to)
                    x = to
                found.append(cuts[::-1] if reverse else cuts)
            yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in names), pa.array(found, pa.list_(pa.int32()))], names=[*names, "cuts_greedy"])

    return lat.mapInArrow(run, T.StructType([*(lat.schema[c] for c in names), T.StructField("cuts_greedy", T.ArrayType(_INT))]))


def beam_iterate(lat: DataFrame, max_syl: int, n: int | None = 20, prune_by: str = "weight", ids: tuple[str, ...] = ("lang", "doc_id", "sent_no")) -> DataFrame:
    """ids, cands. One round for each position up to max_syl; cuts of lineage go through checkpoint()."""
    edges = lat.select(*ids, F.explode("edges").alias("x")).select(*ids, "x.*")
    done = lat.select(*ids, F.lit(0).alias("at"), F.lit(0).alias("n_words"), F.lit(0).alias("neg_weight"), F.expr("cast(array() as array<int>)").alias("cuts"))
    for e in range(1, max_syl + 1):
        new = edges.where(F.col("e") == e).join(done.withColumnRenamed("at", "s"), [*ids, "s"])
        new = new.select(*ids, F.lit(e).alias("at"), (F.col("n_words") + 1).alias("n_words"), (F.col("neg_weight") - F.col("weight")).alias("neg_weight"), F.concat("cuts", F.array(F.lit(e))).alias("cuts"))
        if n:
            keys = ["neg_weight", "n_words", "cuts"] if prune_by == "weight" else ["n_words", "neg_weight", "cuts"]
            new = new.withColumn("__r", F.row_number().over(Window.partitionBy(*ids).orderBy(*keys))).where(F.col("__r") <= n).drop("__r")
        done = done.unionByName(new)
        if e % 4 == 0:
            done = done.checkpoint()
    ends = done.join(lat.select(*ids, F.size("syl").alias("at")), [*ids, "at"]).where("at > 0")
    chain = F.struct("n_words", "neg_weight", "cuts")
    return ends.groupBy(*ids).agg(_chains(F.array_sort(F.collect_list(_order(chain, prune_by))), prune_by).alias("cands"))


# The kernel of the Arrow execution, also used by the UDF, the UDTF and streams.


def edges_of(syl: list[str], gaps: list[int], entries: set[str], max_len: int, oov: str = "syllable", phrase_cut: bool = True) -> list[list[tuple[int, int]]]:
    """For each end, the (start, weight) of its edges."""
    m, into = len(syl), [[] for _ in range(len(syl) + 1)]
    stops = sorted(g for g in gaps if 0 < g < m) if phrase_cut else []
    at = 0
    for s in range(m):
        while at < len(stops) and stops[at] <= s:
            at += 1
        top = min(m, s + max_len, stops[at] if at < len(stops) else m)
        key = ""
        for e in range(s + 1, top + 1):
            key = syl[s] if e == s + 1 else f"{key}{script.TSHEG}{syl[e - 1]}"
            if key in entries:
                into[e].append((s, (e - s) ** 2))
            elif e == s + 1 or oov == "span":
                into[e].append((s, 0))
    return into


def beam(into: list[list[tuple[int, int]]], n: int | None = 20, prune_by: str = "weight") -> tuple[list[tuple[int, int, tuple]], int]:
    """Chains (n_words, neg_weight, cuts) at the end, and how many were made. Cuts are held as a negated bit mask, the first place in
    the highest bit: it sorts as the list of cuts does, and a chain of a very long sentence takes a bit a syllable."""
    by_weight = prune_by == "weight"
    cells: list[list[tuple]] = [[(0, 0, 0)]]
    made, size = 0, len(into) - 1
    for e in range(1, len(into)):
        bit = 1 << (size - e)
        new = [(a - w, b + 1, m - bit) if by_weight else (a + 1, b - w, m - bit) for s, w in into[e] for a, b, m in cells[s]]
        made += len(new)
        new.sort()
        cells.append(new[:n] if n else new)
    if len(into) == 1:
        return [], 0
    cuts = [tuple(p for p, x in enumerate(f"{-m:0{size}b}", 1) if x == "1") for _, _, m in cells[-1]]
    return [(b, a, c) if by_weight else (a, b, c) for (a, b, _), c in zip(cells[-1], cuts, strict=True)], made


def beam_by_syllable(syl: list[str], gaps: list[int], entries: set[str], max_len: int, n: int | None = 20, prune_by: str = "weight", phrase_cut: bool = True) -> tuple[list[tuple[int, int, tuple]], int]:
    """One list over a growing prefix: each syllable joins the open word or starts a new one. An open piece that is no entry weighs 0; pieces that
    close outside the lexicon must be one syllable."""
    stops, m, made = set(gaps) if phrase_cut else set(), len(syl), 0
    worth = [dict(x) for x in edges_of(syl, gaps, entries, max_len, "syllable", phrase_cut)]  # of the pieces that end at each place, by their start
    by_weight = prune_by == "weight"
    # order of pruning, closed words, their weight, negated mask of the cuts (as in beam), start of the open word; chains that tie have equally many cuts, so masks sort as cuts do
    chains: list[tuple] = [(0, 0, 0, 0, 0, 0)]
    for e in range(1, m + 1):
        here, before, joins, bit = worth[e], worth[e - 1], (e - 1) not in stops, 1 << (m - e + 1)
        new = []
        for _, _, mask, words, weight, s in chains:
            if e == 1 or (joins and e - s <= max_len):
                w = weight + here.get(s, 0)
                new.append((-w, words + 1, mask, words, weight, s) if by_weight else (words + 1, -w, mask, words, weight, s))
            if e > 1 and s in before:
                closed = weight + before[s]
                w = closed + here.get(e - 1, 0)
                new.append((-w, words + 2, mask - bit, words + 1, closed, e - 1) if by_weight else (words + 2, -w, mask - bit, words + 1, closed, e - 1))
        made += len(new)
        new.sort()
        chains = new[:n] if n else new
    out = []
    for _, _, mask, words, weight, s in chains if m else ():
        if s in worth[m]:
            out.append((words + 1, -weight - worth[m][s], tuple(p for p, x in enumerate(f"{1 - mask:0{m}b}", 1) if x == "1")))
    return out, made


def all_segmentations(into: list[list[tuple[int, int]]], max_syl: int = 14) -> list[tuple[int, int, tuple]]:
    if len(into) - 1 > max_syl:
        raise ValueError(f"all chains of more than {max_syl} syllables are too many")
    return sorted(beam(into, None, "count")[0])


_INT = T.IntegerType()
_CHAIN = T.StructType([T.StructField("n_words", _INT), T.StructField("neg_weight", _INT), T.StructField("cuts", T.ArrayType(_INT))])
OUT = T.StructType([T.StructField("cands", T.ArrayType(_CHAIN)), T.StructField("n_edges", T.LongType()), T.StructField("n_made", T.LongType()), T.StructField("skipped", T.BooleanType())])


#: Bytes of lexicon keys that each Python worker may hold; a set of strings takes about ten times as much.
LIMIT = 64 << 20


def lexicon_bytes(lex: DataFrame) -> int:
    return lex.agg(F.sum(F.octet_length("key").cast("long"))).first()[0] or 0


def search(sents: DataFrame, lex: DataFrame, n: int | None = 20, prune_by: str = "weight", oov: str = "syllable", phrase_cut: bool = True, by: str = "lang", ids: tuple[str, ...] = ("lang", "doc_id", "sent_no"), limit: int | None = None, counters: bool = False) -> DataFrame:
    """sents with cands, and with counters also n_edges, n_made, skipped: the Arrow execution while the lexicon can be broadcast, else the lattice by a shuffled join, searched
    by the same kernel."""
    limit = LIMIT if limit is None else limit
    if lexicon_bytes(lex) <= limit:
        found = beam_arrow(sents, lex, n, prune_by, oov, phrase_cut, "word", None, by, limit)
    else:
        check(n, prune_by, "weight", oov)
        edges = lattice.lattice_edges(sents, lex, None, oov, phrase_cut, ids, (by,), 0)
        found = beam_edges(lattice.collect_edges(sents, edges, ids), n, prune_by)
    return found if counters else found.drop("n_edges", "n_made", "skipped")


def with_edges(sents: DataFrame, lex: DataFrame, oov: str = "syllable", phrase_cut: bool = True, by: str = "lang", ids: tuple[str, ...] = ("lang", "doc_id", "sent_no"), limit: int | None = None) -> DataFrame:
    """sents with `edges` (array of e, s, weight): the lexicon is broadcast while it can be, else joined."""
    edge = T.ArrayType(T.StructType([T.StructField(c, _INT) for c in ("e", "s", "weight")]))
    if lexicon_bytes(lex) > (LIMIT if limit is None else limit):
        return lattice.collect_edges(sents, lattice.lattice_edges(sents, lex, None, oov, phrase_cut, ids, (by,), 0), ids)
    shared, names = _shared(sents, lex, by), sents.columns

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        entries, longest = shared.value
        kind = pa.list_(pa.struct([(c, pa.int32()) for c in ("e", "s", "weight")]))
        for batch in batches:
            rows = zip(batch.column(by).to_pylist(), batch.column("syl").to_pylist(), batch.column("gaps").to_pylist(), strict=True)
            found = [[{"e": e, "s": s, "weight": w} for e, x in enumerate(edges_of(syl, gaps, entries.get(g, set()), longest, oov, phrase_cut)) for s, w in x] for g, syl, gaps in rows]
            yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in names), pa.array(found, kind)], names=[*names, "edges"])

    return sents.mapInArrow(run, T.StructType([*sents.schema.fields, T.StructField("edges", edge)]))


def _shared(sents: DataFrame, lex: DataFrame, by: str):
    """The broadcast keys of each group, and the longest entry of all groups, as in the lattice."""
    table = lex.select(by, "key").distinct().toArrow().to_pydict()
    entries: dict[str, set[str]] = {}
    for g, k in zip(table[by], table["key"], strict=True):
        entries.setdefault(g, set()).add(k)
    return sents.sparkSession.sparkContext.broadcast((entries, max((k.count(script.TSHEG) + 1 for ks in entries.values() for k in ks), default=1)))


def beam_edges(lat: DataFrame, n: int | None = 20, prune_by: str = "weight") -> DataFrame:
    """lat (syl, edges) searched by the Arrow kernel: its other columns, cands, n_edges, n_made, skipped (false)."""
    names = [c for c in lat.columns if c != "edges"]
    schema = T.StructType([*(lat.schema[c] for c in names), *OUT.fields])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = []
            for m, edges in zip(pc.list_value_length(batch.column("syl")).to_pylist(), batch.column("edges").to_pylist(), strict=True):
                into: list[list[tuple[int, int]]] = [[] for _ in range(m + 1)]
                for x in edges:
                    into[x["e"]].append((x["s"], x["weight"]))
                found.append((*beam(into, n, prune_by), len(edges)))
            yield _searched(batch, names, [x[0] for x in found], [x[2] for x in found], [x[1] for x in found], [False] * len(found))

    return lat.mapInArrow(run, schema)


def _searched(batch: pa.RecordBatch, names: list[str], chains: list, edges: list[int], made: list[int], skipped: list[bool]) -> pa.RecordBatch:
    cands = [[{"n_words": a, "neg_weight": b, "cuts": list(c)} for a, b, c in found] for found in chains]
    chain = pa.struct([("n_words", pa.int32()), ("neg_weight", pa.int32()), ("cuts", pa.list_(pa.int32()))])
    return pa.RecordBatch.from_arrays([*(batch.column(c) for c in names), pa.array(cands, pa.list_(chain)), pa.array(edges, pa.int64()), pa.array(made, pa.int64()), pa.array(skipped, pa.bool_())], names=[*names, "cands", "n_edges", "n_made", "skipped"])


def beam_arrow(sents: DataFrame, lex: DataFrame, n: int | None = 20, prune_by: str = "weight", oov: str = "syllable", phrase_cut: bool = True, expand: str = "word", max_syl: int | None = None, by: str = "lang", limit: int = LIMIT) -> DataFrame:
    """sents with cands, n_edges, n_made, skipped. The lexicon, of at most `limit` bytes (weighed), is collected once and broadcast; `search` goes another way beyond it.

    Sentences of more than max_syl syllables are skipped (empty cands, skipped true); None: none is.
    """
    check(n, prune_by, "weight", oov, expand)
    if (size := lexicon_bytes(lex)) > limit:
        raise ValueError(f"a lexicon of {size} bytes is too large to broadcast; use search()")
    shared = _shared(sents, lex, by)
    names, schema = sents.columns, T.StructType([*sents.schema.fields, *OUT.fields])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        entries, longest = shared.value
        for batch in batches:
            cands, edges, made, skipped = [], [], [], []
            for g, syl, gaps in zip(batch.column(by).to_pylist(), batch.column("syl").to_pylist(), batch.column("gaps").to_pylist(), strict=True):
                skip = max_syl is not None and len(syl) > max_syl
                found, into, k = [], [], 0
                if not skip:
                    own = entries.get(g, set())
                    into = edges_of(syl, gaps, own, longest, oov, phrase_cut)
                    found, k = beam(into, n, prune_by) if expand == "word" else beam_by_syllable(syl, gaps, own, longest, n, prune_by, phrase_cut)
                cands.append(found)
                edges.append(sum(map(len, into)))
                made.append(k)
                skipped.append(skip)
            yield _searched(batch, names, cands, edges, made, skipped)

    return sents.mapInArrow(run, schema)
