"""Re-ranking of stage-1 candidates by sentence probability, the ceiling of any re-ranker, and a fused search."""

from __future__ import annotations

import math
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions import script
from ..sources.staging import cut
from . import matching, ngram

POOLS = ("beam", "min_count", "all")


def pooled(cands: DataFrame, pool: str = "beam") -> DataFrame:
    """cands cut to the pool: all survivors, or those tied at the fewest words. "all": cands must come from a search without a limit; where the search tells
    how many chains it pruned (n_pruned), a row that lost one is an error."""
    if pool not in POOLS:
        raise ValueError(f"pool must be of {POOLS}")
    if pool == "all" and "n_pruned" in cands.columns:
        return cands.withColumn("cands", F.when(F.col("n_pruned") > 0, F.raise_error(F.lit("pool 'all' needs a search with n=None")).cast(cands.schema["cands"].dataType)).otherwise(F.col("cands")))
    if pool != "min_count":
        return cands
    fewest = F.array_min(F.transform("cands", lambda c: c["n_words"]))
    return cands.withColumn("cands", F.filter("cands", lambda c: c["n_words"] == fewest))


#: Bits of a place in a sentence; three places make a code.
PLACE = 21


def codes_of(cuts: Column, end_token: bool = True) -> Column:
    """A number for each pair of neighbouring words: start of the first, its end, end of the second. The sentence's start and end stand as empty words."""
    places = F.concat(F.array(F.lit(0), F.lit(0)), cuts, F.array(F.element_at(cuts, -1)) if end_token else F.expr("cast(array() as array<int>)"))

    def each(t: Column) -> Column:
        long = lambda i: F.get(t, i).cast("long")
        return F.transform(F.sequence(F.lit(0), F.size(t) - 3), lambda i: long(i) * (1 << 2 * PLACE) + long(i + 1) * (1 << PLACE) + long(i + 2))

    return script.let(places, each)


def _worded(asked: DataFrame, ids: tuple[str, ...]) -> DataFrame:
    """ids, code, h, w: the two words that a code of the sentence's syllables stands for."""
    place = lambda n: F.shiftright("code", n * PLACE).bitwiseAND(F.lit((1 << PLACE) - 1)).cast("int")
    word = lambda s, e: F.array_join(F.slice("syl", s + 1, e - s), "")
    return asked.select(*ids, "code", F.when(place(1) == 0, F.lit(ngram.START)).otherwise(word(place(2), place(1))).alias("h"), F.when(place(0) == place(1), F.lit(ngram.END)).otherwise(word(place(1), place(0))).alias("w"))


def rerank(cands: DataFrame, model: ngram.Model | None, ids: tuple[str, ...] = ("lang", "doc_id", "sent_no"), pool: str = "beam", select_by: str = "count", end_token: bool = True, by: str = "lang") -> DataFrame:
    """ids, cuts, n_words, n_zero, logp: the most probable candidate; fewest zero factors first, ties in stage-1 order.

    Stage-1 order is that of select_by. model None: stage 1 alone. Candidate words are glued syllables, so the model's words meet them as
    plain strings. The chains of a sentence share nearly all pairs of words: a sentence asks for each pair once, and its chains are
    scored in one place from the answers.
    """
    rows = pooled(cands, pool).where(F.size("cands") > 0)
    ranked = F.array_sort(F.transform("cands", lambda c: matching._order(c, select_by)))
    if model is None:
        return rows.select(*ids, F.get(ranked, F.lit(0))["cuts"].alias("cuts")).select(*ids, "cuts", F.size("cuts").alias("n_words"), F.lit(0).cast("long").alias("n_zero"), F.lit(None).cast("double").alias("logp"))
    rows = rows.select(*ids, "syl", F.transform(ranked, lambda c: c["cuts"]).alias("chains"))
    asked = rows.select(*ids, "syl", F.explode(F.array_distinct(F.flatten(F.transform("chains", lambda c: codes_of(c, end_token))))).alias("code"))
    asked = _worded(asked, ids)
    probs = ngram.katz_prob(asked.select(*model.by, "h", "w").distinct(), model)
    told = asked.join(probs, [*model.by, "h", "w"]).groupBy(*ids).agg(F.collect_list(F.struct("code", "p")).alias("told"))
    out = T.StructType([*rows.select(*ids).schema.fields, *T.StructType.fromDDL("cuts array<int>, n_words int, n_zero long, logp double").fields])

    def best(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            cuts, zeros, sums = [], [], []
            for chains, pairs in zip(batch.column("chains").to_pylist(), batch.column("told").to_pylist(), strict=True):
                logs = {x["code"]: math.log(x["p"]) if x["p"] > 0 else None for x in pairs}
                found = None
                for rank, chain in enumerate(chains):
                    z, total, a, b = 0, 0.0, 0, 0
                    for c in (*chain, chain[-1]) if end_token else chain:
                        x = logs[a << 2 * PLACE | b << PLACE | c]
                        z, total = (z + 1, total) if x is None else (z, total + x)
                        a, b = b, c
                    this = (z, -round(total, 9), rank)
                    if found is None or this < found[0]:
                        found = (this, chain, z, total)
                cuts.append(found[1])
                zeros.append(found[2])
                sums.append(found[3])
            yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in ids), pa.array(cuts, pa.list_(pa.int32())), pa.array(map(len, cuts), pa.int32()), pa.array(zeros, pa.int64()), pa.array(sums, pa.float64())], names=[*ids, "cuts", "n_words", "n_zero", "logp"])

    return rows.select(*ids, "chains").join(told, list(ids)).mapInArrow(best, out)


def _spread(starts: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """The places of runs, one after the other: starts[i], starts[i] + 1, ... (sizes[i] of them)."""
    ends = np.cumsum(sizes)
    return np.repeat(starts - ends + sizes, sizes) + np.arange(ends[-1] if len(ends) else 0)


def _flat(column: pa.Array) -> tuple[np.ndarray, pa.Array]:
    """Sizes of a list column's rows, and their values one after the other."""
    return pc.fill_null(pc.list_value_length(column), 0).to_numpy(zero_copy_only=False).astype(np.int64), column.flatten()


def _bytes(values: np.ndarray, sizes: np.ndarray) -> pa.Array:
    """Numbers as one binary value a row, of two bytes each where all of the row fit, else of four (a first byte tells)."""
    out, at = [], 0
    for n in sizes.tolist():
        row = values[at : at + n]
        at += n
        out.append(b"2" + row.astype("<u2").tobytes() if not n or row.max() < 1 << 16 else b"4" + row.astype("<u4").tobytes())
    return pa.array(out, pa.binary())


def _numbers(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Sizes and numbers of _bytes."""
    rows = [np.frombuffer(x, "<u2" if x[:1] == b"2" else "<u4", offset=1) for x in column.to_pylist()]
    return np.array([len(x) for x in rows], np.int64), np.concatenate(rows).astype(np.int64)


def _asked(batch: pa.RecordBatch, names: list[str]) -> pa.RecordBatch:
    """names, sizes, cuts (chains in stage-1 order), paths (for each place of each chain the number of its pair in asked), asked (the sentence's distinct pairs h, w)."""
    held, chains = _flat(batch.column("cands"))
    sizes, cuts = _flat(chains.field("cuts"))
    cuts, starts = cuts.to_numpy(zero_copy_only=False).astype(np.int64), np.cumsum(sizes) - sizes
    words, weights, raw, order, at = chains.field("n_words").to_pylist(), chains.field("neg_weight").to_pylist(), cuts.astype(">i4").tobytes(), [], 0
    ends = (4 * (starts + sizes)).tolist()
    begins = (4 * starts).tolist()
    for n in held.tolist():  # chains of equally many words have cuts of one length, and big-endian bytes sort as the cuts do
        order += sorted(range(at, at + n), key=lambda i: (words[i], weights[i], raw[begins[i] : ends[i]]))
        at += n
    order = np.array(order, np.int64)
    cuts, sizes, row = cuts[_spread(starts[order], sizes[order])], sizes[order], np.repeat(np.arange(len(held)), held)
    starts = np.cumsum(sizes) - sizes
    # each chain with its last place once more, for the end of the sentence
    inside = _spread(np.zeros_like(sizes), sizes + 1)
    c = cuts[np.repeat(starts, sizes + 1) + np.minimum(inside, np.repeat(sizes - 1, sizes + 1))]
    b = np.where(inside > 0, np.roll(c, 1), 0)
    a = np.where(inside > 1, np.roll(c, 2), 0)
    code, at_row = a << 2 * PLACE | b << PLACE | c, np.repeat(row, sizes + 1)
    by_code = np.lexsort((code, at_row))
    new = np.ones(len(code), bool)
    new[1:] = (np.diff(code[by_code]) != 0) | (np.diff(at_row[by_code]) != 0)
    first = by_code[new]
    per_row = np.bincount(at_row[first], minlength=len(held))
    paths = np.empty(len(code), np.int64)
    paths[by_code] = np.cumsum(new) - 1
    paths -= (np.cumsum(per_row) - per_row)[at_row]
    n_syl, syl = _flat(batch.column("syl"))
    text, offsets = "".join(syl.to_pylist()), np.concatenate([[0], np.cumsum(pc.utf8_length(syl).to_numpy(zero_copy_only=False).astype(np.int64))])
    base = (np.cumsum(n_syl) - n_syl)[at_row[first]]
    a, b, c = a[first], b[first], c[first]
    x, y, z = offsets[base + a].tolist(), offsets[base + b].tolist(), offsets[base + c].tolist()
    h = [ngram.START if start else text[i:j] for start, i, j in zip((b == 0).tolist(), x, y, strict=True)]
    w = [ngram.END if end else text[j:k] for end, j, k in zip((b == c).tolist(), y, z, strict=True)]
    pairs = pa.StructArray.from_arrays([pa.array(h, pa.string()), pa.array(w, pa.string())], names=["h", "w"])
    asked = pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(per_row)]), pa.int32()), pairs)
    all_cuts = np.bincount(row, sizes, len(held)).astype(np.int64)
    return pa.RecordBatch.from_arrays([*(batch.column(x) for x in names), _bytes(sizes, held), _bytes(cuts, all_cuts), _bytes(paths, all_cuts + held), asked], names=[*names, "sizes", "cuts_of", "paths", "asked"])


#: Sums of logs that differ by less are compared again, one by one.
NEAR = 1e-6


def _chosen(batch: pa.RecordBatch, names: list[str], arms: dict[str, tuple[int, str]]) -> pa.RecordBatch:
    """names, arm, pred from what _asked made and the told probabilities (number of the pair, ps)."""
    held, sizes = _numbers(batch.column("sizes"))
    _, cuts = _numbers(batch.column("cuts_of"))
    _, paths = _numbers(batch.column("paths"))
    n_told, told = _flat(batch.column("told"))
    width, ps = _flat(told.field("ps"))
    base = np.cumsum(n_told) - n_told
    table = np.empty((len(told), int(width[0])))
    table[np.repeat(base, n_told) + told.field("pos").to_numpy(zero_copy_only=False)] = ps.to_numpy(zero_copy_only=False).reshape(table.shape)
    row = np.repeat(np.arange(len(held)), held)
    of_row, of_chain = np.cumsum(held) - held, np.cumsum(sizes + 1) - sizes - 1
    paths += np.repeat(base[row], sizes + 1)
    starts, fewest = np.cumsum(sizes) - sizes, np.minimum.reduceat(sizes, of_row)[row]
    scored: dict[int, tuple[np.ndarray, np.ndarray]] = {}
    labels, preds, lengths = [], [], []
    for label, (model, pool) in arms.items():
        p = table[:, model]
        if model not in scored:
            good = p > 0
            scored[model] = np.add.reduceat((~good)[paths].astype(np.int64), of_chain), np.add.reduceat(np.log(np.where(good, p, 1.0))[paths], of_chain)
        zeros, sums = scored[model]
        if pool == "min_count":
            zeros = np.where(sizes > fewest, np.iinfo(np.int64).max, zeros)
        sums = np.where(zeros == np.minimum.reduceat(zeros, of_row)[row], sums, -np.inf)
        near = np.flatnonzero(sums >= np.maximum.reduceat(sums, of_row)[row] - NEAR)
        found = np.empty(len(held), np.int64)
        found[row[near[::-1]]] = near[::-1]  # the first of each row
        several = np.flatnonzero(np.bincount(row[near], minlength=len(held)) > 1)
        lo, hi = np.searchsorted(row[near], several, "left").tolist(), np.searchsorted(row[near], several, "right").tolist()
        for r, i, j in zip(several.tolist(), lo, hi, strict=True):
            best = None
            for chain in near[i:j].tolist():
                total = 0.0
                for x in p[paths[of_chain[chain] : of_chain[chain] + sizes[chain] + 1]].tolist():
                    if x > 0:
                        total += math.log(x)
                this = (-round(total, 9), chain)
                if best is None or this < best:
                    best = this
            found[r] = best[1]
        labels += [label] * len(held)
        preds.append(cuts[_spread(starts[found], sizes[found])])
        lengths.append(sizes[found])
    index = pa.array(np.tile(np.arange(len(held)), len(arms)), pa.int32())
    pred = pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(np.concatenate(lengths))]), pa.int32()), pa.array(np.concatenate(preds), pa.int32()))
    return pa.RecordBatch.from_arrays([*(batch.column(c).take(index) for c in names), pa.array(labels, pa.string()), pred], names=[*names, "arm", "pred"])


def rerank_many(cands: DataFrame, probs_of: Callable[[DataFrame], DataFrame], arms: dict[str, tuple[int, str]], keep: tuple[str, ...] = (), ids: tuple[str, ...] = ("lang", "doc_id", "sent_no"), by: tuple[str, ...] = ("lang",)) -> DataFrame:
    """ids, keep, arm, pred: the choice of rerank() for each arm (number of its model, pool "beam" or "min_count"), with the pairs asked for once and all arms scored in one pass.
    probs_of takes the distinct pairs (by, h, w) and gives them ps, an array of the models' probabilities. Chains cross the shuffle as bytes and are scored a batch at a time."""
    if any(pool not in ("beam", "min_count") for _, pool in arms.values()):
        raise ValueError("pools: beam, min_count")
    names = list(dict.fromkeys([*ids, *keep]))
    rows = cands.where(F.size("cands") > 0).select(*dict.fromkeys([*names, "syl", "cands"]))
    kept = rows.select(*names).schema.fields

    def ask(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if batch.num_rows:
                yield _asked(batch, names)

    rows = cut(rows.mapInArrow(ask, T.StructType([*kept, *T.StructType.fromDDL("sizes binary, cuts_of binary, paths binary, asked array<struct<h:string,w:string>>").fields])))
    asked = rows.select(*ids, F.posexplode("asked").alias("pos", "x")).select(*ids, "pos", "x.h", "x.w")
    probs = probs_of(cut(asked.select(*by, "h", "w").distinct()))
    told = asked.join(probs, [*by, "h", "w"]).groupBy(*ids).agg(F.collect_list(F.struct("pos", "ps")).alias("told"))

    def best(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if batch.num_rows:
                yield _chosen(batch, names, arms)

    return rows.drop("asked").join(told, list(ids)).mapInArrow(best, T.StructType([*kept, *T.StructType.fromDDL("arm string, pred array<int>").fields]))


def pool_ceiling(cands: DataFrame, ids: tuple[str, ...] = ("lang", "doc_id", "sent_no")) -> DataFrame:
    """ids, hits: words right in the best candidate, chosen by looking at the gold cuts (column `cuts`)."""

    def spans(cuts: pa.Array, row: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Number of the row, start and stop of each word as one number; words of each chain."""
        sizes, ends = _flat(cuts)
        ends = ends.to_numpy(zero_copy_only=False).astype(np.int64)
        starts = np.roll(ends, 1)
        starts[(np.cumsum(sizes) - sizes)[sizes > 0]] = 0
        return np.repeat(row, sizes) << 2 * PLACE | starts << PLACE | ends, sizes

    def best(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            held, chains = _flat(batch.column("cands"))
            rows = np.arange(batch.num_rows)
            row = np.repeat(rows, held)
            right, _ = spans(batch.column("cuts"), rows)
            made, sizes = spans(chains.field("cuts"), row)
            hits = np.bincount(np.repeat(np.arange(len(sizes)), sizes), np.isin(made, right), len(sizes)).astype(np.int64)
            most = np.zeros(batch.num_rows, np.int64)
            np.maximum.at(most, row, hits)
            yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in ids), pa.array(most)], names=[*ids, "hits"])

    rows = cands.select(*dict.fromkeys([*ids, "cuts", "cands"]))
    return rows.mapInArrow(best, T.StructType([*rows.select(*ids).schema.fields, T.StructField("hits", T.LongType())]))


def _best_path(into: list[list[int]], cost: Callable[[int, int, int], float]) -> list[int]:
    """Places of word ends on the cheapest path. into: the starts of the edges that end at each place; cost(start, middle, end) of two neighbouring edges. A state is the last
    edge; ties go to fewer words, then to the cuts, held as a negated bit mask as in the beam."""
    size = len(into) - 1
    if size == 0:
        return []
    cells: list[dict[int, tuple[float, int, int]]] = [{0: (0.0, 0, 0)}]
    for e in range(1, size + 1):
        bit = 1 << (size - e)
        cells.append({s: min((c + cost(a, s, e), n + 1, m - bit) for a, (c, n, m) in cells[s].items()) for s in into[e] if cells[s]})
    mask = min((c + cost(a, size, size), n, m) for a, (c, n, m) in cells[size].items())[2]
    return [p for p, x in enumerate(f"{-mask:0{size}b}", 1) if x == "1"]


def _minus_log(p: float) -> float:
    return -math.log(p) if p > 0 else 1e6


def fused_viterbi(sents: DataFrame, lex: DataFrame, model: ngram.Model, by: str = "lang", limit: int = 500_000, ids: tuple[str, ...] = ("lang", "doc_id", "sent_no")) -> DataFrame:
    """sents with cuts_fused: the most probable path of the whole lattice, state = last word. Lexicon and model are broadcast up to `limit` rows each; beyond that the sentences
    ask for the pairs of their lattices by joins (ids must be a key of sents).

    Ties: fewer words, then cuts.
    """
    if max(lex.count(), model.bigram.count(), model.unigram.count()) > limit:
        return _fused_by_joins(sents, lex, model, by, ids)
    data: dict[str, list] = {}

    def of(g: str) -> list:
        return data.setdefault(g, [set(), {}, {}, {}, 0.0, 1])

    for r in lex.select(by, "key", "n_syl").toLocalIterator():
        of(r[0])[0].add(r[1])
        of(r[0])[5] = max(of(r[0])[5], r[2])
    for r in model.bigram.select(by, "h", "w", "p").toLocalIterator():
        of(r[0])[1][r[1], r[2]] = r[3]
    for r in model.history.select(by, "h", "backoff").toLocalIterator():
        of(r[0])[2][r[1]] = r[2]
    for r in model.unigram.select(by, "w", "p", "p_unk").toLocalIterator():
        of(r[0])[3][r[1]], of(r[0])[4] = r[2], r[3]
    shared = sents.sparkSession.sparkContext.broadcast(data)
    names, schema = sents.columns, T.StructType([*sents.schema.fields, T.StructField("cuts_fused", T.ArrayType(T.IntegerType()))])

    def best_path(syl: list[str], gaps: list[int], table: list) -> list[int]:
        entries, seen, back, uni, unk, longest = table

        def cost(a: int, b: int, c: int) -> float:
            h, w = ngram.START if b == 0 else "".join(syl[a:b]), ngram.END if b == c else "".join(syl[b:c])
            p = seen.get((h, w))
            return _minus_log(back.get(h, 1.0) * uni.get(w, unk) if p is None else p)

        return _best_path([[s for s, _ in x] for x in matching.edges_of(syl, gaps, entries, longest)], cost)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = zip(batch.column(by).to_pylist(), batch.column("syl").to_pylist(), batch.column("gaps").to_pylist(), strict=True)
            cuts = [best_path(syl, gaps, shared.value.get(g, [set(), {}, {}, {}, 0.0, 1])) for g, syl, gaps in rows]
            yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in names), pa.array(cuts, pa.list_(pa.int32()))], names=[*names, "cuts_fused"])

    return sents.mapInArrow(run, schema)


def _fused_by_joins(sents: DataFrame, lex: DataFrame, model: ngram.Model, by: str, ids: tuple[str, ...]) -> DataFrame:
    """The fused search with nothing of lexicon or model held in one place beyond what search() may broadcast: each lattice lists its pairs of neighbouring edges as codes, distinct
    pairs of words meet the model in joins, and the path is sought in one row from the answers."""
    lat = cut(matching.with_edges(sents.select(*dict.fromkeys([*ids, by, "syl", "gaps"])), lex, by=by, ids=ids))
    codes = T.StructType([*lat.select(*ids, "syl").schema.fields, T.StructField("codes", T.ArrayType(T.LongType()))])

    def pairs(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = []
            for m, edges in zip(pc.list_value_length(batch.column("syl")).to_pylist(), batch.column("edges").to_pylist(), strict=True):
                into: list[list[int]] = [[0], *([] for _ in range(m))]  # the empty word before the sentence ends at 0
                for x in edges:
                    into[x["e"]].append(x["s"])
                found.append([a << 2 * PLACE | x["s"] << PLACE | x["e"] for x in edges for a in into[x["s"]]] + [a << 2 * PLACE | m << PLACE | m for a in into[m] if m])
            yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in (*ids, "syl")), pa.array(found, pa.list_(pa.int64()))], names=[*ids, "syl", "codes"])

    asked = cut(_worded(lat.mapInArrow(pairs, codes).select(*ids, "syl", F.explode("codes").alias("code")), ids))
    probs = ngram.katz_prob(asked.select(*model.by, "h", "w").distinct(), model)
    told = asked.join(probs, [*model.by, "h", "w"]).groupBy(*ids).agg(F.collect_list(F.struct("code", "p")).alias("told"))
    out = T.StructType([*lat.select(*ids).schema.fields, T.StructField("cuts_fused", T.ArrayType(T.IntegerType()))])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            cuts = []
            for m, edges, pairs in zip(pc.list_value_length(batch.column("syl")).to_pylist(), batch.column("edges").to_pylist(), batch.column("told").to_pylist(), strict=True):
                into: list[list[int]] = [[] for _ in range(m + 1)]
                for x in edges:
                    into[x["e"]].append(x["s"])
                costs = {x["code"]: _minus_log(x["p"]) for x in pairs or ()}
                cuts.append(_best_path(into, lambda a, b, c, costs=costs: costs[a << 2 * PLACE | b << PLACE | c]))
            yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in ids), pa.array(cuts, pa.list_(pa.int32()))], names=[*ids, "cuts_fused"])

    return sents.join(lat.join(told, list(ids), "left").mapInArrow(run, out), list(ids)).select(*sents.columns, "cuts_fused")
