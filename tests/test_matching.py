import itertools
import random

import pytest
from pyspark.sql import functions as F

from segspark.functions.script import TSHEG
from segspark.operators import lattice, lexicon, matching

from .conftest import SF

IDS = ("lang", "doc_id", "sent_no")


def sents(spark, rows):
    return spark.createDataFrame([("x", i, 0, list(s), list(g) or [len(s)]) for i, (s, g) in enumerate(rows)], "lang string, doc_id int, sent_no int, syl array<string>, gaps array<int>")


def lex(spark, keys):
    keys = [TSHEG.join(k) for k in keys]
    return spark.createDataFrame([("x", k, k.count(TSHEG) + 1, 1) for k in keys], "lang string, key string, n_syl int, c long")


def lat(spark, rows, keys, **kw):
    s = sents(spark, rows)
    return lattice.collect_edges(s, lattice.lattice_edges(s, lex(spark, keys), **kw))


def test_weights(spark):
    df = spark.createDataFrame([(True, 1), (True, 2), (True, 3), (True, 4), (False, 1)], "k boolean, n int")
    assert [r[0] for r in df.select(lattice.span_weight(F.col("k"), F.col("n"))).collect()] == [1, 4, 9, 16, 0]


def test_three_readings(spark):
    """this | X Y | of | A B | C D | is, where XY, X, Y, AB, A, B, CD are entries."""
    syl = ["this", "X", "Y", "of", "A", "B", "C", "D", "is"]
    keys = [["this"], ["X", "Y"], ["X"], ["Y"], ["of"], ["A", "B"], ["A"], ["B"], ["C", "D"], ["is"]]
    row = matching.beam_fold(lat(spark, [(syl, [])], keys), None).first()
    known = {tuple(c["cuts"]): (c["n_words"], -c["neg_weight"]) for c in row["cands"]}
    assert known[1, 3, 4, 6, 8, 9] == (6, 15)
    assert known[1, 3, 4, 5, 6, 8, 9] == (7, 13) and known[1, 2, 3, 4, 6, 8, 9] == (7, 13)
    assert known[1, 2, 3, 4, 5, 6, 8, 9] == (8, 11)
    best = matching.beam_fold(lat(spark, [(syl, [])], keys)).select(matching.select_best(F.col("cands")).alias("b")).first()["b"]
    assert best["n_words"] == 6 and -best["neg_weight"] == 15


def test_pruning_can_lose_the_fewest_words(spark):
    syl = list("abcdefg")
    keys = [list("abcde"), list("abcd"), list("efg"), *([x] for x in syl)]
    rows = lat(spark, [(syl, [])], keys)
    pick = lambda n: matching.beam_fold(rows, n).select(matching.select_best(F.col("cands")).alias("b")).first()["b"]
    assert (pick(1)["n_words"], -pick(1)["neg_weight"]) == (3, 27)
    assert (pick(2)["n_words"], -pick(2)["neg_weight"]) == (2, 25)


def test_open_word_needs_room():
    entries = {"a", "b", "c", TSHEG.join("abc")}
    assert matching.beam_by_syllable(list("abc"), [3], entries, 3, 1)[0][0][2] != (3,)
    assert min(matching.beam_by_syllable(list("abc"), [3], entries, 3, 2)[0])[2] == (3,)


def test_special_cases(spark):
    rows = lat(spark, [([], []), (["a"], []), (["q", "r"], [])], [["a"]])
    got = {r["doc_id"]: r["cands"] for r in matching.beam_fold(rows).collect()}
    assert got[0] == [] and got[1][0]["cuts"] == [1] and got[2][0]["cuts"] == [1, 2]
    assert matching.beam([[]])[0] == []
    with pytest.raises(ValueError):
        matching.all_segmentations([[] for _ in range(20)])


def test_unconstrained_count():
    for m in range(1, 9):
        entries = {TSHEG.join("abcdefghi"[i:j]) for i in range(m) for j in range(i + 1, m + 1)}
        assert len(matching.all_segmentations(matching.edges_of(list("abcdefghi"[:m]), [], entries, m))) == 2 ** (m - 1)


def brute(syl, gaps, entries):
    out = []
    for inner in itertools.chain.from_iterable(itertools.combinations(range(1, len(syl)), k) for k in range(len(syl))):
        cuts = (*inner, len(syl))
        words = list(zip((0, *cuts), cuts, strict=False))
        if any(a < g < b for a, b in words for g in gaps):
            continue
        hit = [TSHEG.join(syl[a:b]) in entries for a, b in words]
        if all(h or b - a == 1 for h, (a, b) in zip(hit, words, strict=True)):
            out.append((len(cuts), -sum((b - a) ** 2 for h, (a, b) in zip(hit, words, strict=True) if h), cuts))
    return sorted(out)


def random_case(rng):
    syl = [rng.choice("abc") for _ in range(rng.randint(1, 9))]
    entries = {TSHEG.join(rng.choice("abc") for _ in range(rng.randint(1, 4))) for _ in range(12)}
    gaps = sorted({len(syl), *rng.sample(range(1, len(syl) + 1), rng.randint(0, 1))})
    return syl, gaps, entries


def test_strategies_agree_with_brute_force(spark):
    rng = random.Random(5)
    cases = [random_case(rng) for _ in range(30)]
    entries = set().union(*(c[2] for c in cases[:3]))
    rows, keys = [(s, g) for s, g, _ in cases], [k.split(TSHEG) for k in entries]
    want = [brute(s, g, entries) for s, g in rows]
    table = lat(spark, rows, keys)
    plain = lambda df: {r["doc_id"]: [(c["n_words"], c["neg_weight"], tuple(c["cuts"])) for c in r["cands"]] for r in df.collect()}
    every = plain(matching.beam_fold(table, None, "count"))
    assert [sorted(every[i]) for i in range(len(rows))] == want
    exact = plain(matching.beam_fold(table, 1, "count"))
    assert all(exact[i][0] == want[i][0] for i in range(len(rows)))
    for n, prune in ((1, "weight"), (3, "weight"), (3, "count")):
        a, b = plain(matching.beam_fold(table, n, prune)), plain(matching.beam_arrow(sents(spark, rows), lex(spark, keys), n, prune))
        assert a == b
    few = plain(matching.beam_iterate(table.where(F.size("syl") <= 4), 4, 3))
    assert few == {k: v for k, v in plain(matching.beam_fold(table.where(F.size("syl") <= 4), 3)).items() if v}
    amb = {r["doc_id"]: r for r in lattice.ambiguity(table).collect()}
    for i, w in enumerate(want):
        assert amb[i]["n_paths"] == len(w) and amb[i]["fewest"] == w[0][0] and amb[i]["n_fewest"] == sum(x[0] == w[0][0] for x in w)


def test_greedy(spark):
    rows = lat(spark, [(list("abc"), [])], [list("ab"), list("bc"), ["a"], ["c"]])
    assert matching.greedy_longest(rows).first()["cuts_greedy"] == [2, 3]
    assert matching.greedy_longest(rows, reverse=True).first()["cuts_greedy"] == [1, 3]


def test_gaps_and_spans(spark):
    rows = [(list("ab"), [1, 2])]
    assert matching.beam_fold(lat(spark, rows, [list("ab")])).first()["cands"][0]["cuts"] == [1, 2]
    assert matching.beam_fold(lat(spark, rows, [list("ab")], phrase_cut=False)).first()["cands"][0]["cuts"] == [2]
    wide = lattice.lattice_edges(sents(spark, [(list("qr"), [])]), lex(spark, [list("ab")]), oov="span")
    assert sorted((r["s"], r["e"], r["weight"]) for r in wide.collect()) == [(0, 1, 0), (0, 2, 0), (1, 2, 0)]
    with pytest.raises(ValueError):
        lattice.lattice_edges(sents(spark, rows), lex(spark, [["a"]]), oov="x")


def test_extensions_and_reports(spark):
    base = lex(spark, [["a"], list("bc"), list("def")])
    more = lexicon.extend_suffixes(base, spark.createDataFrame([("x", "s")], "lang string, suffix string"))
    assert {r["key"] for r in more.collect()} == {"a", TSHEG.join("bc"), TSHEG.join("def"), TSHEG.join("as"), TSHEG.join("bcs"), TSHEG.join("defs")}
    short = spark.createDataFrame([("x", TSHEG.join("def"), TSHEG.join("de")), ("x", "no", "n")], "lang string, key string, short string")
    assert {r["key"]: r["n_syl"] for r in lexicon.extend_variants(base, short).collect()}[TSHEG.join("de")] == 2
    gold = spark.createDataFrame([("x", ["ab", "c"], list("abc"), [2, 3]), ("x", ["a", "b", "c"], list("abc"), [1, 2, 3])], "lang string, words array<string>, syl array<string>, cuts array<int>")
    found = {r["key"]: (r["n_ways"], r["c"]) for r in lexicon.annotation_conflicts(gold).collect()}
    assert found[TSHEG.join("ab")] == (2, 2)


def test_beam_on_long_sentences():
    """Against chains that copy their cuts, and on a sentence of 7,000 syllables."""

    def copied(into, n, prune_by):
        cells = [[(0, 0, ())]]
        for e in range(1, len(into)):
            cells.append(sorted((a - w, b + 1, (*c, e)) if prune_by == "weight" else (a + 1, b - w, (*c, e)) for s, w in into[e] for a, b, c in cells[s])[:n])
        return [(b, a, c) if prune_by == "weight" else (a, b, c) for a, b, c in cells[-1]]

    draw = random.Random(3)
    for size in (1, 2, 7, 40, 90):
        into = [[]] + [[(s, (e - s) ** 2) for s in range(max(0, e - 4), e) if s == e - 1 or draw.random() < 0.6] for e in range(1, size + 1)]
        for prune_by in ("weight", "count"):
            assert matching.beam(into, 20, prune_by)[0] == copied(into, 20, prune_by)
    long = [[]] + [[(s, (e - s) ** 2) for s in range(max(0, e - 4), e)] for e in range(1, 7001)]
    assert matching.beam(long)[0][0][:2] == (1750, -28000)


def test_no_test_sentence_is_skipped(spark):
    from segspark.plans import corpus as C
    from segspark.plans.workloads import QUERIES

    gold = C.test(spark, SF)
    assert gold.where("size(syl) > 80").count() > 0
    assert C.cands(spark, SF).where("skipped OR size(cands) = 0").count() == 0
    assert QUERIES["acc_total"](spark, SF).selectExpr("max(n_gold)").first()[0] == gold.selectExpr("sum(size(cuts))").first()[0]
