import math

import pytest

import __spark_entry__ as entry
from segspark.plans import ORACLES, QUERIES

from .conftest import SF, same

@pytest.mark.parametrize("name", sorted(ORACLES))
def test_against_duckdb(spark, duck, name):
    same(QUERIES[name](spark, SF), duck.sql(ORACLES[name]))


@pytest.mark.parametrize("name", sorted(set(QUERIES) - set(ORACLES)))
def test_runs(spark, name):
    assert QUERIES[name](spark, SF).count() > 0


def test_entry(spark):
    assert entry.entry(spark).count() > 0
    assert set(entry.oracle_sql()) <= set(entry.queries())


def test_stage_order(spark):
    got = {(r["arm"], r["lang"]): r["n_correct"] for r in QUERIES["stage_compare"](spark, SF).collect()}
    langs = {lang for _, lang in got}
    for lang in langs:
        gold, ceiling = got["B4_gold", lang], got["B5_pool_ceiling", lang]
        assert gold >= ceiling >= max(got[a, lang] for a in ("B1_matching", "B2_matching_mle", "B3_matching_katz", "B8_matching_unigram", "B9_matching_add_one"))
        assert got["B1_matching", lang] >= got["B6_syllables", lang]


def _model(spark):
    """The staged Katz model as plain dictionaries."""
    from segspark.plans import corpus as C

    m = C.staged_model(spark, SF)
    seen = {(r["lang"], r["h"], r["w"]): r["p"] for r in m.bigram.collect()}
    back = {(r["lang"], r["h"]): r["backoff"] for r in m.history.collect()}
    uni = {(r["lang"], r["w"]): r["p"] for r in m.unigram.collect()}
    unk = {r["lang"]: r["p_unk"] for r in m.unigram.collect()}

    def log(lang, h, w):
        p = seen.get((lang, h, w))
        p = back.get((lang, h), 1.0) * uni.get((lang, w), unk[lang]) if p is None else p
        return math.log(p) if p > 0 else -1e6

    return log


def test_fused_search_against_all_chains(spark):
    """The joint search finds a most probable chain of all there are, on sentences short enough to list them; and no chosen chain of the system beats it anywhere."""
    from segspark.operators import matching, rerank
    from segspark.plans import corpus as C

    log = _model(spark)

    def value(lang, syl, cuts):
        words = ["<s>", *("".join(syl[a:b]) for a, b in zip((0, *cuts), cuts)), "</s>"]
        return sum(log(lang, h, w) for h, w in zip(words, words[1:]))

    rows = C.cands(spark, SF).drop("cuts")
    done = {(r["lang"], r["doc_id"], r["sent_no"]): r for r in rerank.fused_viterbi(rows, C.lex(spark, SF), C.staged_model(spark, SF)).collect()}
    listed = matching.beam_arrow(C.test(spark, SF).where("size(syl) <= 11"), C.lex(spark, SF), None).collect()
    assert len(listed) > 100
    for r in listed:
        best = max(value(r["lang"], r["syl"], c["cuts"]) for c in r["cands"])
        assert value(r["lang"], r["syl"], done[r["lang"], r["doc_id"], r["sent_no"]]["cuts_fused"]) == pytest.approx(best)
    for r in done.values():
        assert value(r["lang"], r["syl"], r["cuts_fused"]) >= max(value(r["lang"], r["syl"], c["cuts"]) for c in r["cands"]) - 1e-9


def test_beam_sweep_by_syllable(spark):
    got = {int(r["n"]): r for r in QUERIES["beam_sweep_by_syllable"](spark, SF).collect()}
    word = {int(r["n"]): r for r in QUERIES["beam_sweep"](spark, SF).collect()}
    for a, b in zip(sorted(got), sorted(got)[1:]):
        assert got[a]["n_made"] < got[b]["n_made"] and got[a]["n_ceiling"] <= got[b]["n_ceiling"] and got[a]["n_fewest"] <= got[b]["n_fewest"]
    assert {r["n_sents"] for r in got.values()} == {r["n_sents"] for r in word.values()} and got[1]["n_fewest"] < got[50]["n_fewest"] <= got[50]["n_sents"]


def test_long_sentence(spark):
    """One sentence of 11,000 syllables goes through the whole system, and no word of it is lost."""
    from segspark.functions import script
    from segspark.plans import corpus as C
    from segspark.plans.pipeline import Options, segment

    rows = C.test(spark, SF).where("lang = 'en'").select("syl").collect()
    syl = [x for r in rows for x in r["syl"]]
    syl = (syl * (11_000 // len(syl) + 1))[:11_000]
    text = spark.createDataFrame([("en", "long", script.TSHEG.join(syl) + script.SHAD)], "lang string, doc_id string, text string")
    done = segment(text, C.lex(spark, SF), C.staged_model(spark, SF), Options()).collect()
    assert len(done) == 1 and script.TSHEG.join(done[0]["words"]).split(script.TSHEG) == syl


def test_shuffled_lattice_when_the_lexicon_is_large(spark):
    from segspark.operators import matching
    from segspark.plans import corpus as C

    rows, lex = C.test(spark, SF).where("size(syl) <= 40"), C.lex(spark, SF)
    keys = ("lang", "doc_id", "sent_no", "cands")
    near, far = (sorted(matching.search(rows, lex, 5, limit=limit).select(*keys).collect()) for limit in (1 << 20, 10))
    assert near == far


def test_marks(spark):
    got = {r["variant"]: r for r in QUERIES["mark_ablation"](spark, SF).collect()}
    assert got["breaking"]["n_correct"] == got["breaking"]["n_gold"] == got["non_breaking_folded"]["n_correct"]
    assert got["non_breaking"]["n_correct"] == 0
    assert all(r["correct"] and r["n_paths"] == 1 for r in QUERIES["part_names_segment"](spark, SF).collect())


def test_plan_shapes(spark):
    """The Arrow search shuffles nothing; the lattice broadcasts its lexicon."""
    from segspark.operators import lattice, matching
    from segspark.plans import corpus as C

    plan = lambda df: df._jdf.queryExecution().executedPlan().toString()
    assert "Exchange" not in plan(matching.beam_arrow(C.test(spark, SF), C.lex(spark, SF)))
    edges = plan(lattice.lattice_edges(C.test(spark, SF), C.lex(spark, SF)))
    assert "BroadcastHashJoin" in edges and "SortMergeJoin" not in edges


def test_empty_tables(spark, tmp_path):
    from segspark.operators import evaluate, lexicon, matching, ngram
    from segspark.plans.pipeline import segment
    from segspark.sources import corpus

    docs = spark.createDataFrame([], "doc_id long, text string, lang string, source string, text2 string")
    gold = corpus.gold_sentences(docs)
    lex = lexicon.build_lexicon(gold)
    assert segment(docs, lex).count() == 0
    assert matching.beam_arrow(gold, lex).count() == 0
    assert ngram.katz_model(gold).bigram.count() == 0
    nulls = spark.createDataFrame([(1, None, "x"), (2, "", "x")], "doc_id long, text string, lang string")
    assert segment(nulls, lex).count() == 0
    assert evaluate.accuracy_report(spark.createDataFrame([], "n_correct long, n_gold long")).first()["accuracy"] is None


def test_io(spark, tmp_path):
    from segspark.plans import corpus as C
    from segspark.sources import corpus, model_io

    lex = C.lex(spark, SF)
    model_io.save_lexicon(lex, str(tmp_path / "lex"))
    assert spark.read.parquet(str(tmp_path / "lex")).count() == lex.count()
    (tmp_path / "list.txt").write_text("ka\nkha་ga\n\n")
    assert {(r["key"], r["n_syl"]) for r in corpus.read_lexicon(spark, str(tmp_path / "list.txt")).collect()} == {("ka", 1), ("kha་ga", 2)}
    model_io.save_bucketed(C.staged_model(spark, SF), "bigrams_bucketed", 4)
    assert spark.table("bigrams_bucketed").count() == C.staged_model(spark, SF).bigram.count()
    spark.sql("DROP TABLE bigrams_bucketed")


def test_range_join_of_a_long_sentence(spark, monkeypatch):
    """Nothing is broadcast, and a sentence of many gaps makes about as many pairs as it has crossings."""
    from segspark.plans import corpus as C

    m = 3_000
    rows = spark.createDataFrame([("en", 1, 0, ["a"] * m, list(range(1, m + 1)))], "lang string, doc_id long, sent_no int, syl array<string>, gaps array<int>")
    monkeypatch.setattr(C, "test", lambda *_: rows)
    got = QUERIES["op_join_range_gap"](spark, SF)
    assert got.first()["n"] == (m - 1) + 2 * (m - 2)
    plan = got._jdf.queryExecution().executedPlan().toString()
    assert "Broadcast" not in plan and "window" in plan


@pytest.mark.parametrize("name", ["op_udtf_segmentations", "op_udf_segment"])
def test_functions_with_a_lexicon_too_large_to_hold(spark, duck, monkeypatch, name):
    from segspark.functions import registered

    monkeypatch.setattr(registered, "LIMIT", 10, raising=False)
    monkeypatch.setattr(registered, "_entries", lambda lex, limit, f=registered._entries: f(lex, 10))
    same(QUERIES[name](spark, SF), duck.sql(ORACLES[name]))


def test_recursive_paths_beyond_the_row_limit(spark, duck):
    """Spark ends a recursion at a number of rows; the setting is what it was before."""
    limit, before = "spark.sql.cteRecursionRowLimit", spark.conf.get("spark.sql.cteRecursionRowLimit")
    spark.conf.set(limit, "50")
    try:
        same(QUERIES["op_recursive_paths"](spark, SF), duck.sql(ORACLES["op_recursive_paths"]))
        assert spark.conf.get(limit) == "50"
    finally:
        spark.conf.set(limit, before)


def test_suffix_ablation_with_a_lexicon_too_large_to_broadcast(spark, duck, monkeypatch):
    from segspark.operators import matching

    monkeypatch.setattr(matching, "LIMIT", 10)
    monkeypatch.setattr(matching, "beam_arrow", lambda *a, f=matching.beam_arrow, **k: f(*a, **{"limit": 10} | k))
    same(QUERIES["suffix_ablation"](spark, SF), duck.sql(ORACLES["suffix_ablation"]))


def test_fused_search_by_joins(spark):
    """A lexicon and a model too large to broadcast give the same paths."""
    from segspark.operators import rerank
    from segspark.plans import corpus as C

    rows = C.test(spark, SF).select("lang", "doc_id", "sent_no", "source", "syl", "gaps")
    near, far = (sorted(rerank.fused_viterbi(rows, C.lex(spark, SF), C.staged_model(spark, SF), limit=limit).collect()) for limit in (1 << 40, 0))
    assert near == far and len(near) > 100


def _calls(monkeypatch, module, name):
    made = []
    monkeypatch.setattr(module, name, lambda *a, f=getattr(module, name), **k: made.append(a) or f(*a, **k))
    return made


def test_sweeps_share_their_work(spark, monkeypatch):
    """No model of a sweep is built or re-ranked by itself, both orders come from one model, and searches that differ only in the choice are one."""
    from segspark.operators import matching, ngram, rerank
    from segspark.sources import staging

    monkeypatch.setattr(staging, "_done", {k: v for k, v in staging._done.items() if k[2] in ("gold", "train", "test", "lexicon", "cands", "bigrams", "unigrams", "edges")})
    models, reranked = _calls(monkeypatch, ngram, "katz_from_counts"), _calls(monkeypatch, rerank, "rerank")
    for name in ("k_sweep_accuracy", "corpus_sweep_accuracy", "discount_variants"):
        QUERIES[name](spark, SF)
    assert not models and not reranked
    orders, searches = _calls(monkeypatch, ngram, "katz_ngram"), _calls(monkeypatch, matching, "search")
    QUERIES["trigram_perplexity"](spark, SF)
    QUERIES["search_variants"](spark, SF)
    assert len(orders) == 1 and len(searches) == 4


def test_search_by_syllable_looks_each_piece_up_once():
    from segspark.operators import matching

    class Words(set):
        asked = 0

        def __contains__(self, x):
            Words.asked += 1
            return super().__contains__(x)

    syl = ["a", "b", "c"] * 200
    found, made = matching.beam_by_syllable(syl, [], Words(["a", "a་b", "b་c", "c"]), 3, 20)
    assert found and made > len(syl) and Words.asked <= 3 * len(syl)


def test_orders_cut_to_asked_histories(spark):
    from segspark.operators import evaluate, ngram
    from segspark.plans import corpus as C

    whole = {r["lang"]: r for r in evaluate.perplexity(ngram.ngram_logprob(C.test(spark, SF), ngram.katz_ngram(C.train(spark, SF), 3))).collect()}
    got = {r["lang"]: r for r in QUERIES["trigram_perplexity"](spark, SF).where("order = '3'").collect()}
    assert got.keys() == whole.keys() and all(got[k]["n_pairs"] == r["n_pairs"] and got[k]["perplexity"] == pytest.approx(r["perplexity"], rel=1e-5) for k, r in whole.items())


def test_parts_share_one_table(spark, monkeypatch):
    """All parts of the corpus are columns of one table: one look-up of the asked pairs for them, not one each."""
    from segspark.operators import ngram
    from segspark.sources import staging

    monkeypatch.setattr(staging, "_done", {k: v for k, v in staging._done.items() if k[2] in ("gold", "train", "test", "lexicon", "cands")})
    made = _calls(monkeypatch, ngram, "katz_variants")
    QUERIES["corpus_sweep_accuracy"](spark, SF)
    assert len(made) == 1


def test_many_models_choose_as_each_alone(spark):
    from pyspark.sql import functions as F

    from segspark.operators import ngram, rerank
    from segspark.plans import corpus as C

    rows, kinds = C.cands(spark, SF), ("mle", "katz", "unigram", "add_one")

    def probs_of(pairs):
        for i, kind in enumerate(kinds):
            pairs = ngram.katz_prob(pairs, C.staged_model(spark, SF, kind)).withColumnRenamed("p", f"q{i}")
        return pairs.select("lang", "h", "w", F.array(*[f"q{i}" for i in range(len(kinds))]).alias("ps"))

    arms = {f"{kind} {pool}": (i, pool) for i, kind in enumerate(kinds) for pool in ("beam", "min_count")}
    got = {(r["arm"], r["lang"], r["doc_id"], r["sent_no"]): r["pred"] for r in rerank.rerank_many(rows, probs_of, arms).collect()}
    for arm, (i, pool) in arms.items():
        want = {(arm, r["lang"], r["doc_id"], r["sent_no"]): r["cuts"] for r in rerank.rerank(rows, C.staged_model(spark, SF, kinds[i]), pool=pool).collect()}
        assert want == {k: v for k, v in got.items() if k[0] == arm} and len(want) > 100


def test_numbers_as_bytes():
    import numpy as np

    from segspark.operators import rerank

    values = [1, 2, 65535, 65536, 3, 1 << 20]
    sizes, back = rerank._numbers(rerank._bytes(np.array(values), np.array([3, 0, 2, 1])))
    assert back.tolist() == values and sizes.tolist() == [3, 0, 2, 1]


def test_models_share_the_counts_of_histories(spark, monkeypatch):
    """The models of all arms read one table of pairs with their histories' counts, and of the pairs only those that are asked for; both greedy walks take one pass."""
    from segspark.operators import lattice, ngram
    from segspark.plans import corpus as C
    from segspark.sources import staging

    monkeypatch.setattr(staging, "_done", {k: v for k, v in staging._done.items() if k[2] in ("gold", "train", "test", "lexicon", "cands", "edges")})
    models, walks = _calls(monkeypatch, ngram, "katz_prob"), _calls(monkeypatch, lattice, "collect_edges")
    QUERIES["stage_compare"](spark, SF)
    names = {k[2] for k in staging._done}
    assert len(models) == 4 and len(walks) == 1 and "bigrams-whole" in names and not {n for n in names if n.endswith("-bigram") and not n.startswith("unigram")}
    whole = C.whole_counts(spark, SF)
    for _, model in models:
        if model.kind != "unigram":
            assert 0 < model.bigram.count() < whole.count()
