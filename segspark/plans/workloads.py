"""Experiments of the reference on the given tables, each with its DuckDB statement where SQL can state it."""

from __future__ import annotations

import functools
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import script
from ..operators import evaluate, lattice, lexicon, matching, ngram, rerank
from ..sources import corpus
from ..sources.staging import cut, stage
from . import corpus as C
from . import oracles as O

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}
IDS = list(C.IDS)


def query(sql: str | None = None):
    def add(f: Query) -> Query:
        QUERIES[f.__name__] = f
        if sql:
            ORACLES[f.__name__] = sql
        return f

    return add


def r6(c, name: str):
    return F.round(c, 6).alias(name)


# Lexicon and corpus resources.


@query(O.sql("SELECT lang, CAST(n_syl AS BIGINT) AS n_syl, count(*) AS n_words FROM lex GROUP BY lang, n_syl", "lex"))
def syllable_histogram(spark, sf):
    return lexicon.length_histogram(C.lex(spark, sf))


@query(O.sql("SELECT lang, count(*) AS entries, CAST(max(n_syl) AS BIGINT) AS longest, CAST(sum(c) AS BIGINT) AS tokens FROM lex GROUP BY lang", "lex"))
def lexicon_stats(spark, sf):
    return lexicon.lexicon_stats(C.lex(spark, sf))


@query(O.sql("SELECT source, lang, CAST(sum(len(words)) AS BIGINT) AS n_tokens, round(100.0 * sum(len(words)) / (SELECT sum(len(words)) FROM gold), 6) AS share FROM gold GROUP BY CUBE (source, lang)", "gold"))
def corpus_mix(spark, sf):
    rows = C.gold(spark, sf).groupBy("source", "lang").agg(F.sum(F.size("words")).alias("n"))
    total = rows.agg(F.sum("n").alias("total"))
    return rows.cube("source", "lang").agg(F.sum("n").alias("n_tokens")).crossJoin(F.broadcast(total)).select("source", "lang", "n_tokens", r6(F.lit(100.0) * F.col("n_tokens") / F.col("total"), "share"))


#: The reference's proportions of its seven domains, in percent.
SHARES = dict(zip([f"src{i}" for i in range(7)], (12, 2, 9, 72, 1, 2, 2), strict=True))
_MIX = f"""
WITH s(source, share) AS (VALUES {", ".join(f"('{k}', {v})" for k, v in SHARES.items())}),
d AS (SELECT doc_id, source, share, md5(coalesce(CAST(doc_id AS VARCHAR), '')) AS key, CAST(coalesce(length(text), 0) AS BIGINT) AS size FROM documents JOIN s USING (source)),
t AS (SELECT source, floor((SELECT min(n / w) FROM (SELECT sum(size) AS n, max(share) AS w FROM d GROUP BY source)) * max(share) + 1e-6) AS target FROM d GROUP BY source),
r AS (SELECT *, coalesce(sum(size) OVER (PARTITION BY source ORDER BY key, doc_id, size ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS start FROM d JOIN t USING (source))
SELECT source, count(*) AS n_docs, CAST(sum(size) AS BIGINT) AS n_chars FROM r WHERE start < target GROUP BY source"""


@query(_MIX)
def corpus_mix_resampled(spark, sf):
    """Seven sources cut to the reference's shares, measured in characters; the rest left out."""
    return corpus.mix_corpus(corpus.load(spark, sf, "documents"), SHARES).groupBy("source").agg(F.count("*").alias("n_docs"), F.sum(F.length("text")).alias("n_chars"))


_CONFLICT = f"""
SELECT lang, key, count(*) AS n_ways, CAST(sum(c) AS BIGINT) AS c FROM (
  SELECT lang, key, way, count(*) AS c FROM (
    SELECT lang, array_to_string(syl[a + 1:b], '{script.TSHEG}') AS key, array_to_string(list_transform(list_filter(cuts, lambda x: x > a AND x < b), lambda x: x - a), ',') AS way
    FROM (SELECT *, unnest(list_filter(e[i + 1:i + 4], lambda x: x - e[i] <= 4)) AS b, e[i] AS a FROM (SELECT *, unnest(range(1, len(e))) AS i FROM (SELECT *, list_concat([0], cuts) AS e FROM train))))
  GROUP BY lang, key, way) GROUP BY lang, key HAVING count(*) > 1"""


@query(O.sql(_CONFLICT, "train"))
def annotation_conflicts(spark, sf):
    return lexicon.annotation_conflicts(C.train(spark, sf))


@query(O.sql("SELECT source, lang, CAST(n_syl AS BIGINT) AS n_syl, count(*) AS n_tokens, CAST(count(*) FILTER (l.key IS NULL) AS BIGINT) AS n_unknown FROM testtok t LEFT JOIN (SELECT lang, key FROM lex) l USING (lang, key) GROUP BY source, lang, n_syl", "testtok", "lex"))
def oov_report(spark, sf):
    return lexicon.oov_report(C.test(spark, sf), C.lex(spark, sf), ("source", "lang"))


@query(O.sql("SELECT lang, count(*) AS n_tokens, count(l.key) AS n_known, round(100.0 * count(l.key) / count(*), 6) AS coverage FROM testtok t LEFT JOIN (SELECT lang, key FROM lex) l USING (lang, key) GROUP BY lang", "testtok", "lex"))
def lexicon_coverage(spark, sf):
    return evaluate.coverage(lexicon.oov_report(C.test(spark, sf), C.lex(spark, sf)), ("lang",))


# Lattice and matching.


@query(O.sql("SELECT lang, doc_id, sent_no, CAST(s AS INTEGER) AS s, CAST(e AS INTEGER) AS e, key, known, CAST(weight AS INTEGER) AS weight FROM edges", "edges"))
def lattice_edges(spark, sf):
    return C.edges(spark, sf)


@query(O.sql("SELECT lang, doc_id, sent_no, n_words, -neg_weight AS weight, array_to_string(cuts, ',') AS cuts FROM best", "best"))
def min_words(spark, sf):
    return C.exact(spark, sf).select(*IDS, "best.n_words", (-F.col("best.neg_weight")).alias("weight"), F.array_join(F.col("best.cuts").cast("array<string>"), ",").alias("cuts"))


def _bench_sents(spark, sf, most: int = 10) -> DataFrame:
    rows = corpus.gold_sentences(corpus.load(spark, sf, "benchmark").withColumn("lang", F.lit("any")), ("item_id", "lang"))
    return rows.withColumnRenamed("item_id", "doc_id").where(F.size("syl") <= most)


def _all_lex(spark, sf) -> DataFrame:
    """Entries of all languages as one lexicon."""
    return C.lex(spark, sf).groupBy("key", "n_syl").agg(F.sum("c").alias("c")).withColumn("lang", F.lit("any"))


def _bench_sql(select: str) -> str:
    items = O._gold("(SELECT item_id AS doc_id, 'any' AS lang, text FROM benchmark)", "doc_id, lang")
    return O.sql(select, "lex", recursive=True, alllex="SELECT 'any' AS lang, key, n_syl FROM lex GROUP BY key, n_syl", bshort=f"SELECT * FROM ({items}) WHERE len(syl) <= 10", bedges=O.edges("bshort", "alllex"), **O.paths("bshort", "bedges"))


@query(_bench_sql("SELECT doc_id, sent_no, n_edges, n_paths, CAST(fewest AS BIGINT) AS fewest, n_fewest FROM (SELECT doc_id, sent_no, count(*) AS n_paths, min(n_words) AS fewest, count(*) FILTER (n_words = m) AS n_fewest FROM (SELECT *, min(n_words) OVER (PARTITION BY doc_id, sent_no) AS m FROM full_paths) GROUP BY doc_id, sent_no) JOIN (SELECT doc_id, sent_no, count(*) AS n_edges FROM bedges GROUP BY doc_id, sent_no) USING (doc_id, sent_no)"))
def ambiguous_paths(spark, sf):
    sents = _bench_sents(spark, sf)
    lat = lattice.collect_edges(sents, lattice.lattice_edges(sents, _all_lex(spark, sf)))
    return lattice.ambiguity(lat).drop("lang").withColumn("n_paths", F.col("n_paths").cast("long")).withColumn("n_fewest", F.col("n_fewest").cast("long"))


@query(_bench_sql(f"SELECT doc_id, sent_no, n_words, -neg_weight AS weight, array_to_string(list_transform(range(1, len(cuts) + 1), lambda i: array_to_string(syl[(CASE WHEN i = 1 THEN 0 ELSE cuts[i - 1] END) + 1:cuts[i]], '{script.TSHEG}')), ' ') AS reading FROM (SELECT p.* EXCLUDE (lang), t.syl FROM full_paths p JOIN bshort t USING (doc_id, sent_no))"))
def all_readings(spark, sf):
    """Every chain of the benchmark's short sentences, by the fold without a limit."""
    sents = _bench_sents(spark, sf)
    lat = matching.beam_fold(lattice.collect_edges(sents, lattice.lattice_edges(sents, _all_lex(spark, sf))), None, "count")
    return lat.select("doc_id", "sent_no", "syl", F.explode("cands").alias("c")).select("doc_id", "sent_no", "c.n_words", (-F.col("c.neg_weight")).alias("weight"), script.render(F.col("syl"), F.col("c.cuts")).alias("reading"))


def _part_sents(spark, sf, glue: str = "word") -> DataFrame:
    """Distinct part names as sentences: two words, no gap."""
    names = corpus.load(spark, sf, "part").select(F.col("p_name").alias("text")).distinct()
    rows = names.select(F.lit("part").alias("lang"), F.xxhash64("text").alias("doc_id"), "text")
    return corpus.gold_sentences(rows, ("lang", "doc_id", "text"))


_PNAMES = {
    "psent": O._gold("(SELECT DISTINCT 'part' AS lang, p_name AS doc_id, p_name AS text FROM part)", "lang, doc_id"),
    "plex": f"SELECT DISTINCT 'part' AS lang, array_to_string(p, '{script.TSHEG}') AS key, len(p) AS n_syl FROM (SELECT unnest(parts) AS p FROM psent)",
    "pedges": f"SELECT * FROM ({O.edges('psent', 'plex')}) WHERE known",
}


@query(O.sql("SELECT s.doc_id AS name, p.n_words, p.cuts = s.cuts AS correct, n_paths FROM best p JOIN psent s USING (lang, doc_id, sent_no) JOIN (SELECT doc_id, count(*) AS n_paths FROM full_paths GROUP BY doc_id) USING (doc_id)", recursive=True, **_PNAMES, **O.paths("psent", "pedges")))
def part_names_segment(spark, sf):
    """Closed lexicon: every name's words are entries, so accuracy must be 100 %."""
    sents = _part_sents(spark, sf)
    lat = lattice.collect_edges(sents, lattice.lattice_edges(sents, lexicon.build_lexicon(sents)).where("known"))
    best = matching.beam_fold(lat, 1, "count").withColumn("best", matching.select_best(F.col("cands")))
    amb = lattice.ambiguity(lat)
    return best.join(amb, IDS).select(F.col("text").alias("name"), "best.n_words", (F.col("best.cuts") == F.col("cuts")).alias("correct"), F.col("n_paths").cast("long").alias("n_paths"))


_MARKS = " UNION ALL ".join(
    f"SELECT '{v}' AS variant, count(*) AS n_sents, CAST(sum({n}) AS BIGINT) AS n_syl, CAST(sum(len(words)) AS BIGINT) AS n_gold, CAST(sum({h}) AS BIGINT) AS n_correct FROM psent"
    for v, n, h in (("breaking", "len(syl)", "len(words)"), ("non_breaking", "1", "0"), ("non_breaking_folded", "len(syl)", "len(words)"))
)


def _syllables(profile: script.ScriptProfile, phrase):
    return script.split_syllables(phrase, profile)


@query(O.sql(_MARKS, **{"psent": _PNAMES["psent"]}))
def mark_ablation(spark, sf):
    """Part names in script text with either syllable mark, with and without folding; a piece that isn't split can't match a word of it."""
    gold = _part_sents(spark, sf)
    lex = lexicon.build_lexicon(gold)
    out = None
    for variant, mark, profile in (("breaking", script.TSHEG, script.TIBETAN), ("non_breaking", script.TSHEG_NB, script.TIBETAN), ("non_breaking_folded", script.TSHEG_NB, script.FOLDED)):
        text = gold.select("lang", "doc_id", F.col("cuts").alias("gold"), script.encode(F.col("syl"), F.col("gaps"), mark=mark).alias("text"))
        split = functools.partial(_syllables, profile)
        phrases = F.transform(script.split_phrases(F.regexp_replace("text", script.SHAD, "")), lambda p: split(p))  # noqa: B023
        sents = text.select("lang", "doc_id", F.lit(0).alias("sent_no"), "gold", F.flatten(phrases).alias("syl"), script.running(F.transform(phrases, lambda s: F.size(s))).alias("gaps"))
        lat = matching.beam_fold(lattice.collect_edges(sents, lattice.lattice_edges(sents, lex)), 1, "count").withColumn("cuts", matching.select_best(F.col("cands"))["cuts"])
        hits = F.when(F.size("syl") == F.element_at("gold", -1), evaluate.token_hits(F.col("gold"), F.col("cuts"))).otherwise(0)
        row = lat.agg(F.count("*").alias("n_sents"), F.sum(F.size("syl")).alias("n_syl"), F.sum(F.size("gold")).alias("n_gold"), F.sum(hits).cast("long").alias("n_correct")).select(F.lit(variant).alias("variant"), "*")
        out = row if out is None else out.unionByName(row)
    return out


# Accuracy.


_HITS = "len(list_intersect(list_transform(range(1, len({g}) + 1), lambda i: (CASE WHEN i = 1 THEN 0 ELSE {g}[i - 1] END) * 1048576 + {g}[i]), list_transform(range(1, len({p}) + 1), lambda i: (CASE WHEN i = 1 THEN 0 ELSE {p}[i - 1] END) * 1048576 + {p}[i])))"


def _hits(found: str, sents: str = "test") -> str:
    """Of each sentence: words right, of the gold, made, ends right, and whether all is right."""
    return f"SELECT t.source, t.lang, {_HITS.format(g='t.cuts', p='b.cuts')} AS n_correct, len(t.cuts) AS n_gold, len(b.cuts) AS n_pred, len(list_intersect(t.cuts, b.cuts)) AS n_bound, CAST(t.cuts = b.cuts AS BIGINT) AS exact FROM (SELECT *{'' if sents == 'test' else ", '' AS source"} FROM {sents}) t JOIN ({found}) b USING (lang, doc_id, sent_no)"


def _share(name: str, part: str, whole: str) -> str:
    return f"round(100.0 * sum({part}) / sum({whole}), 6) AS {name}"


def _accuracy(hits: str, by: str = "lang", more: str = "") -> str:
    return f"SELECT {more}{by}, CAST(sum(n_correct) AS BIGINT) AS n_correct, CAST(sum(n_gold) AS BIGINT) AS n_gold, {_share('accuracy', 'n_correct', 'n_gold')} FROM {hits} GROUP BY {by}"


def _exact_counts(spark, sf) -> DataFrame:
    return evaluate.counted(C.exact(spark, sf).select("source", "lang", F.col("cuts").alias("gold"), F.col("best.cuts").alias("cuts")), "source", "lang")


@query(O.sql(_accuracy("hits", "source"), "test", "best", hits=_hits("FROM best")))
def acc_by_source_exact(spark, sf):
    """Exact fewest words."""
    return evaluate.accuracy_report(_exact_counts(spark, sf), ("source",))


@query(O.sql(f"SELECT lang, CAST(sum(n_correct) AS BIGINT) AS n_correct, CAST(sum(n_gold) AS BIGINT) AS n_gold, {_share('accuracy', 'n_correct', 'n_gold')} FROM hits GROUP BY ROLLUP (lang)", "test", "best", hits=_hits("FROM best")))
def acc_total_exact(spark, sf):
    return evaluate.accuracy_report(_exact_counts(spark, sf), ("lang",), total=True)


@query(O.sql("SELECT round(avg(100.0 * c / g), 6) AS macro_accuracy FROM (SELECT sum(n_correct) AS c, sum(n_gold) AS g FROM hits GROUP BY source)", "test", "best", hits=_hits("FROM best")))
def acc_macro_exact(spark, sf):
    return evaluate.macro_accuracy(evaluate.accuracy_report(_exact_counts(spark, sf), ("source",)))


def _system(spark, sf, model: ngram.Model | None) -> DataFrame:
    """Gold and chosen cuts of all test sentences."""
    rows = C.cands(spark, sf)
    chosen = rerank.rerank(rows, model).select(*IDS, F.col("cuts").alias("pred"))
    return rows.select(*IDS, "source", F.col("cuts").alias("gold"), "syl", "gaps").join(chosen, IDS).withColumnRenamed("pred", "cuts")


def _katz_counts(spark, sf) -> DataFrame:
    return stage(spark, sf, "katz-counts", lambda: evaluate.counted(_system(spark, sf, C.staged_model(spark, sf)), "lang", "source"))


@query(O.sql(_accuracy("hits", "source"), "katz", hits=_hits("FROM katz")))
def acc_by_source(spark, sf):
    """The system (matching, then Katz): words right of each source."""
    return evaluate.accuracy_report(_katz_counts(spark, sf), ("source",))


@query(O.sql(f"SELECT lang, CAST(sum(n_correct) AS BIGINT) AS n_correct, CAST(sum(n_gold) AS BIGINT) AS n_gold, {_share('accuracy', 'n_correct', 'n_gold')} FROM hits GROUP BY ROLLUP (lang)", "katz", hits=_hits("FROM katz")))
def acc_total(spark, sf):
    return evaluate.accuracy_report(_katz_counts(spark, sf), ("lang",), total=True)


_FULL = f"""SELECT lang, count(*) AS n_sents, CAST(sum(n_correct) AS BIGINT) AS n_correct, CAST(sum(n_gold) AS BIGINT) AS n_gold, CAST(sum(n_pred) AS BIGINT) AS n_pred, {_share('recall', 'n_correct', 'n_gold')},
  {_share('precision', 'n_correct', 'n_pred')}, round(100.0 * 2 * sum(n_correct) / (sum(n_gold) + sum(n_pred)), 6) AS f1, {_share('boundary_recall', 'n_bound', 'n_gold')}, {_share('boundary_precision', 'n_bound', 'n_pred')},
  round(100.0 * sum(exact) / count(*), 6) AS exact_match FROM hits GROUP BY lang"""


@query(O.sql(_FULL, "katz", hits=_hits("FROM katz")))
def acc_full_report(spark, sf):
    return evaluate.full_report(_katz_counts(spark, sf), ("lang",))


ARMS = (("B1_matching", None), ("B2_matching_mle", "mle"), ("B3_matching_katz", "katz"), ("B8_matching_unigram", "unigram"), ("B9_matching_add_one", "add_one"))


def _stages_sql() -> str:
    parts = {"b1": O.picked("cands"), **O.chosen("low", "cands", "katz", pool="min_count")}
    for arm, kind in ARMS[1:]:
        if kind != "katz":
            parts |= O.chosen(kind, "cands", kind)
    # greedy: the longest edge from where the last one ended, from the left or to the right end
    for name, at, to, best, end in (("left", "s", "e", "max", "0"), ("right", "e", "s", "min", "CAST(len(syl) AS BIGINT)")):
        parts[f"{name}_edge"] = f"SELECT lang, doc_id, sent_no, {at} AS pos, {best}({to}) AS nxt FROM edges GROUP BY lang, doc_id, sent_no, {at}"
        parts[f"{name}_walk"] = f"SELECT lang, doc_id, sent_no, CAST({end} AS BIGINT) AS pos, CAST([] AS INTEGER[]) AS cuts FROM test UNION ALL SELECT lang, doc_id, sent_no, nxt, {'list_append(cuts, CAST(nxt AS INTEGER))' if name == 'left' else 'list_prepend(CAST(pos AS INTEGER), cuts)'} FROM {name}_walk JOIN {name}_edge USING (lang, doc_id, sent_no, pos)"
        parts[f"{name}_done"] = f"SELECT w.* FROM {name}_walk w JOIN test t USING (lang, doc_id, sent_no) WHERE pos = {'len(t.syl)' if name == 'left' else '0'}"
    arms = {"B1_matching": "b1", "B2_matching_mle": "mle", "B3_matching_katz": "katz", "B8_matching_unigram": "unigram", "B9_matching_add_one": "add_one", "B3_katz_min_count_pool": "low", "B7_greedy_left": "left_done", "B7b_greedy_right": "right_done"}
    rows = [f"SELECT '{arm}' AS arm, lang, n_correct, n_gold, n_pred FROM ({_hits(f'FROM {t}')})" for arm, t in arms.items()]
    rows.append("SELECT 'B4_gold', lang, len(cuts), len(cuts), len(cuts) FROM test")
    rows.append(f"SELECT 'B5_pool_ceiling', lang, max(n_correct), max(n_gold), NULL FROM (SELECT doc_id, sent_no, t.lang, {_HITS.format(g='t.cuts', p='b.cuts')} AS n_correct, len(t.cuts) AS n_gold FROM test t JOIN cands b USING (lang, doc_id, sent_no)) GROUP BY doc_id, sent_no, lang")
    rows.append(f"SELECT 'B6_syllables', lang, n_correct, n_gold, n_pred FROM ({_hits('SELECT lang, doc_id, sent_no, CAST(range(1, len(syl) + 1) AS INTEGER[]) AS cuts FROM test')})")
    return O.sql(f"SELECT arm, lang, CAST(sum(n_correct) AS BIGINT) AS n_correct, CAST(sum(n_gold) AS BIGINT) AS n_gold, CAST(sum(n_pred) AS BIGINT) AS words, {_share('accuracy', 'n_correct', 'n_gold')} FROM ({' UNION ALL '.join(rows)}) GROUP BY arm, lang", "katz", "bi", "hist", heavy=True, **parts)


@query(_stages_sql())
def stage_compare(spark, sf):
    """Words right of every stage and baseline, by language; `words` are the words it made."""
    rows = C.cands(spark, sf)
    gold = F.col("gold")
    base = rows.select(*IDS, "syl", "gaps", F.col("cuts").alias("gold"))
    parts = []

    def add(arm: str, df: DataFrame) -> None:
        parts.append(df.groupBy("lang").agg(F.sum("hits").cast("long").alias("n_correct"), F.sum(F.size("gold")).alias("n_gold"), F.sum("n").cast("long").alias("words")).select(F.lit(arm).alias("arm"), "*"))

    arms = {arm: (i, "beam") for i, (arm, _) in enumerate(ARMS[1:])} | {"B3_katz_min_count_pool": (1, "min_count")}
    add(ARMS[0][0], base.join(rerank.rerank(rows, None).select(*IDS, "cuts"), IDS).select("lang", "gold", evaluate.token_hits(gold, F.col("cuts")).alias("hits"), F.size("cuts").alias("n")))

    def probs_of(pairs: DataFrame) -> DataFrame:
        out, asked = pairs, cut(C.whole_counts(spark, sf).join(pairs, ["lang", "h", "w"], "left_semi"))  # all models read the counts of these pairs
        for i, (_, kind) in enumerate(ARMS[1:]):
            out = ngram.katz_prob(out, C.staged_model(spark, sf, kind, asked=asked)).withColumnRenamed("p", f"q{i}")
        return out.select("lang", "h", "w", F.array(*[f"q{i}" for i in range(len(ARMS) - 1)]).alias("ps"))

    chosen = stage(spark, sf, "stage-compare", lambda: rerank.rerank_many(rows, probs_of, arms, ("cuts",)).select("arm", "lang", F.col("cuts").alias("gold"), evaluate.token_hits(F.col("cuts"), F.col("pred")).alias("hits"), F.size("pred").alias("n")))
    for arm in arms:
        add(arm, chosen.where(F.col("arm") == arm))
    add("B4_gold", base.select("lang", "gold", F.size("gold").alias("hits"), F.size("gold").alias("n")))
    add("B5_pool_ceiling", base.join(rerank.pool_ceiling(rows), IDS).select("lang", "gold", "hits", F.lit(None).cast("long").alias("n")))
    units = F.sequence(F.lit(1), F.size("syl"))
    add("B6_syllables", base.select("lang", "gold", evaluate.token_hits(gold, units).alias("hits"), F.size("syl").alias("n")))
    lat = lattice.collect_edges(base, C.edges(spark, sf)).select("lang", "gold", "syl", "edges")
    both = matching.greedy_longest(matching.greedy_longest(lat).withColumnRenamed("cuts_greedy", "left"), True)
    both = stage(spark, sf, "greedy", lambda: both.select("lang", "gold", "left", F.col("cuts_greedy").alias("right")))
    for arm, side in (("B7_greedy_left", "left"), ("B7b_greedy_right", "right")):
        add(arm, both.select("lang", "gold", evaluate.token_hits(gold, F.col(side)).alias("hits"), F.size(side).alias("n")))
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out.withColumn("accuracy", evaluate.percent(F.col("n_correct"), F.col("n_gold")))


#: Listing all chains grows exponentially: its pool is for sentences up to so many syllables.
LISTED = 10
_LISTED = {"listed": f"SELECT * FROM test WHERE len(syl) <= {LISTED}", "ledges": "SELECT * FROM edges SEMI JOIN listed USING (lang, doc_id, sent_no)", **O.beam("every", "listed", "ledges", None), **O.pairs_of("every", "listed"), **O.chosen("all_pool", "every"), **O.chosen("low_pool", "every", pool="min_count"), "listed_beam": "SELECT * FROM katz SEMI JOIN listed USING (lang, doc_id, sent_no)"}


@query(O.sql(" UNION ALL ".join(_accuracy(f"({_hits(f'FROM {t}')})", more=f"'{k}' AS pool, ") for k, t in (("beam", "listed_beam"), ("min_count", "low_pool"), ("all", "all_pool"))), "katz", heavy=True, **_LISTED))
def rerank_pools(spark, sf):
    """Katz over the beam's survivors, over all chains tied at the fewest words, and over all chains there are."""
    rows = C.test(spark, sf).where(F.size("syl") <= LISTED)
    every = matching.beam_arrow(rows, C.lex(spark, sf), None).withColumn("n_pruned", F.lit(0))
    gold, model, parts = rows.select(*IDS, F.col("cuts").alias("gold")), C.staged_model(spark, sf), {}
    for pool, found in (("beam", C.cands(spark, sf).where(F.size("syl") <= LISTED)), ("min_count", every), ("all", every)):
        chosen = rerank.rerank(found, model, pool=pool).select(*IDS, "cuts")
        parts[pool] = evaluate.accuracy_report(evaluate.counted(gold.join(chosen, IDS), "lang"), ("lang",))
    return _labelled(parts, "pool")


@query()
def fused_search(spark, sf):
    """Joint best path by Katz over the lattice."""
    rows = C.test(spark, sf).select(*IDS, "source", "syl", "gaps", F.col("cuts").alias("gold"))
    done = rerank.fused_viterbi(rows, C.lex(spark, sf), C.staged_model(spark, sf))
    return evaluate.accuracy_report(evaluate.counted(done.withColumn("cuts", F.col("cuts_fused")), "lang"), ("lang",))


# Sweeps and ablations.


def _fraction(gold: DataFrame, percent: int) -> DataFrame:
    """About that share of the documents of every source and of either side of the split, nested."""
    return gold.where(F.expr(f"(doc_id div 20 * 37 + doc_id * 11) % 100 < {percent}"))


_PART = "((doc_id // 20) * 37 + doc_id * 11) % 100 < {p}"


def _stage1(spark, sf, lex: DataFrame, sents: DataFrame | None = None, select_by: str = "count", **settings) -> DataFrame:
    """Counts of matching alone with a given lexicon."""
    rows = C.test(spark, sf) if sents is None else sents
    found = matching.search(rows, lex, C.N, **settings)
    return evaluate.counted(found.withColumn("gold", F.col("cuts")).withColumn("cuts", matching.select_best(F.col("cands"), select_by)["cuts"]), "lang")


def _matched(name: str, lexicon: str, sents: str = "test", select_by: str = "count", prune_by: str = "weight", **how) -> dict[str, str]:
    """Matching alone: the beam over a lexicon, and the chain it prefers as {name}_best."""
    return {f"{name}_edges": O.edges(sents, lexicon, **how), **O.beam(name, sents, f"{name}_edges", C.N, prune_by), f"{name}_best": O.picked(name, select_by)}


def _arms_sql(label: str, arms: dict[str, str], *needs: str, sents: str = "test", **parts: str) -> str:
    """Accuracy of several tables of chosen cuts."""
    return O.sql(" UNION ALL ".join(_accuracy(f"({_hits(f'FROM {t}', sents)})", more=f"'{k}' AS {label}, ") for k, t in arms.items()), *needs, heavy=True, **parts)


def _labelled(parts: dict[str, DataFrame], name: str) -> DataFrame:
    out = None
    for label, df in parts.items():
        row = df.select(F.lit(label).alias(name), "*")
        out = row if out is None else out.unionByName(row)
    return out


PERCENTS = (10, 25, 50, 75, 100)
_SWEEP_LEX = " UNION ALL ".join(
    f"SELECT '{p}' AS percent, lang, count(*) AS n_tokens, count(l.key) AS n_known, round(100.0 * count(l.key) / count(*), 6) AS coverage FROM testtok t LEFT JOIN (SELECT DISTINCT lang, key FROM traintok WHERE {_PART.format(p=p)}) l USING (lang, key) GROUP BY lang"
    for p in PERCENTS
)


@query(O.sql(_SWEEP_LEX, "testtok", "traintok"))
def lexicon_sweep(spark, sf):
    """Coverage with the lexicon of a part of the training documents."""
    train, test = C.train(spark, sf), C.test(spark, sf)
    return _labelled({str(p): evaluate.coverage(lexicon.oov_report(test, lexicon.build_lexicon(_fraction(train, p))), ("lang",)) for p in PERCENTS}, "percent")


_SWEEP_ACC: dict[str, str] = {}
for _p in PERCENTS:
    _SWEEP_ACC[f"lex{_p}"] = f"SELECT DISTINCT lang, key, n_syl FROM traintok WHERE {_PART.format(p=_p)}"
    _SWEEP_ACC |= _matched(f"part{_p}", f"lex{_p}")


@query(_arms_sql("percent", {str(p): f"part{p}_best" for p in PERCENTS}, "test", "traintok", **_SWEEP_ACC))
def lexicon_sweep_accuracy(spark, sf):
    """Matching alone with the lexicon of a part of the training documents."""
    train = C.train(spark, sf)
    return _labelled({str(p): evaluate.accuracy_report(_stage1(spark, sf, lexicon.build_lexicon(_fraction(train, p))), ("lang",)) for p in PERCENTS}, "percent")


_SWEEP_BI = " UNION ALL ".join(
    f"SELECT '{p}' AS percent, lang, count(*) AS n_pairs, count(*) FILTER (b.h IS NULL) AS n_unseen, round(100.0 * count(*) FILTER (b.h IS NULL) / count(*), 6) AS rate FROM testpair t LEFT JOIN (SELECT DISTINCT lang, h, w FROM (SELECT lang, doc_id, unnest(t[1:len(t) - 1]) AS h, unnest(t[2:len(t)]) AS w FROM (SELECT *, list_concat(['<s>'], words, ['</s>']) AS t FROM train)) WHERE {_PART.format(p=p)}) b USING (lang, h, w) GROUP BY lang"
    for p in PERCENTS
)


@query(O.sql(_SWEEP_BI, "testpair", "train"))
def corpus_sweep(spark, sf):
    """Share of test bigrams never seen in a part of the training documents."""
    pairs, (bigrams, _) = ngram.grams(C.test(spark, sf), 2), C.counts_by_part(spark, sf, PERCENTS)
    return _labelled({str(p): evaluate.unseen_bigram_rate(pairs, C.up_to(bigrams, p)) for p in PERCENTS}, "percent")


def _model_sql(name: str, where: str) -> dict[str, str]:
    """Counts and the Katz tables of the training sentences that where holds for."""
    pad = f"(SELECT lang, list_concat(['<s>'], words, ['</s>']) AS t FROM train WHERE {where})"
    return {
        f"bi{name}": f"SELECT lang, h, w, count(*) AS c FROM (SELECT lang, unnest(t[1:len(t) - 1]) AS h, unnest(t[2:len(t)]) AS w FROM {pad}) GROUP BY lang, h, w",
        f"uni{name}": f"SELECT lang, w, count(*) AS c FROM (SELECT lang, unnest(t[2:len(t)]) AS w FROM {pad}) GROUP BY lang, w",
        **O.katz(5, f"bi{name}", "lang", name),
    }


_SWEEP_CORPUS: dict[str, str] = {}
for _p in PERCENTS:
    _SWEEP_CORPUS |= {**_model_sql(f"_{_p}", _PART.format(p=_p)), **O.chosen(f"on{_p}", "cands", "katz", f"_{_p}")}


@query(_arms_sql("percent", {str(p): f"on{p}" for p in PERCENTS}, "cands_pairs", **_SWEEP_CORPUS))
def corpus_sweep_accuracy(spark, sf):
    """Katz models of a part of the training documents, the lexicon fixed. The sentences are counted once, by part, and re-ranked once for all parts."""
    bigrams, unigrams = (_by_percent(spark, sf, name, df) for name, df in zip(("bigrams", "unigrams"), C.counts_by_part(spark, sf, PERCENTS), strict=True))
    columns = {p: f"c{p}" for p in PERCENTS}
    coc = {c: ngram.count_of_counts(bigrams.where(F.col(c) > 0).select("lang", F.col(c).alias("c"))) for c in columns.values()}
    keep = lambda df, name: stage(spark, sf, f"parts-{name}", lambda: df)
    settings = [(C.K, "katz", "floor", columns[p]) for p in PERCENTS]
    return _chosen_report(C.cands(spark, sf), lambda pairs: ngram.katz_variants(pairs, bigrams, unigrams, settings, coc, keep=keep), {str(p): (i, "beam") for i, p in enumerate(PERCENTS)}, "percent")


def _by_percent(spark, sf, name: str, rows: DataFrame) -> DataFrame:
    """Counts by part as one row a key, with a column for each percent."""
    keys = [c for c in rows.columns if c not in ("level", "c")]
    return stage(spark, sf, f"{name}-wide", lambda: rows.groupBy(*keys).agg(*[F.coalesce(F.sum(F.when(F.col("level") <= p, F.col("c"))), F.lit(0)).alias(f"c{p}") for p in PERCENTS]))


def _chosen_report(rows: DataFrame, probs_of, arms: dict[str, tuple[int, str]], label: str) -> DataFrame:
    """Accuracy of each arm of a re-ranking, by language."""
    chosen = rerank.rerank_many(rows, probs_of, arms, ("cuts",))
    report = evaluate.accuracy_report(evaluate.counted(chosen, "arm", "lang", gold="cuts", pred="pred"), ("arm", "lang"))
    return report.withColumnRenamed("arm", label)


BEAMS = (1, 2, 5, 10, 20, 50)


def _beams(spark, sf, expand: str) -> DataFrame:
    rows, lex, parts = C.test(spark, sf), C.lex(spark, sf), {}
    exact = C.exact(spark, sf).select(*IDS, F.col("best.n_words").alias("fewest"))
    for n in BEAMS:
        found = matching.beam_arrow(rows, lex, n, expand=expand).withColumn("best", matching.select_best(F.col("cands")))
        found = found.join(exact, IDS).withColumn("ceiling", F.coalesce(evaluate.best_hits(F.col("cuts"), F.col("cands")), F.lit(0)))
        parts[str(n)] = found.agg(
            F.count("*").alias("n_sents"), F.sum(F.coalesce((F.col("best.n_words") == F.col("fewest")).cast("long"), F.lit(0))).alias("n_fewest"), F.sum(F.coalesce(evaluate.token_hits(F.col("cuts"), F.col("best.cuts")), F.lit(0))).alias("n_correct"),
            F.sum("ceiling").alias("n_ceiling"), F.sum(F.size("cuts")).alias("n_gold"), F.sum("n_made").alias("n_made"),
        )
    return _labelled(parts, "n")


def _beams_sql() -> str:
    parts, rows = {}, []
    for n in BEAMS:
        parts |= {**O.beam(f"beam{n}", n=n), f"beam{n}_best": O.picked(f"beam{n}")}
        rows.append(f"""SELECT '{n}' AS n, count(*) AS n_sents, CAST(sum(CAST(p.n_words = b.n_words AS BIGINT)) AS BIGINT) AS n_fewest, CAST(sum({_HITS.format(g='t.cuts', p='p.cuts')}) AS BIGINT) AS n_correct, CAST(sum(ceiling) AS BIGINT) AS n_ceiling,
          CAST(sum(len(t.cuts)) AS BIGINT) AS n_gold, CAST(sum(made) AS BIGINT) AS n_made FROM test t JOIN beam{n}_best p USING (lang, doc_id, sent_no) JOIN best b USING (lang, doc_id, sent_no)
          JOIN (SELECT t.lang, doc_id, sent_no, max({_HITS.format(g='t.cuts', p='c.cuts')}) AS ceiling FROM test t JOIN beam{n} c USING (lang, doc_id, sent_no) GROUP BY t.lang, doc_id, sent_no) USING (lang, doc_id, sent_no)""")
    return O.sql(" UNION ALL ".join(rows), "best", "edges", heavy=True, **parts)


@query(_beams_sql())
def beam_sweep(spark, sf):
    """n from 1 to 50 by weight pruning: how often the fewest words are reached, accuracy, ceiling, chains made."""
    return _beams(spark, sf, "word")


@query()
def beam_sweep_by_syllable(spark, sf):
    """The same with one list over a growing prefix, where a small n can lose a long word or even all chains."""
    return _beams(spark, sf, "syllable")


_PAIRS = [(a, b) for a in matching.KEYS for b in matching.KEYS]
_VARIANTS = {}
for _a, _b in _PAIRS:
    _VARIANTS |= _matched(f"{_a}_{_b}", "lex", prune_by=_a, select_by=_b)
_VARIANTS |= _matched("spans", "lex", select_by="weight", oov="span") | _matched("nogaps", "lex", phrase_cut=False)


@query(_arms_sql("setting", {**{f"prune {a}, select {b}": f"{a}_{b}_best" for a, b in _PAIRS}, "oov span, weight first": "spans_best", "gaps ignored": "nogaps_best"}, "test", "lex", **_VARIANTS))
def search_variants(spark, sf):
    """All pairs of pruning and selection keys, both treatments of unknown pieces, with and without phrase gaps."""
    lex, parts = C.lex(spark, sf), {}
    for prune_by in matching.KEYS:  # one search for both choices
        found = matching.search(C.test(spark, sf), lex, C.N, prune_by)
        found = stage(spark, sf, f"chosen-{prune_by}", lambda f=found: f.select("lang", F.col("cuts").alias("gold"), *[matching.select_best(F.col("cands"), s)["cuts"].alias(s) for s in matching.KEYS]))
        for select_by in matching.KEYS:
            parts[f"prune {prune_by}, select {select_by}"] = evaluate.accuracy_report(evaluate.counted(found, "lang", pred=select_by), ("lang",))
    parts["oov span, weight first"] = evaluate.accuracy_report(_stage1(spark, sf, lex, oov="span", select_by="weight"), ("lang",))
    parts["gaps ignored"] = evaluate.accuracy_report(_stage1(spark, sf, lex, phrase_cut=False), ("lang",))
    return _labelled(parts, "setting")


@query(O.sql("SELECT lang, count(*) AS n_sents, CAST(sum(n_edges) AS BIGINT) AS n_edges, CAST(sum(made) AS BIGINT) AS n_made, CAST(sum(k) AS BIGINT) AS n_left, CAST(sum(made) - sum(k) AS BIGINT) AS n_closed_or_pruned, CAST(0 AS BIGINT) AS n_skipped FROM (SELECT lang, doc_id, sent_no, max(made) AS made, count(*) AS k FROM cands GROUP BY lang, doc_id, sent_no) JOIN (SELECT lang, doc_id, sent_no, count(*) AS n_edges FROM edges GROUP BY lang, doc_id, sent_no) USING (lang, doc_id, sent_no) GROUP BY lang", "cands", "edges"))
def work_counters(spark, sf):
    return evaluate.work_counters(C.cands(spark, sf))


_KS = (5, 6, 7, 8, 9, 10)


@query(
    O.sql(
        " UNION ALL ".join(f"SELECT {k} AS k, lang, r, round(r_star, 6) AS r_star, round(d, 6) AS d, guarded FROM d{k}" for k in _KS),
        "coc",
        **{f"d{k}": O.katz(k)["disc"] for k in _KS},
    )
)
def k_sweep_discounts(spark, sf):
    coc = stage(spark, sf, "coc", lambda: ngram.count_of_counts(C.counts(spark, sf)[0]))
    out = None
    for k in _KS:
        row = ngram.discount_table(coc, k).select(F.lit(k).alias("k"), "lang", "r", r6(F.col("r_star"), "r_star"), r6(F.col("d"), "d"), "guarded")
        out = row if out is None else out.unionByName(row)
    return out


_K_SWEEP: dict[str, str] = {}
for _k in _KS:
    _K_SWEEP |= {**{f"{t}_k{_k}": f"SELECT * FROM {t}" for t in ("bi", "uni")}, **O.katz(_k, f"bi_k{_k}", "lang", f"_k{_k}"), **O.chosen(f"at{_k}", "cands", "katz", f"_k{_k}")}


@query(_arms_sql("k", {str(k): f"at{k}" for k in _KS}, "cands_pairs", "bi", "uni", **_K_SWEEP))
def k_sweep_accuracy(spark, sf):
    """One table of the asked pairs under all cutoffs, one pass over the sentences."""
    bigrams, unigrams = C.counts(spark, sf)
    coc = stage(spark, sf, "coc", lambda: ngram.count_of_counts(bigrams))
    settings = [(k, "katz", "floor") for k in _KS]
    keep = lambda df, name: stage(spark, sf, f"ks-{name}", lambda: df)
    return _chosen_report(C.cands(spark, sf), lambda pairs: ngram.katz_variants(pairs, bigrams, unigrams, settings, coc, keep=keep), {str(k): (i, "beam") for i, k in enumerate(_KS)}, "k")


def _perplexity(rows: DataFrame) -> DataFrame:
    """Of a pair_report: factors, those of probability 0, cross-entropy and perplexity of the others."""
    bad = F.col("p") <= 0
    sums = rows.groupBy("lang").agg(F.sum("k").alias("n_pairs"), F.sum(F.when(bad, F.col("k")).otherwise(0)).alias("n_zero"), F.sum(F.when(bad, 0.0).otherwise(F.col("k") * F.ln("p"))).alias("logp"))
    return evaluate.perplexity(sums)


_TIMES = "(SELECT lang, h, w, count(*) AS k FROM testpair GROUP BY lang, h, w)"
_ENTROPY = "SELECT {more}lang, CAST(sum(k) AS BIGINT) AS n_pairs, CAST(sum(CASE WHEN p <= 0 THEN k ELSE 0 END) AS BIGINT) AS n_zero, round(-sum(CASE WHEN p > 0 THEN k * ln(p) ELSE 0.0 END) / sum(CASE WHEN p > 0 THEN k ELSE 0 END), 6) AS cross_entropy, round(exp(-sum(CASE WHEN p > 0 THEN k * ln(p) ELSE 0.0 END) / sum(CASE WHEN p > 0 THEN k ELSE 0 END)), 4) AS perplexity FROM " + _TIMES + " JOIN {probs} USING (lang, h, w) GROUP BY lang"
SETTINGS = (("katz", "floor"), ("good_turing", "floor"), ("none", "floor"), ("katz", "zero"), ("katz", "laplace"))


def _variants_sql() -> str:
    parts, rows = {}, []
    for i, (discount, unk) in enumerate(SETTINGS):
        made = {k.removesuffix(f"_v{i}"): v for k, v in O.katz(5, f"bi_v{i}", "lang", f"_v{i}").items()}
        if discount == "good_turing":
            made["disc"] = made["disc"].replace("CASE WHEN 1 - cut > 0 THEN (r_star / r - cut) / (1 - cut) END AS raw", "r_star / r AS raw")
        if discount == "none":
            made["disc"] = made["disc"].replace("CASE WHEN 1 - cut > 0 THEN (r_star / r - cut) / (1 - cut) END AS raw", "1.0 AS raw")
        if unk == "zero":
            made["unip"] = made["unip"].replace("0.5 / n AS p_unk", "0.0 AS p_unk")
        if unk == "laplace":
            made["unip"] = f"SELECT uni_v{i}.*, (c + 1) / (n + types + 1) AS p, 1 / (n + types + 1) AS p_unk FROM uni_v{i} JOIN (SELECT lang, sum(c) AS n, count(*) AS types FROM uni_v{i} GROUP BY lang) USING (lang)"
        parts |= {f"bi_v{i}": "SELECT * FROM bi", f"uni_v{i}": "SELECT * FROM uni", **{f"{k}_v{i}": v for k, v in made.items()}, f"probs_v{i}": O.probs("katz", "testpair", f"_v{i}")}
        rows.append(_ENTROPY.format(more=f"'{discount}, {unk}' AS setting, ", probs=f"probs_v{i}"))
    return O.sql(" UNION ALL ".join(rows), "bi", "uni", "testpair", heavy=True, **parts)


@query(_variants_sql())
def discount_variants(spark, sf):
    """Katz, plain Good-Turing and no discount, and the three policies for unknown words: perplexity of the test sentences. Counts are made once."""
    (bigrams, unigrams), test = C.counts(spark, sf), C.test(spark, sf)
    coc = stage(spark, sf, "coc", lambda: ngram.count_of_counts(bigrams))
    keep = lambda df, name: stage(spark, sf, f"variants-{name}", lambda: df)
    pairs = keep(ngram.grams(test, 2).groupBy("lang", "h", "w").agg(F.count("*").alias("k")), "pairs")
    rows = keep(ngram.katz_variants(pairs, bigrams, unigrams, [(C.K, d, u) for d, u in SETTINGS], coc, keep=keep), "probs")
    return _labelled({f"{d}, {u}": _perplexity(rows.select("lang", "k", F.get("ps", F.lit(i)).alias("p"))) for i, (d, u) in enumerate(SETTINGS)}, "setting")


_P = """
SELECT t.lang, t.h, t.w, coalesce(s.p, coalesce(b.backoff, 1.0) * coalesce(u.p, k.p_unk, 0.0)) AS p, s.p IS NULL AS unseen
FROM testpair t LEFT JOIN seen s USING (lang, h, w) LEFT JOIN back b USING (lang, h) LEFT JOIN (SELECT lang, w, p FROM unip) u USING (lang, w) LEFT JOIN (SELECT lang, max(p_unk) AS p_unk FROM unip GROUP BY lang) k USING (lang)"""


@query(O.sql("SELECT lang, count(*) AS n_pairs, CAST(sum(CAST(unseen AS BIGINT)) AS BIGINT) AS zero_mle, CAST(sum(CAST(p <= 0 AS BIGINT)) AS BIGINT) AS zero_katz, round(-sum(CASE WHEN p > 0 THEN ln(p) ELSE 0.0 END) / (count(*) - sum(CAST(p <= 0 AS BIGINT))), 6) AS cross_entropy FROM probs GROUP BY lang", "testpair", "seen", "back", "unip", probs=_P))
def zero_prob_report(spark, sf):
    """Factors of probability 0 under maximum likelihood (its pairs are those that Katz has seen) and under Katz; cross-entropy under Katz. One scan of distinct pairs."""
    rows = stage(spark, sf, "katz-pairs", lambda: ngram.pair_report(C.test(spark, sf), C.staged_model(spark, sf)))
    never = rows.groupBy("lang").agg(F.sum(F.when(F.col("seen"), 0).otherwise(F.col("k"))).alias("zero_mle"))
    return _perplexity(rows).join(never, "lang").select("lang", "n_pairs", "zero_mle", F.col("n_zero").alias("zero_katz"), "cross_entropy")


@query(O.sql("SELECT lang, round(sum(r * coalesce(n, 0) * (1 - d)), 6) AS mass, max(n1) AS n1, NOT bool_or(guarded) AS whole FROM (SELECT disc.*, coc.n FROM disc LEFT JOIN coc USING (lang, r)) LEFT JOIN (SELECT lang, n AS n1 FROM coc WHERE r = 1) USING (lang) GROUP BY lang", "disc", "coc"))
def discount_identity(spark, sf):
    """What the discounts take from seen pairs: n_1 pairs' worth, if none of them is guarded."""
    coc = stage(spark, sf, "coc", lambda: ngram.count_of_counts(C.counts(spark, sf)[0]))
    return ngram.check_identity(coc, ngram.discount_table(coc)).withColumn("mass", F.round("mass", 6))


@query()
def trigram_perplexity(spark, sf):
    """Recursive back-off of order 3 against order 2."""
    test, keep = C.test(spark, sf), lambda df, name: stage(spark, sf, f"orders-{name}", lambda: df)
    levels = ngram.katz_ngram(C.train(spark, sf), 3, asked=test, keep=keep)
    return _labelled({str(o): evaluate.perplexity(ngram.ngram_logprob(test, levels[:o])) for o in (2, 3)}, "order")


_DOMAINS = {
    "conversations": "(SELECT concat_ws('-', conv_id, turn) AS doc_id, 'any' AS lang, text FROM conversations)",
    "pages": "(SELECT CAST(page_id AS VARCHAR) AS doc_id, 'any' AS lang, trim(regexp_replace(regexp_replace(regexp_replace(html, '(?s)<script.*?</script>|<style.*?</style>|<!--.*?-->', ' ', 'g'), '<[^>]*>', ' ', 'g'), '[\\s&;]+', ' ', 'g')) AS text FROM pages)",
    "benchmark": "(SELECT CAST(item_id AS VARCHAR) AS doc_id, 'any' AS lang, text FROM benchmark)",
}


def _domains_sql() -> str:
    # sentences by number, as a conversation's turns may repeat
    parts, rows = {"alllex": "SELECT 'any' AS lang, key, n_syl FROM lex GROUP BY key, n_syl"}, []
    for d, table in _DOMAINS.items():
        parts[f"s_{d}"] = f"SELECT * EXCLUDE (doc_id), CAST(row_number() OVER () AS VARCHAR) AS doc_id FROM ({O._gold(table, 'doc_id, lang')})"
        parts |= _matched(d, "alllex", f"s_{d}")
        cover = f"SELECT round(100.0 * count(l.key) / count(*), 6) FROM (SELECT array_to_string(unnest(parts), '{script.TSHEG}') AS key FROM s_{d}) t LEFT JOIN (SELECT DISTINCT key FROM alllex) l USING (key)"
        rows.append(f"SELECT '{d}' AS domain, CAST(sum(n_correct) AS BIGINT) AS n_correct, CAST(sum(n_gold) AS BIGINT) AS n_gold, {_share('accuracy', 'n_correct', 'n_gold')}, ({cover}) AS coverage FROM ({_hits(f'FROM {d}_best', f's_{d}')})")
    return O.sql(" UNION ALL ".join(rows), "lex", heavy=True, **parts)


@query(_domains_sql())
def cross_domain_acc(spark, sf):
    """Other tables' texts with the documents' lexicon (all languages in one): coverage and accuracy of matching."""
    lex, parts = _all_lex(spark, sf), {}
    talks = corpus.load(spark, sf, "conversations").select(F.concat_ws("-", "conv_id", "turn").alias("doc_id"), "text")
    pages = corpus.load(spark, sf, "pages").select(F.col("page_id").cast("string").alias("doc_id"), html_text(F.col("html")).alias("text"))
    items = corpus.load(spark, sf, "benchmark").select(F.col("item_id").cast("string").alias("doc_id"), "text")
    for name, df in (("conversations", talks), ("pages", pages), ("benchmark", items)):
        sents = stage(spark, sf, f"cross-{name}", lambda df=df: corpus.gold_sentences(df.withColumn("lang", F.lit("any")), ("doc_id", "lang")))
        cover = evaluate.coverage(lexicon.oov_report(sents, lex), ("lang",)).select("lang", "coverage")
        parts[name] = evaluate.accuracy_report(_stage1(spark, sf, lex, sents), ("lang",)).join(cover, "lang").drop("lang")
    return _labelled(parts, "domain")


def html_text(html):
    """Text between tags, scripts and styles left out."""
    bare = F.regexp_replace(html, r"(?s)<script.*?</script>|<style.*?</style>|<!--.*?-->", " ")
    return F.trim(F.regexp_replace(F.regexp_replace(bare, r"<[^>]*>", " "), r"[\s&;]+", " "))


_LAST = f"string_split(key, '{script.TSHEG}')[-1]"
_SUFFIX = {
    "top": f"SELECT lang, suffix FROM (SELECT lang, suffix, row_number() OVER (PARTITION BY lang ORDER BY c DESC, suffix) AS nth FROM (SELECT lang, {_LAST} AS suffix, sum(c) AS c FROM lex WHERE n_syl > 1 GROUP BY lang, suffix)) WHERE nth = 1",
    "cutlex": f"SELECT lex.* FROM lex JOIN top USING (lang) WHERE n_syl = 1 OR {_LAST} <> suffix",
    "suffixed": f"SELECT lang, key, n_syl FROM cutlex UNION SELECT lang, key || '{script.TSHEG}' || suffix, n_syl + 1 FROM cutlex JOIN top USING (lang)",
    **_matched("whole", "lex"),
    **_matched("without", "cutlex"),
    **_matched("extended", "suffixed"),
}


@query(_arms_sql("lexicon", {"whole lexicon": "whole_best", "without suffix": "without_best", "suffix extension": "extended_best"}, "test", "lex", **_SUFFIX))
def suffix_ablation(spark, sf):
    """Entries that end in a language's most frequent last syllable are taken away; then the suffix extension puts them back."""
    from pyspark.sql import Window

    lex = C.lex(spark, sf)
    last = lex.where("n_syl > 1").select("lang", F.element_at(F.split("key", script.TSHEG), -1).alias("suffix"), "c")
    top = last.groupBy("lang", "suffix").agg(F.sum("c").alias("c"))
    top = top.withColumn("n", F.row_number().over(Window.partitionBy("lang").orderBy(F.desc("c"), "suffix"))).where("n = 1").select("lang", "suffix")
    top = stage(spark, sf, "suffixes", lambda: top)
    cut = lex.join(F.broadcast(top), "lang").where((F.col("n_syl") == 1) | (F.element_at(F.split("key", script.TSHEG), -1) != F.col("suffix"))).select(*lex.columns)
    parts = {"whole lexicon": lex, "without suffix": cut, "suffix extension": lexicon.extend_suffixes(cut, top)}
    return _labelled({k: evaluate.accuracy_report(_stage1(spark, sf, v), ("lang",)) for k, v in parts.items()}, "lexicon")


_SHORTER = "list_transform(range(1, len(parts) + 1), lambda i: CASE WHEN len(parts[i]) > 2 THEN parts[i][1:len(parts[i]) - 1] ELSE parts[i] END)"
_CONTRACTED = {
    "spelt": f"SELECT lang, doc_id, sent_no, source, flatten(less) AS syl, new AS cuts, list_transform(gaps, lambda g: new[list_position(cuts, g)]) AS gaps FROM (SELECT *, list_transform(range(1, len(less) + 1), lambda i: CAST(list_sum(list_transform(less[1:i], lambda q: len(q))) AS INTEGER)) AS new FROM (SELECT *, {_SHORTER} AS less FROM test))",
    "shortlex": f"SELECT lang, key, n_syl FROM lex UNION SELECT lang, array_to_string(string_split(key, '{script.TSHEG}')[1:n_syl - 1], '{script.TSHEG}'), n_syl - 1 FROM lex WHERE n_syl > 2",
    **_matched("plain", "lex", "spelt"),
    **_matched("shortened", "shortlex", "spelt"),
}


@query(_arms_sql("lexicon", {"full spellings only": "plain_best", "with short spellings": "shortened_best"}, "test", "lex", sents="spelt", **_CONTRACTED).replace(", '' AS source", ""))
def contraction_ablation(spark, sf):
    """Test words of three and more syllables lose their last one; with and without the short spellings in the lexicon."""
    lex = C.lex(spark, sf)
    short = F.array_join(F.slice(F.split("key", script.TSHEG), 1, F.col("n_syl") - 1), script.TSHEG)
    pairs = lex.where("n_syl > 2").select("lang", "key", short.alias("short"))
    test = C.test(spark, sf)
    starts = F.concat(F.array(F.lit(0)), F.slice("cuts", 1, F.greatest(F.size("cuts") - 1, F.lit(0))))
    less = F.zip_with(starts, F.col("cuts"), lambda a, b: F.slice("syl", a + 1, F.when(b - a > 2, b - a - 1).otherwise(b - a)))

    def made(parts):
        return script.let(script.running(F.transform(parts, lambda x: F.size(x))), lambda new: F.struct(F.flatten(parts).alias("syl"), new.alias("cuts"), F.transform("gaps", lambda g: F.get(new, F.array_position("cuts", g).cast("int") - 1)).alias("gaps")))

    sents = test.select("lang", "doc_id", "source", "sent_no", "words", F.explode(F.array(script.let(less, made))).alias("x")).select("lang", "doc_id", "source", "sent_no", "words", "x.*")
    sents = stage(spark, sf, "contracted", lambda: sents)
    arms = {"full spellings only": lex, "with short spellings": lexicon.extend_variants(lex, pairs)}
    return _labelled({k: evaluate.accuracy_report(_stage1(spark, sf, v, sents), ("lang",)) for k, v in arms.items()}, "lexicon")


_HALVES = {"marked": "SELECT DISTINCT doc_id, quality FROM labels JOIN (SELECT DISTINCT doc_id FROM train) USING (doc_id) WHERE quality IS NOT NULL", "few": "SELECT count(*) AS n FROM marked WHERE quality = 0"}
for _name, _q in (("good", 1), ("bad", 0)):
    _HALVES[f"ids_{_name}"] = f"SELECT doc_id FROM (SELECT doc_id, row_number() OVER (ORDER BY md5(CAST(doc_id AS VARCHAR)), doc_id) AS nth FROM marked WHERE quality = {_q}) WHERE nth <= (SELECT n FROM few)"
    _HALVES[f"lex_{_name}"] = f"SELECT DISTINCT lang, key, n_syl FROM traintok SEMI JOIN ids_{_name} USING (doc_id)"
    _HALVES |= {**_matched(_name, f"lex_{_name}"), **_model_sql(f"_{_name}", f"doc_id IN (SELECT doc_id FROM ids_{_name})"), **O.pairs_of(_name), **O.chosen(f"{_name}_katz", _name, "katz", f"_{_name}")}


@query(_arms_sql("training", {"good, matching": "good_best", "good, Katz": "good_katz", "bad, matching": "bad_best", "bad, Katz": "bad_katz"}, "test", "traintok", **_HALVES))
def quality_ablation(spark, sf):
    """Lexicons and models of as many training documents, labelled good and labelled bad: matching alone, and with the model."""
    labels = corpus.load(spark, sf, "labels").where("quality IS NOT NULL").select("doc_id", "quality").distinct()
    docs = C.train(spark, sf).select("doc_id").distinct().join(labels, "doc_id")
    n = docs.where("quality = 0").count()
    gold, parts = C.test(spark, sf).select(*IDS, F.col("cuts").alias("gold")), {}
    for name, q in (("good", 1), ("bad", 0)):
        ids = docs.where(F.col("quality") == q).orderBy(F.md5(F.col("doc_id").cast("string").cast("binary")), "doc_id").limit(n).select("doc_id")
        half = stage(spark, sf, f"half-{name}", lambda ids=ids: C.train(spark, sf).join(ids, "doc_id", "left_semi"))
        found = stage(spark, sf, f"half-{name}-cands", lambda half=half: matching.beam_arrow(C.test(spark, sf), lexicon.build_lexicon(half), C.N))
        keep = lambda df, part, name=name: stage(spark, sf, f"half-{name}-{part}", lambda: df)
        for arm, model in (("matching", None), ("Katz", ngram.katz_model(half, keep=keep))):
            parts[f"{name}, {arm}"] = evaluate.accuracy_report(evaluate.counted(gold.join(rerank.rerank(found, model).select(*IDS, "cuts"), IDS), "lang"), ("lang",))
    return _labelled(parts, "training")


def _symbol_sql() -> str:
    arms = []
    for s in ("drop", "keep"):
        g = O._gold("documents", "doc_id, lang", s)
        arms.append(f"SELECT '{s}' AS symbols, lang, CAST(sum(len(words)) AS BIGINT) AS n_tokens, CAST(sum(len(list_filter(words, lambda w: regexp_matches(w, '[^\\p{{L}}]')))) AS BIGINT) AS n_symbols FROM ({g}) GROUP BY lang")
    return " UNION ALL ".join(arms)


@query(_symbol_sql())
def symbol_ablation(spark, sf):
    """Tokens, and tokens with a digit or symbol in them, when symbols are dropped and when they are kept."""
    docs, parts = corpus.load(spark, sf, "documents"), {}
    for s in ("drop", "keep"):
        rows = corpus.gold_sentences(docs, ("doc_id", "lang"), s)
        odd = F.size(F.filter("words", lambda w: F.rlike(w, F.lit(r"[^\p{L}]"))))
        parts[s] = rows.groupBy("lang").agg(F.sum(F.size("words")).alias("n_tokens"), F.sum(odd).alias("n_symbols"))
    return _labelled(parts, "symbols")


# The model itself.


@query(O.sql("SELECT * FROM uni", "uni"))
def uni_counts(spark, sf):
    return C.counts(spark, sf)[1]


@query(O.sql("SELECT * FROM bi", "bi"))
def bi_counts(spark, sf):
    return C.counts(spark, sf)[0]


@query(O.sql("SELECT lang, list_aggregate(t[i - 2:i - 1], 'string_agg', ' ') AS h, t[i] AS w, count(*) AS c FROM (SELECT lang, t, unnest(range(3, len(t) + 1)) AS i FROM (SELECT lang, list_concat(['<s>', '<s>'], words, ['</s>']) AS t FROM train)) GROUP BY ALL", "train"))
def tri_counts(spark, sf):
    return ngram.count_ngrams(C.train(spark, sf), 3)


@query(O.sql("SELECT lang, h, w, c, round(c / hc, 6) AS p FROM bi JOIN hist USING (lang, h)", "hist"))
def bi_mle(spark, sf):
    return ngram.mle_bigram(C.counts(spark, sf)[0]).withColumn("p", F.round("p", 6))


@query(O.sql("SELECT lang, h, w, round((c + 1) / (hc + types), 6) AS p FROM bi JOIN hist USING (lang, h) JOIN (SELECT lang, count(DISTINCT w) AS types FROM bi GROUP BY lang) USING (lang)", "hist"))
def bi_add_one(spark, sf):
    return ngram.add_one_bigram(C.counts(spark, sf)[0]).withColumn("p", F.round("p", 6))


@query(O.sql("SELECT * FROM coc", "coc"))
def coc(spark, sf):
    return ngram.count_of_counts(C.counts(spark, sf)[0])


@query(O.sql("SELECT lang, r, round(r_star, 6) AS r_star, round(d, 6) AS d, guarded FROM disc", "disc"))
def discounts(spark, sf):
    rows = ngram.discount_table(ngram.count_of_counts(C.counts(spark, sf)[0]))
    return rows.select("lang", "r", r6(F.col("r_star"), "r_star"), r6(F.col("d"), "d"), "guarded")


@query(O.sql("SELECT lang, h, w, r, round(p, 6) AS p FROM seen", "seen"))
def katz_seen(spark, sf):
    return C.staged_model(spark, sf).bigram.withColumn("p", F.round("p", 6))


@query(O.sql("SELECT lang, w, c, round(p, 6) AS p, round(p_unk, 9) AS p_unk FROM unip", "unip"))
def unigram_probs(spark, sf):
    return C.staged_model(spark, sf).unigram.select("lang", "w", "c", r6(F.col("p"), "p"), F.round("p_unk", 9).alias("p_unk"))


@query(O.sql("SELECT lang, h, c, round(backoff, 6) AS backoff FROM back", "back"))
def backoff(spark, sf):
    return C.staged_model(spark, sf).history.withColumn("backoff", F.round("backoff", 6))


@query(O.sql("SELECT lang, h, round(top + backoff * (1 - low), 6) AS mass FROM back", "back"))
def katz_mass(spark, sf):
    """Probability of all words after each history."""
    return ngram.check_model(C.staged_model(spark, sf)).withColumn("mass", F.round("mass", 6))


@query(O.sql("SELECT doc_id, sent_no, lang, CAST(sum(CAST(p <= 0 AS BIGINT)) AS BIGINT) AS n_zero, round(sum(CASE WHEN p > 0 THEN ln(p) ELSE 0.0 END), 5) AS logp, count(*) AS n_pairs FROM probs GROUP BY doc_id, sent_no, lang", "testpair", "seen", "back", "unip", probs=_P.replace("SELECT t.lang,", "SELECT t.doc_id, t.sent_no, t.lang,")))
def sentence_scores(spark, sf):
    return ngram.sentence_logprob(C.test(spark, sf), C.staged_model(spark, sf)).withColumn("logp", F.round("logp", 5))


_EV = "SELECT h, w, count(*) AS c FROM (SELECT lag(event_type) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS h, event_type AS w FROM events) WHERE h IS NOT NULL GROUP BY h, w"


def _counts(pairs: DataFrame) -> DataFrame:
    return pairs.groupBy("h", "w").agg(F.count("*").alias("c"))


@query(_EV)
def event_bigrams(spark, sf):
    return _counts(corpus.sequence_pairs(corpus.event_sequences(corpus.load(spark, sf, "events")), "user_id"))


@query(f"SELECT h, w, c, round(c / sum(c) OVER (PARTITION BY h), 6) AS p FROM ({_EV})")
def event_mle(spark, sf):
    return ngram.mle_bigram(event_bigrams(spark, sf), ()).withColumn("p", F.round("p", 6))


def _orders(fine: bool) -> str:
    tok = "concat_ws('/', p_brand, p_type)" if fine else "p_brand"
    return f"SELECT h, w, count(*) AS c FROM (SELECT lag({tok}) OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey, l_quantity, l_extendedprice, l_discount, l_tax, l_shipdate) AS h, {tok} AS w FROM lineitem JOIN part ON p_partkey = l_partkey) WHERE h IS NOT NULL GROUP BY h, w"


def _order_counts(spark, sf, fine: bool) -> DataFrame:
    make = lambda: _counts(corpus.sequence_pairs(corpus.order_sequences(corpus.load(spark, sf, "lineitem"), corpus.load(spark, sf, "part"), fine), "l_orderkey"))
    return stage(spark, sf, f"orders-{fine}", make)


@query(_orders(False))
def brand_bigrams(spark, sf):
    return _order_counts(spark, sf, False)


@query(f"SELECT c AS r, count(*) AS n FROM ({_orders(True)}) GROUP BY c")
def brandtype_coc(spark, sf):
    return ngram.count_of_counts(_order_counts(spark, sf, True), ())


_BT = O.katz(5, "bt", "", "")


@query(O.sql("SELECT h, w, r, round(p, 6) AS p FROM seen", bt=_orders(True), coc=_BT["coc"], disc=_BT["disc"], hist=_BT["hist"], seen=_BT["seen"]))
def brandtype_katz(spark, sf):
    """Counts that break the discount formula: every illegal d is guarded."""
    counts = _order_counts(spark, sf, True)
    return ngram.katz_seen(counts, ngram.discount_table(ngram.count_of_counts(counts, ()), by=()), ()).withColumn("p", F.round("p", 6))
