"""Small queries over the operators that the method leans on, each with its DuckDB statement."""

from __future__ import annotations

import functools
import operator

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import registered, script
from ..operators import evaluate, lattice, lexicon, ngram
from ..sources import corpus, model_io
from ..sources.staging import cut, shared_dir
from . import corpus as C
from . import oracles as O
from .workloads import html_text

QUERIES, ORACLES = {}, {}
IDS = list(C.IDS)


def query(sql: str | None = None):
    def add(f):
        QUERIES[f.__name__] = f
        if sql:
            ORACLES[f.__name__] = sql
        return f

    return add


def _tok(spark, sf, rows: DataFrame | None = None, *keep: str) -> DataFrame:
    return lexicon.tokens(C.test(spark, sf) if rows is None else rows, *(keep or ("lang",)))


@query("SELECT doc_id, source, n_chars FROM documents WHERE lang = 'fr' AND doc_id BETWEEN 100 AND 700 AND source IN ('src1', 'src2', 'src3') AND text IS NOT NULL")
def op_scan_filter_project(spark, sf):
    docs = corpus.load(spark, sf, "documents")
    return docs.where((F.col("lang") == "fr") & F.col("doc_id").between(100, 700) & F.col("source").isin("src1", "src2", "src3") & F.col("text").isNotNull()).select("doc_id", "source", "n_chars")


@query(O.sql("SELECT doc_id, sent_no, array_to_string(words, ' ') AS words, array_to_string(gaps, ',') AS gaps FROM gold WHERE lang = 'es'", "gold"))
def op_text_clean(spark, sf):
    return C.gold(spark, sf).where("lang = 'es'").select("doc_id", "sent_no", F.array_join("words", " ").alias("words"), F.array_join(F.col("gaps").cast("array<string>"), ",").alias("gaps"))


@query(f"SELECT doc_id, CAST(len(list_filter(string_split_regex(lower(text), '{script.SENTENCE_END}'), lambda s: trim(s) <> '')) AS BIGINT) AS n_sents FROM documents")
def op_sentence_split(spark, sf):
    docs = corpus.load(spark, sf, "documents")
    return docs.select("doc_id", F.size(F.filter(F.split(F.lower("text"), script.SENTENCE_END), lambda s: F.trim(s) != "")).cast("long").alias("n_sents"))


@query(O.sql("SELECT lang, doc_id, sent_no, CAST(len(syl) AS BIGINT) AS n_syl, array_to_string(syl, '-') AS syl FROM test", "test"))
def op_syllable_split(spark, sf):
    """Through the script: encoded, then split at the marks again."""
    text = C.test(spark, sf).select(*IDS, script.encode(F.col("syl"), F.col("gaps")).alias("text"))
    syl = script.split_syllables(F.regexp_replace(F.regexp_replace("text", script.SHAD, ""), " ", script.TSHEG))
    return text.select(*IDS, script.let(syl, lambda s: F.struct(F.size(s).cast("long").alias("n_syl"), F.array_join(s, "-").alias("syl"))).alias("x")).select(*IDS, "x.*")


@query(O.sql("SELECT lang, count(*) AS n, count(DISTINCT key) AS n_keys FROM testtok JOIN (SELECT lang, key FROM lex) USING (lang, key) GROUP BY lang", "testtok", "lex"))
def op_join_inner_lexicon(spark, sf):
    return _tok(spark, sf).join(C.lex(spark, sf).select("lang", "key"), ["lang", "key"]).groupBy("lang").agg(F.count("*").alias("n"), F.count_distinct("key").alias("n_keys"))


@query(O.sql("SELECT lang, l.key IS NOT NULL AS known, count(*) AS n FROM testtok t LEFT JOIN (SELECT lang, key FROM lex) l USING (lang, key) GROUP BY ALL", "testtok", "lex"))
def op_join_left_fallback(spark, sf):
    known = C.lex(spark, sf).select("lang", "key", F.lit(True).alias("known"))
    return _tok(spark, sf).join(known, ["lang", "key"], "left").groupBy("lang", F.coalesce("known", F.lit(False)).alias("known")).agg(F.count("*").alias("n"))


@query(O.sql("SELECT DISTINCT lang, key FROM testtok SEMI JOIN lex USING (lang, key)", "testtok", "lex"))
def op_join_semi_known(spark, sf):
    return _tok(spark, sf).select("lang", "key").distinct().join(C.lex(spark, sf), ["lang", "key"], "left_semi")


@query(O.sql("SELECT DISTINCT lang, key FROM testtok ANTI JOIN lex USING (lang, key)", "testtok", "lex"))
def op_join_anti_unknown(spark, sf):
    return _tok(spark, sf).select("lang", "key").distinct().join(C.lex(spark, sf), ["lang", "key"], "left_anti")


_SPAN = "SELECT lang, doc_id, sent_no, CASE WHEN i = 1 THEN 0 ELSE {c}[i - 1] END AS s, {c}[i] AS e FROM (SELECT *, unnest(range(1, len({c}) + 1)) AS i FROM {t})"


@query(O.sql("SELECT lang, count(*) FILTER (a.e IS NOT NULL AND b.e IS NOT NULL) AS in_both, count(*) FILTER (b.e IS NULL) AS only_gold, count(*) FILTER (a.e IS NULL) AS only_other FROM a FULL JOIN b USING (lang, doc_id, sent_no, s, e) GROUP BY lang", "test", a=_SPAN.format(c="cuts", t="test") + "", b="SELECT lang, doc_id, sent_no, i - 1 AS s, i AS e FROM (SELECT *, unnest(range(1, len(syl) + 1)) AS i FROM test)").replace("a.e IS NOT NULL", "ag IS NOT NULL").replace("b.e IS NOT NULL", "bg IS NOT NULL").replace("b.e IS NULL", "bg IS NULL").replace("a.e IS NULL", "ag IS NULL").replace("FROM a FULL JOIN b", "FROM (SELECT *, 1 AS ag FROM a) FULL JOIN (SELECT *, 1 AS bg FROM b)"))
def op_join_full_diff(spark, sf):
    """Spans of two segmentations, gold and one word a syllable."""
    def spans(cuts):
        starts = F.concat(F.array(F.lit(0)), F.slice(cuts, 1, F.greatest(F.size(cuts) - 1, F.lit(0))))
        return F.explode(F.zip_with(starts, cuts, lambda a, b: F.struct(a.alias("s"), b.alias("e"))))

    rows = C.test(spark, sf)
    a = rows.select(*IDS, spans(F.col("cuts")).alias("x")).select(*IDS, "x.*", F.lit(1).alias("ag"))
    b = rows.select(*IDS, spans(F.sequence(F.lit(1), F.size("syl"))).alias("x")).select(*IDS, "x.*", F.lit(1).alias("bg"))
    both = a.join(b, [*IDS, "s", "e"], "full_outer")
    return both.groupBy("lang").agg(F.count(F.when(F.col("ag").isNotNull() & F.col("bg").isNotNull(), 1)).alias("in_both"), F.count(F.when(F.col("bg").isNull(), 1)).alias("only_gold"), F.count(F.when(F.col("ag").isNull(), 1)).alias("only_other"))


@query(O.sql("SELECT w, count(*) AS c, round(count(*) / (SELECT count(*) FROM traintok WHERE lang = 'de'), 6) AS share FROM traintok WHERE lang = 'de' GROUP BY w", "traintok"))
def op_join_cross_total(spark, sf):
    counts = _tok(spark, sf, C.train(spark, sf).where("lang = 'de'")).groupBy("w").agg(F.count("*").alias("c"))
    return counts.crossJoin(F.broadcast(counts.agg(F.sum("c").alias("n")))).select("w", "c", F.round(F.col("c") / F.col("n"), 6).alias("share"))


@query(O.sql("SELECT lang, count(*) AS n FROM (SELECT lang, gaps, s, unnest(range(s + 1, least(s + 3, len(syl)) + 1)) AS e FROM (SELECT *, unnest(range(0, len(syl))) AS s FROM test)) x, unnest(x.gaps) AS g(g) WHERE g > s AND g < e GROUP BY lang", "test"))
def op_join_range_gap(spark, sf):
    """Spans of up to three syllables against the gaps that they cross: a range condition inside the sentence's key. A long sentence is many windows of `wide` places: a gap
    lies in one window, a span of so few syllables in two at most, so pairs grow with the length and not with its square. Merged: neither side is broadcast."""
    rows, wide = C.test(spark, sf), 8
    spans = rows.select(*IDS, F.explode(lattice.candidate_spans(F.col("syl"), F.col("gaps"), 3, phrase_cut=False)).alias("x")).select(*IDS, "x.s", "x.e").where("e - s > 1")
    spans = spans.withColumn("window", F.explode(F.sequence(F.expr(f"(s + 1) div {wide}"), F.expr(f"(e - 1) div {wide}"))))
    gaps = rows.select(*IDS, F.explode("gaps").alias("g")).withColumn("window", F.expr(f"g div {wide}"))
    on = [spans[c] == gaps[c] for c in (*IDS, "window")]
    crossed = (gaps["g"] > spans["s"]) & (gaps["g"] < spans["e"])
    return spans.join(gaps.hint("merge"), functools.reduce(operator.and_, on) & crossed).groupBy(spans["lang"]).agg(F.count("*").alias("n"))


@query(O.sql("SELECT lang, source, count(*) AS n, CAST(sum(n_syl) AS BIGINT) AS syl, round(avg(n_syl), 6) AS mean, CAST(min(n_syl) AS INTEGER) AS lo, CAST(max(n_syl) AS INTEGER) AS hi FROM goldtok GROUP BY lang, source", "goldtok"))
def op_agg_partial_final(spark, sf):
    return _tok(spark, sf, C.gold(spark, sf), "lang", "source").groupBy("lang", "source").agg(F.count("*").alias("n"), F.sum("n_syl").alias("syl"), F.round(F.avg("n_syl"), 6).alias("mean"), F.min("n_syl").alias("lo"), F.max("n_syl").alias("hi"))


@query(O.sql("SELECT lang, count(DISTINCT w) AS types FROM goldtok GROUP BY lang", "goldtok"))
def op_agg_distinct(spark, sf):
    return _tok(spark, sf, C.gold(spark, sf)).groupBy("lang").agg(F.count_distinct("w").alias("types"))


def _n(sql: str) -> str:
    return O.sql(f"SELECT lang, source, count(*) AS n FROM gold GROUP BY {sql}", "gold")


@query(_n("ROLLUP (lang, source)"))
def op_agg_rollup(spark, sf):
    return C.gold(spark, sf).rollup("lang", "source").agg(F.count("*").alias("n"))


@query(_n("CUBE (lang, source)"))
def op_agg_cube(spark, sf):
    return C.gold(spark, sf).cube("lang", "source").agg(F.count("*").alias("n"))


@query(_n("GROUPING SETS ((lang), (source), ())"))
def op_agg_grouping_sets(spark, sf):
    return spark.sql("SELECT lang, source, count(*) AS n FROM {gold} GROUP BY GROUPING SETS ((lang), (source), ())", gold=C.gold(spark, sf))


@query(O.sql("SELECT source, count(*) FILTER (lang = 'de') AS de, count(*) FILTER (lang = 'en') AS en, count(*) FILTER (lang = 'es') AS es, count(*) FILTER (lang = 'fr') AS fr FROM gold GROUP BY source", "gold"))
def op_agg_pivot(spark, sf):
    return C.gold(spark, sf).groupBy("source").pivot("lang", ["de", "en", "es", "fr"]).agg(F.sum(F.lit(1))).na.fill(0)


@query(O.sql("SELECT lang, arg_max(w, (length(w), w)) AS longest FROM (SELECT DISTINCT lang, w FROM goldtok) GROUP BY lang", "goldtok"))
def op_agg_max_by(spark, sf):
    return _tok(spark, sf, C.gold(spark, sf)).select("lang", "w").distinct().groupBy("lang").agg(F.max_by("w", F.struct(F.length("w"), F.col("w"))).alias("longest"))


@query()
def op_approx_vocab(spark, sf):
    return _tok(spark, sf, C.gold(spark, sf)).groupBy("lang").agg(F.approx_count_distinct("w", 0.02).alias("types"))


_FREQ = "SELECT lang, w, count(*) AS c FROM traintok GROUP BY lang, w"


def _freq(spark, sf) -> DataFrame:
    return _tok(spark, sf, C.train(spark, sf)).groupBy("lang", "w").agg(F.count("*").alias("c"))


@query(O.sql(f"SELECT * FROM (SELECT *, CAST(rank() OVER p AS INTEGER) AS rank, CAST(dense_rank() OVER p AS INTEGER) AS dense FROM ({_FREQ}) WINDOW p AS (PARTITION BY lang ORDER BY c DESC)) WHERE rank <= 40", "traintok"))
def op_win_rank_words(spark, sf):
    p = Window.partitionBy("lang").orderBy(F.desc("c"))
    return _freq(spark, sf).withColumn("rank", F.rank().over(p)).withColumn("dense", F.dense_rank().over(p)).where("rank <= 40")


@query(O.sql("SELECT lang, h, w, count(*) AS c FROM (SELECT lang, lag(w) OVER (PARTITION BY lang, doc_id, sent_no ORDER BY i) AS h, w FROM (SELECT lang, doc_id, sent_no, unnest(words) AS w, generate_subscripts(words, 1) AS i FROM test)) WHERE h IS NOT NULL GROUP BY ALL", "test"))
def op_win_lag_pairs(spark, sf):
    rows = C.test(spark, sf).select(*IDS, F.posexplode("words").alias("i", "w"))
    return rows.select("lang", F.lag("w").over(Window.partitionBy(*IDS).orderBy("i")).alias("h"), "w").where("h IS NOT NULL").groupBy("lang", "h", "w").agg(F.count("*").alias("c"))


@query(O.sql("SELECT lang, doc_id, sent_no, CAST(i - 1 AS INTEGER) AS i, CAST(c AS BIGINT) AS stop FROM (SELECT *, unnest(cuts) AS c, generate_subscripts(cuts, 1) AS i FROM test)", "test"))
def op_win_running_cuts(spark, sf):
    """Word ends as a running sum over a window, equal to the stored cuts."""
    rows = C.test(spark, sf).select(*IDS, F.posexplode("words").alias("i", "w")).withColumn("n", F.size(script.syllabify(F.col("w"))))
    return rows.select(*IDS, "i", F.sum("n").over(Window.partitionBy(*IDS).orderBy("i").rowsBetween(Window.unboundedPreceding, 0)).alias("stop"))


@query(O.sql(f"SELECT lang, w, c, CAST(ntile(4) OVER (PARTITION BY lang ORDER BY c DESC, w) AS INTEGER) AS quarter FROM ({_FREQ}) WHERE c >= 5", "traintok"))
def op_win_ntile_freq(spark, sf):
    return _freq(spark, sf).where("c >= 5").withColumn("quarter", F.ntile(4).over(Window.partitionBy("lang").orderBy(F.desc("c"), "w")))


@query(O.sql(f"SELECT * FROM ({_FREQ}) ORDER BY c DESC, lang, w LIMIT 100", "traintok"))
def op_topk_words(spark, sf):
    return _freq(spark, sf).orderBy(F.desc("c"), "lang", "w").limit(100)


@query(O.sql("SELECT * FROM bi ORDER BY c DESC, lang, h, w LIMIT 100", "bi"))
def op_topk_bigrams(spark, sf):
    return ngram.count_bigrams(C.train(spark, sf)).orderBy(F.desc("c"), "lang", "h", "w").limit(100)


def _keys(spark, sf, lang: str) -> DataFrame:
    return C.lex(spark, sf).where(F.col("lang") == lang).select("key")


def _set(word: str) -> str:
    return O.sql(f"SELECT key FROM lex WHERE lang = 'en' {word} SELECT key FROM lex WHERE lang = 'fr'", "lex")


@query(_set("UNION"))
def op_set_union_lex(spark, sf):
    return _keys(spark, sf, "en").union(_keys(spark, sf, "fr")).distinct()


@query(_set("INTERSECT"))
def op_set_intersect_lex(spark, sf):
    return _keys(spark, sf, "en").intersect(_keys(spark, sf, "fr"))


@query(_set("EXCEPT ALL"))
def op_set_except_lex(spark, sf):
    return _keys(spark, sf, "en").exceptAll(_keys(spark, sf, "fr"))


@query(O.sql("SELECT lang, count(*) AS n, count(DISTINCT words) AS n_distinct FROM gold GROUP BY lang", "gold"))
def op_dedup_sentences(spark, sf):
    rows = C.gold(spark, sf)
    kept = rows.dropDuplicates(["lang", "words"]).groupBy("lang").agg(F.count("*").alias("n_distinct"))
    return rows.groupBy("lang").agg(F.count("*").alias("n")).join(kept, "lang")


@query(O.sql("SELECT lang, doc_id, sent_no, count(*) AS n_paths, CAST(min(n_words) AS INTEGER) AS fewest FROM full_paths GROUP BY ALL", "full_paths"))
def op_recursive_paths(spark, sf):
    """Every path by a recursive common table expression. Paths grow exponentially, so listing them all is for sentences of at most 8 syllables. Sentences of the same
    length and edges have the same paths: each such lattice is walked once. The walk is as long as the lattices need: Spark's limit of rows is lifted while it is written."""
    short = C.test(spark, sf).where(F.size("syl") <= 8).select(*IDS, F.size("syl").alias("m"))
    edges = C.edges(spark, sf).select(*IDS, "s", "e").join(short, IDS)
    shapes = edges.groupBy(*IDS, "m").agg(F.array_sort(F.collect_list(F.struct("s", "e"))).alias("x"))
    shapes = cut(shapes.select(*IDS, "m", "x", F.concat_ws(" ", F.transform("x", lambda p: F.concat_ws("-", p["s"], p["e"]))).alias("shape")))
    lattices = cut(shapes.groupBy("shape").agg(F.first("m").alias("m"), F.first("x").alias("x")))
    limit = "spark.sql.cteRecursionRowLimit"
    before = spark.conf.get(limit)
    spark.conf.set(limit, "-1")
    try:
        walked = cut(
            spark.sql(
                """WITH RECURSIVE walk AS (
                     SELECT shape, m, 0 AS at, 0 AS n_words FROM {lattices}
                     UNION ALL SELECT w.shape, w.m, e.e, w.n_words + 1 FROM walk w JOIN {steps} e ON e.shape = w.shape AND e.s = w.at)
                   SELECT shape, count(*) AS n_paths, min(n_words) AS fewest FROM walk WHERE at = m GROUP BY shape""",
                lattices=lattices,
                steps=lattices.select("shape", F.inline("x")),
            )
        )
    finally:
        spark.conf.set(limit, before)
    return shapes.join(walked, "shape").select(*IDS, "n_paths", "fewest")


@query("SELECT event_type, count(*) AS n, CAST(sum(CAST(json_extract_string(props, '$.k') AS BIGINT)) AS BIGINT) AS k FROM events GROUP BY event_type")
def op_json_props(spark, sf):
    k = F.from_json("props", "k long")["k"]
    return corpus.load(spark, sf, "events").groupBy("event_type").agg(F.count("*").alias("n"), F.sum(k).alias("k"))


_HTML = r"regexp_replace(regexp_replace(regexp_replace(html, '(?s)<script.*?</script>|<style.*?</style>|<!--.*?-->', ' ', 'g'), '<[^>]*>', ' ', 'g'), '[\s&;]+', ' ', 'g')"


@query(f"""SELECT page_id, regexp_extract(html, '<html lang="([a-z]+)"', 1) AS lang, CAST(length(trim({_HTML})) AS INTEGER) AS n_chars, md5(trim({_HTML})) AS digest FROM pages""")
def op_html_text(spark, sf):
    rows = corpus.load(spark, sf, "pages").select("page_id", F.regexp_extract("html", '<html lang="([a-z]+)"', 1).alias("lang"), html_text(F.col("html")).alias("t"))
    return rows.select("page_id", "lang", F.length("t").alias("n_chars"), F.md5(F.col("t").cast("binary")).alias("digest"))


@query("SELECT conv_id, count(*) AS turns, string_agg(role, '>' ORDER BY turn, role, text) AS roles, CAST(sum(length(text)) AS BIGINT) AS n_chars FROM conversations GROUP BY conv_id")
def op_conversation_order(spark, sf):
    rows = corpus.load(spark, sf, "conversations").groupBy("conv_id").agg(F.count("*").alias("turns"), F.array_sort(F.collect_list(F.struct("turn", "role", "text"))).alias("x"), F.sum(F.length("text")).alias("n_chars"))
    return rows.select("conv_id", "turns", F.array_join(F.transform("x", lambda t: t["role"]), ">").alias("roles"), "n_chars")


@query("SELECT CAST(date_trunc('day', ts) AS TIMESTAMP) AS start, event_type, count(*) AS n FROM events GROUP BY ALL")
def op_window_tumbling(spark, sf):
    return corpus.load(spark, sf, "events").groupBy(F.window("ts", "1 day"), "event_type").agg(F.count("*").alias("n")).select(F.col("window.start").alias("start"), "event_type", "n")


@query("SELECT start, event_type, count(*) AS n FROM (SELECT event_type, unnest([time_bucket(INTERVAL '6 hours', ts) - i * INTERVAL '6 hours' FOR i IN range(0, 4)]) AS start FROM events) GROUP BY ALL")
def op_window_sliding(spark, sf):
    return corpus.load(spark, sf, "events").groupBy(F.window("ts", "1 day", "6 hours"), "event_type").agg(F.count("*").alias("n")).select(F.col("window.start").alias("start"), "event_type", "n")


@query("SELECT user_id, min(ts) AS start, max(ts) + INTERVAL '30 minutes' AS stop, count(*) AS n FROM (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS s FROM (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) < INTERVAL '30 minutes' THEN 0 ELSE 1 END AS fresh FROM events)) GROUP BY user_id, s")
def op_window_session(spark, sf):
    return corpus.load(spark, sf, "events").groupBy(F.session_window("ts", "30 minutes"), "user_id").agg(F.count("*").alias("n")).select("user_id", F.col("session_window.start").alias("start"), F.col("session_window.end").alias("stop"), "n")


_RENDER = f"array_to_string(list_transform(range(1, len(p.cuts) + 1), lambda i: array_to_string(syl[(CASE WHEN i = 1 THEN 0 ELSE p.cuts[i - 1] END) + 1:p.cuts[i]], '{script.TSHEG}')), ' ')"


@query(O.sql(f"SELECT doc_id, sent_no, CAST(nth - 1 AS INTEGER) AS rank, {_RENDER} AS words, n_words, -neg_weight AS weight FROM (SELECT *, row_number() OVER (PARTITION BY lang, doc_id, sent_no ORDER BY n_words, neg_weight, cuts) AS nth FROM three) p JOIN english t USING (lang, doc_id, sent_no)", "lex", "test", heavy=True, english="SELECT * FROM test WHERE lang = 'en'", free=O.edges("english", phrase_cut=False), **O.beam("three", "english", "free", 3, "count")))
def op_udtf_segmentations(spark, sf):
    """The three best chains of each English sentence by a table function in a lateral join."""
    lex, rows = C.lex(spark, sf).where("lang = 'en'"), C.test(spark, sf).where("lang = 'en'")
    if registered.fits(lex):
        registered.register_segmentations(spark, lex)
        return spark.sql("SELECT t.doc_id, t.sent_no, s.* FROM {rows} t, LATERAL segmentations(t.syl, 3) s", rows=rows.select("doc_id", "sent_no", "syl"))
    registered.register_segmentations(spark, None)
    rows = cut(registered.with_entries(rows, lex, phrase_cut=False).select("doc_id", "sent_no", "syl", "entries"))
    return spark.sql("SELECT t.doc_id, t.sent_no, s.* FROM {rows} t, LATERAL segmentations(t.syl, 3, t.entries) s", rows=rows)


@query(O.sql(f"SELECT doc_id, sent_no, array_to_string(list_transform(range(1, len(p.cuts) + 1), lambda i: array_to_string(syl[(CASE WHEN i = 1 THEN 0 ELSE p.cuts[i - 1] END) + 1:p.cuts[i]], '{script.TSHEG}')), ' ') AS words FROM ({O.picked('cands')}) p JOIN test t USING (lang, doc_id, sent_no) WHERE lang = 'en'", "cands"))
def op_udf_segment(spark, sf):
    lex, rows = C.lex(spark, sf).where("lang = 'en'"), C.test(spark, sf).where("lang = 'en'")
    text = script.encode(F.col("syl"), F.col("gaps"))
    if registered.fits(lex):
        return rows.select("doc_id", "sent_no", registered.segment_udf(lex)(text).alias("words"))
    return registered.with_entries(rows, lex).select("doc_id", "sent_no", registered.segment_udf(None)(text, F.col("entries")).alias("words"))


@query(O.sql(f"SELECT doc_id, sent_no, array_to_string(list_transform(range(1, len(cuts) + 1), lambda i: array_to_string(syl[(CASE WHEN i = 1 THEN 0 ELSE cuts[i - 1] END) + 1:cuts[i]], '{script.TSHEG}')), ' ') AS words, len(cuts) AS hits FROM test", "test"))
def op_sql_functions(spark, sf):
    registered.register_sql(spark)
    return spark.sql("SELECT doc_id, sent_no, render_words(syl, cuts) AS words, span_hits(cuts, cuts) AS hits FROM {rows}", rows=C.test(spark, sf))


@query(O.sql("SELECT lang, round(exp(-sum(CASE WHEN p > 0 THEN ln(p) ELSE 0.0 END) / count(*)), 4) AS perplexity FROM testpair JOIN probs USING (lang, h, w) GROUP BY lang", "testpair", "seen", "back", "unip", heavy=True, probs=O.probs("katz", "testpair")))
def op_udaf_perplexity(spark, sf):
    return registered.perplexity_udaf(ngram.sentence_logprob(C.test(spark, sf), C.staged_model(spark, sf))).withColumn("perplexity", F.round("perplexity", 4))


@query(O.sql("SELECT 'bigram' AS part, lang, count(*) AS n FROM bi GROUP BY lang UNION ALL SELECT 'history', lang, count(DISTINCT h) FROM bi GROUP BY lang UNION ALL SELECT 'unigram', lang, count(*) FROM uni GROUP BY lang", "bi", "uni"))
def op_save_load_model(spark, sf):
    """Saved and loaded again: rows of each table."""
    import uuid

    path = f"{shared_dir(spark)}/model-{uuid.uuid4().hex}"
    model_io.save_model(C.staged_model(spark, sf), path)
    m = model_io.load_model(spark, path)
    parts = [df.groupBy("lang").agg(F.count("*").alias("n")).select(F.lit(name).alias("part"), "*") for name, df in (("bigram", m.bigram), ("history", m.history), ("unigram", m.unigram))]
    return parts[0].unionByName(parts[1]).unionByName(parts[2])


@query(O.sql("SELECT lang, count(*) AS n_pairs, count(*) FILTER (b.h IS NULL) AS n_unseen, round(100.0 * count(*) FILTER (b.h IS NULL) / count(*), 6) AS rate FROM testpair LEFT JOIN (SELECT lang, h, w FROM bi) b USING (lang, h, w) GROUP BY lang", "testpair", "bi"))
def unseen_bigrams(spark, sf):
    return evaluate.unseen_bigram_rate(ngram.grams(C.test(spark, sf), 2), ngram.count_bigrams(C.train(spark, sf)))
