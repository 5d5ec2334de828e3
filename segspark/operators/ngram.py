"""Bigram (and higher) models: counts, maximum likelihood, Good-Turing discounts, Katz back-off.

All are closed forms over counts: pre-aggregated shuffles, joins on the history, and tables of at most k rows for each group that are broadcast.
`by` names the grouping columns (a model for each language by default).
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.script import let

#: Boundary tokens; no word can equal them, as words hold no angle brackets.
START, END = "<s>", "</s>"
BY = ("lang",)
UNK = ("floor", "zero", "laplace")


def padded(words: Column, order: int = 2) -> Column:
    return F.concat(F.array(*[F.lit(START)] * (order - 1)), words, F.array(F.lit(END)))


def grams(sents: DataFrame, order: int, by=BY, token_col: str = "words") -> DataFrame:
    """by, h (history, order - 1 tokens joined by a space), w: one row for each position."""
    return sents.select(*by, F.explode(grams_of(F.col(token_col), order)).alias("x")).select(*by, "x.h", "x.w")


def grams_of(words: Column, order: int) -> Column:
    """Array of (h, w) over the padded words."""
    if order == 2:
        return F.arrays_zip(F.concat(F.array(F.lit(START)), words).alias("h"), F.concat(words, F.array(F.lit(END))).alias("w"))

    def each(t: Column) -> Column:
        return F.transform(F.sequence(F.lit(order), F.size(t)), lambda i: F.struct(F.array_join(F.slice(t, i - order + 1, order - 1), " ").alias("h"), F.get(t, i - 1).alias("w")))

    return let(padded(words, order), each)


def count_unigrams(sents: DataFrame, by=BY, token_col: str = "words") -> DataFrame:
    """by, w, c; the end token counts as a word, the start token only as a history."""
    return sents.select(*by, F.explode(F.concat(token_col, F.array(F.lit(END)))).alias("w")).groupBy(*by, "w").agg(F.count("*").alias("c"))


def count_bigrams(sents: DataFrame, by=BY, token_col: str = "words") -> DataFrame:
    return count_ngrams(sents, 2, by, token_col)


def count_ngrams(sents: DataFrame, order: int, by=BY, token_col: str = "words") -> DataFrame:
    return grams(sents, order, by, token_col).groupBy(*by, "h", "w").agg(F.count("*").alias("c"))


def history_counts(bigrams: DataFrame, by=BY) -> DataFrame:
    """by, h, c. Partial sums come first, so a history with a third of all tokens costs one row for each task."""
    return bigrams.groupBy(*by, "h").agg(F.sum("c").alias("c"))


def with_history(bigrams: DataFrame, by=BY) -> DataFrame:
    """by, h, w, c, hc (of the history). Counts that have hc already, so that several models may share the join, stay as they are."""
    if "hc" in bigrams.columns:
        return bigrams
    return bigrams.join(history_counts(bigrams, by).withColumnRenamed("c", "hc"), [*by, "h"]).select(*by, "h", "w", "c", "hc")


def mle_bigram(bigrams: DataFrame, by=BY) -> DataFrame:
    """by, h, w, c, p."""
    return with_history(bigrams, by).select(*by, "h", "w", "c", (F.col("c") / F.col("hc")).alias("p"))


def add_one_bigram(bigrams: DataFrame, by=BY, types: DataFrame | None = None) -> DataFrame:
    """by, h, w, p of seen pairs with one added to every count; `types` (words and the end; by, types) makes it a distribution."""
    types = bigrams.groupBy(*by).agg(F.count_distinct("w").alias("types")) if types is None else types
    return with_history(bigrams, by).join(F.broadcast(types), list(by)).select(*by, "h", "w", ((F.col("c") + 1) / (F.col("hc") + F.col("types"))).alias("p"))


def count_of_counts(bigrams: DataFrame, by=BY) -> DataFrame:
    """by, r, n: how many pairs were seen r times. Exact, as n_1 and n_2 drive every discount."""
    return bigrams.groupBy(*by, F.col("c").alias("r")).agg(F.count("*").alias("n"))


def discount_table(coc: DataFrame, k: int = 5, discount: str = "katz", on_bad: str = "one", by=BY) -> DataFrame:
    """by, r, r_star, d, guarded for 1 <= r <= k.

    discount: "katz" (renormalised), "good_turing" (the plain ratio) or "none" (1). Where a count of counts is missing, the
    denominator is not positive or d is outside (0, 1], the row is guarded: d is 1 ("one"), cut to that range
    ("clip"), or an error is raised when the row is read ("raise").
    """
    if k < 1 or discount not in ("katz", "good_turing", "none") or on_bad not in ("one", "clip", "raise"):
        raise ValueError("k must be at least 1; discount: katz, good_turing, none; on_bad: one, clip, raise")
    if not by:
        return discount_table(coc.withColumn("__g", F.lit(1)), k, discount, on_bad, ("__g",)).drop("__g")
    few = coc.where(F.col("r") <= k + 1)
    heads = few.groupBy(*by).agg(F.sum(F.when(F.col("r") == 1, F.col("n"))).alias("n1"), F.sum(F.when(F.col("r") == k + 1, F.col("n"))).alias("nk"))
    every = coc.select(*by).distinct().join(heads, list(by), "left")
    rows = every.select("*", F.explode(F.sequence(F.lit(1).cast("long"), F.lit(k).cast("long"))).alias("r"))
    rows = rows.join(few.withColumnRenamed("n", "nr"), [*by, "r"], "left").join(few.select(*by, (F.col("r") - 1).alias("r"), F.col("n").alias("nn")), [*by, "r"], "left")
    rows = rows.withColumn("r_star", (F.col("r") + 1) * F.col("nn") / F.col("nr"))
    cut = (k + 1) * F.coalesce(F.col("nk"), F.lit(0)) / F.col("n1")
    raw = {"katz": F.when(1 - cut > 0, (F.col("r_star") / F.col("r") - cut) / (1 - cut)), "good_turing": F.col("r_star") / F.col("r"), "none": F.lit(1.0)}[discount]
    rows = rows.withColumn("raw", raw)
    guarded = F.col("raw").isNull() | (F.col("raw") <= 0) | (F.col("raw") > 1)
    fixed = {"one": F.lit(1.0), "clip": F.coalesce(F.greatest(F.least("raw", F.lit(1.0)), F.lit(1e-6)), F.lit(1.0)), "raise": F.raise_error(F.concat(F.lit("illegal discount for r = "), F.col("r"))).cast("double")}[on_bad]
    return rows.select(*by, "r", "r_star", F.when(guarded, fixed).otherwise(F.col("raw")).alias("d"), guarded.alias("guarded"))


def katz_seen(bigrams: DataFrame, disc: DataFrame, by=BY) -> DataFrame:
    """by, h, w, r, p. The discount table is broadcast: k rows for each group."""
    mle = mle_bigram(bigrams, by).withColumnRenamed("c", "r")
    return mle.join(F.broadcast(disc.select(*by, "r", "d")), [*by, "r"], "left").select(*by, "h", "w", "r", (F.col("p") * F.coalesce("d", F.lit(1.0))).alias("p"))


def _unigram(c: Column, n: Column, types: Column, unk: str) -> tuple[Column, Column]:
    """Probability of a word seen c times among n of so many types, and of one never seen."""
    if unk not in UNK:
        raise ValueError(f"unk must be of {UNK}")
    if unk == "laplace":
        size = n + types + 1
        return (c + 1) / size, 1 / size
    return c / n, F.lit(0.5 if unk == "floor" else 0.0) / n


def unigram_model(unigrams: DataFrame, unk: str = "floor", by=BY) -> DataFrame:
    """by, w, c, p, p_unk (of a word never seen)."""
    p, p_unk = _unigram(F.col("c"), F.col("n"), F.col("types"), unk)
    total = unigrams.groupBy(*by).agg(F.sum("c").alias("n"), F.count("*").alias("types"))
    return unigrams.join(F.broadcast(total), list(by)).select(*by, "w", "c", p.alias("p"), p_unk.alias("p_unk"))


def backoff_weights(seen: DataFrame, unigram: DataFrame, by=BY) -> DataFrame:
    """by, h, c, backoff: left-over mass over the unseen words' lower-order mass; 0 where either is not positive."""
    rows = seen.join(unigram.select(*by, "w", F.col("p").alias("lower")), [*by, "w"])
    return _weights(rows, by)


def _weights(rows: DataFrame, by=BY) -> DataFrame:
    sums = rows.groupBy(*by, "h").agg(F.sum("r").alias("c"), F.sum("p").alias("top"), F.sum("lower").alias("low"))
    up, down = 1 - F.col("top"), 1 - F.col("low")
    return sums.select(*by, "h", "c", F.when((up > 1e-12) & (down > 1e-12), up / down).otherwise(0.0).alias("backoff"))


@dataclass
class Model:
    """bigram (by, h, w, r, p), history (by, h, c, backoff), unigram (by, w, c, p, p_unk), and the settings."""

    bigram: DataFrame
    history: DataFrame
    unigram: DataFrame
    kind: str = "katz"
    by: tuple[str, ...] = BY


def katz_model(sents: DataFrame, k: int = 5, discount: str = "katz", unk: str = "floor", on_bad: str = "one", by=BY, keep=lambda df, name: df) -> Model:
    return katz_from_counts(keep(count_bigrams(sents, by), "bigrams"), keep(count_unigrams(sents, by), "unigrams"), k, discount, unk, on_bad, by, keep)


def katz_from_counts(bigrams: DataFrame, unigrams: DataFrame, k: int = 5, discount: str = "katz", unk: str = "floor", on_bad: str = "one", by=BY, keep=lambda df, name: df, asked: DataFrame | None = None) -> Model:
    """A model of counts made before. keep(df, name) may write what several steps read: the counts feed n_r, histories and seen pairs, these the weights.
    asked: those of the counts (with_history) that will be asked for; the table of seen pairs holds them alone, the weights are of all."""
    disc = keep(discount_table(count_of_counts(bigrams, by), k, discount, on_bad, by), "discounts")
    seen = keep(katz_seen(bigrams, disc, by), "bigram")
    uni = keep(unigram_model(unigrams, unk, by), "unigram")
    return Model(seen if asked is None else katz_seen(asked, disc, by), keep(backoff_weights(seen, uni, by), "history"), uni, "katz", tuple(by))


def katz_variants(pairs: DataFrame, bigrams: DataFrame, unigrams: DataFrame, settings: list[tuple], coc: DataFrame | dict[str, DataFrame], by=BY, keep=lambda df, name: df) -> DataFrame:
    """pairs (by, h, w, ..., distinct by these) with ps: the probability under each setting (k, discount, unk), as katz_from_counts and katz_prob give it.

    A setting may name as a fourth its column of counts in bigrams and unigrams (of a part of the corpus, 0 where the part has none); by default "c". Settings differ in columns
    of one table, so counts are read and joined once for all of them; the discounts, a few rows a group, are broadcast as arrays. coc: the count of counts of all bigrams, for
    several columns of counts by column.
    """
    keys, settings = list(by), [(*x, "c")[:4] for x in settings]
    cols, lows = list(dict.fromkeys(x[3] for x in settings)), list(dict.fromkeys(x[2:] for x in settings))
    coc = coc if isinstance(coc, dict) else {cols[0]: coc}
    totals = unigrams.groupBy(*by).agg(*[F.sum(c).alias(f"n_{c}") for c in cols], *[F.sum((F.col(c) > 0).cast("long")).alias(f"t_{c}") for c in cols])
    formulas = [_unigram(F.col(c), F.col(f"n_{c}"), F.col(f"t_{c}"), u) for u, c in lows]
    words = keep(unigrams.join(F.broadcast(totals), keys).select(*by, "w", F.array(*[F.when(F.col(c) > 0, p) for (p, _), (_, c) in zip(formulas, lows, strict=True)]).alias("p1")), "words")
    unk = totals.select(*by, F.array(*[F.when(F.col(f"n_{c}") > 0, p) for (_, p), (_, c) in zip(formulas, lows, strict=True)]).alias("unk"))
    disc = None
    for i, (k, discount, _, c) in enumerate(settings):
        ds = F.transform(F.array_sort(F.collect_list(F.struct("r", "d"))), lambda x: x["d"])
        one = discount_table(coc[c], k, discount, by=by).groupBy(*by).agg(ds.alias(f"d_{i}"))
        disc = one if disc is None else disc.join(one, keys, "full_outer")
    disc = keep(disc, "discounts")

    def d(i: int) -> Column:
        c = F.col(settings[i][3])
        return F.coalesce(F.when((c > 0) & (c <= settings[i][0]), F.get(f"d_{i}", (c - 1).cast("int"))), F.lit(1.0))

    each = range(len(settings))
    rows = bigrams.join(words, [*by, "w"]).join(F.broadcast(disc), keys, "left")
    sums = rows.groupBy(*by, "h").agg(
        *[F.sum(c).alias(f"h_{c}") for c in cols], *[F.sum(F.col(settings[i][3]) * d(i)).alias(f"top_{i}") for i in each], *[F.sum(F.when(F.col(c) > 0, F.get("p1", F.lit(j)))).alias(f"low_{j}") for j, (_, c) in enumerate(lows)],
    )

    def weight(i: int) -> Column:
        up, down = 1 - F.col(f"top_{i}") / F.col(f"h_{settings[i][3]}"), 1 - F.col(f"low_{lows.index(settings[i][2:])}")
        return F.when(F.col(f"h_{settings[i][3]}") > 0, F.when((up > 1e-12) & (down > 1e-12), up / down).otherwise(0.0))

    back = keep(sums.select(*by, "h", *[f"h_{c}" for c in cols], F.array(*[weight(i) for i in each]).alias("backs")), "histories")
    found = pairs.join(bigrams.select(*by, "h", "w", *cols), [*by, "h", "w"], "left").join(back, [*by, "h"], "left").join(words, [*by, "w"], "left").join(F.broadcast(unk), keys, "left").join(F.broadcast(disc), keys, "left")

    def prob(i: int) -> Column:
        c, j = F.col(settings[i][3]), F.lit(lows.index(settings[i][2:]))
        lower = F.coalesce(F.get("backs", F.lit(i)), F.lit(1.0)) * F.coalesce(F.get("p1", j), F.get("unk", j), F.lit(0.0))
        return F.when(c > 0, c / F.col(f"h_{settings[i][3]}") * d(i)).otherwise(lower)

    return found.select(*pairs.columns, F.array(*[prob(i) for i in each]).alias("ps"))


def mle_from_counts(bigrams: DataFrame, unigrams: DataFrame, by=BY, asked: DataFrame | None = None) -> Model:
    seen = mle_bigram(bigrams if asked is None else asked, by).withColumnRenamed("c", "r")
    hist = history_counts(bigrams, by).withColumn("backoff", F.lit(0.0))
    return Model(seen, hist, unigram_model(unigrams, "zero", by), "mle", tuple(by))


def mle_model(sents: DataFrame, by=BY) -> Model:
    return mle_from_counts(count_bigrams(sents, by), count_unigrams(sents, by), by)


def add_one_from_counts(bigrams: DataFrame, unigrams: DataFrame, by=BY, asked: DataFrame | None = None) -> Model:
    """An unseen pair has 1 / (c(h) + types), an unseen history 1 / types: a constant for each history. Every word, and the end, ends a pair, so unigrams are the types."""
    types = unigrams.groupBy(*by).agg(F.count("*").alias("types"))
    hist = history_counts(bigrams, by).join(F.broadcast(types), list(by)).select(*by, "h", "c", (1 / (F.col("c") + F.col("types"))).alias("backoff"))
    uni = unigrams.join(F.broadcast(types), list(by)).select(*by, "w", "c", F.lit(1.0).alias("p"), F.lit(1.0).alias("p_unk"), (1 / F.col("types")).alias("p_new"))
    return Model(add_one_bigram(bigrams if asked is None else asked, by, types).withColumn("r", F.lit(1).cast("long")), hist, uni, "add_one", tuple(by))


def add_one_model(sents: DataFrame, by=BY) -> Model:
    return add_one_from_counts(count_bigrams(sents, by), count_unigrams(sents, by), by)


def unigram_from_counts(unigrams: DataFrame, unk: str = "floor", by=BY) -> Model:
    uni = unigram_model(unigrams, unk, by)
    none = uni.limit(0)
    return Model(none.select(*by, F.col("w").alias("h"), "w", F.col("c").alias("r"), "p"), none.select(*by, F.col("w").alias("h"), "c", F.col("p").alias("backoff")), uni, "unigram", tuple(by))


def unigram_only(sents: DataFrame, unk: str = "floor", by=BY) -> Model:
    return unigram_from_counts(count_unigrams(sents, by), unk, by)


def katz_prob(pairs: DataFrame, model: Model) -> DataFrame:
    """pairs (by, h, w, ...) with p. Three equi-joins; the planner broadcasts what it knows to be small and shuffles the rest."""
    by = list(model.by)
    unk = model.unigram.groupBy(*by).agg(F.max("p_new" if model.kind == "add_one" else "p_unk").alias("p_unk"))
    rows = pairs.join(model.bigram.select(*by, "h", "w", F.col("p").alias("p2")), [*by, "h", "w"], "left")
    rows = rows.join(model.history.select(*by, "h", "backoff"), [*by, "h"], "left").join(F.broadcast(unk), by, "left")
    rows = rows.join(model.unigram.select(*by, "w", F.col("p").alias("p1")), [*by, "w"], "left")
    if model.kind == "add_one":
        lower = F.coalesce("backoff", "p_unk", F.lit(1.0))
    else:
        lower = F.coalesce("backoff", F.lit(1.0)) * F.coalesce("p1", "p_unk", F.lit(0.0))
    if model.kind == "mle":
        lower = F.lit(0.0)
    return rows.withColumn("p", F.coalesce("p2", lower)).drop("p2", "p1", "backoff", "p_unk")


def score(pairs: DataFrame, model: Model, ids: list[str]) -> DataFrame:
    """ids, n_zero (factors of probability 0), logp (sum of the others' natural logs), n_pairs. Distinct pairs are looked up once."""
    by = list(model.by)
    probs = katz_prob(pairs.select(*by, "h", "w").distinct(), model)
    rows = pairs.join(probs, [*by, "h", "w"])
    return rows.groupBy(*ids).agg(F.sum((F.col("p") <= 0).cast("long")).alias("n_zero"), F.sum(F.when(F.col("p") > 0, F.ln("p")).otherwise(0.0)).alias("logp"), F.count("*").alias("n_pairs"))


def pairs_of(words: Column, end_token: bool = True) -> Column:
    """Array of (h, w) over the padded words; without the end token the product stops at the last word."""
    toks = F.concat(F.array(F.lit(START)), words, F.array(F.lit(END)) if end_token else F.expr("cast(array() as array<string>)"))
    return let(toks, lambda t: F.transform(F.sequence(F.lit(1), F.size(t) - 1), lambda i: F.struct(F.get(t, i - 1).alias("h"), F.get(t, i).alias("w"))))


def sentence_logprob(sents: DataFrame, model: Model, ids: tuple[str, ...] = ("lang", "doc_id", "sent_no"), end_token: bool = True) -> DataFrame:
    rows = sents.select(*ids, F.explode(pairs_of(F.col("words"), end_token)).alias("x")).select(*ids, "x.h", "x.w")
    return score(rows, model, list(ids))


def pair_report(sents: DataFrame, model: Model, token_col: str = "words") -> DataFrame:
    """by, h, w, k (times), p, seen: every pair of the padded sentences once; what needs no sentence is a sum over these."""
    by = list(model.by)
    pairs = grams(sents, 2, by, token_col).groupBy(*by, "h", "w").agg(F.count("*").alias("k"))
    known = model.bigram.select(*by, "h", "w", F.lit(True).alias("seen"))
    return katz_prob(pairs, model).join(known, [*by, "h", "w"], "left").withColumn("seen", F.coalesce("seen", F.lit(False)))


def check_identity(coc: DataFrame, disc: DataFrame, by=BY) -> DataFrame:
    """by, mass (sum of r n_r (1 - d_r), the pairs' worth taken from seen ones), n1, whole (no discount is guarded): whole means that mass is n1."""
    rows = disc.join(coc, [*by, "r"], "left")
    once = coc.where("r = 1").select(*by, F.col("n").alias("n1"))
    taken = rows.groupBy(*by).agg(F.sum(F.col("r") * F.coalesce("n", F.lit(0)) * (1 - F.col("d"))).alias("mass"), (~F.bool_or("guarded")).alias("whole"))
    return taken.join(once, list(by), "left").select(*by, "mass", F.coalesce("n1", F.lit(0)).alias("n1"), "whole")


def check_model(model: Model) -> DataFrame:
    """by, h, mass: probability of all words after each history; 1 unless discounting is off or the policy adds mass."""
    by = list(model.by)
    rows = model.bigram.join(model.unigram.select(*by, "w", F.col("p").alias("lower")), [*by, "w"]).groupBy(*by, "h").agg(F.sum("p").alias("top"), F.sum("lower").alias("low"))
    return rows.join(model.history, [*by, "h"]).select(*by, "h", (F.col("top") + F.col("backoff") * (1 - F.col("low"))).alias("mass"))


def katz_ngram(sents: DataFrame, order: int = 3, k: int = 5, discount: str = "katz", unk: str = "floor", by=BY, asked: DataFrame | None = None, keep=lambda df, name: df) -> list[DataFrame]:
    """General recursive back-off: level 1 is (by, w, p, p_unk), level m (by, h, w, p, backoff) with h of m - 1 tokens. The loop is over orders, so the first levels are the model of
    a lower order. asked: sentences whose histories alone are wanted; the counts of others are left out after the discounts (a history's shorter form is asked for with it)."""
    levels = [keep(unigram_model(count_unigrams(sents, by), unk, by).select(*by, "w", "p", "p_unk"), "level1")]
    for m in range(2, order + 1):
        counts = keep(count_ngrams(sents, m, by), f"counts{m}")
        disc = discount_table(count_of_counts(counts, by), k, discount, by=by)
        if asked is not None:
            counts = counts.join(grams(asked, m, by).select(*by, "h").distinct(), [*by, "h"], "left_semi")
        seen = katz_seen(counts, disc, by)
        if m == 2:
            rows = seen.join(levels[0].select(*by, "w", F.col("p").alias("lower")), [*by, "w"])
        else:
            short = F.substring_index("h", " ", -(m - 2))
            rows = seen.withColumn("g", short).join(levels[-1].select(*by, F.col("h").alias("g"), "w", F.col("p").alias("lower")), [*by, "g", "w"])
        rows = keep(rows.select(*by, "h", "w", "r", "p", "lower"), f"seen{m}")
        levels.append(keep(rows.select(*by, "h", "w", "p").join(_weights(rows, by).drop("c"), [*by, "h"]), f"level{m}"))
    return levels


def ngram_logprob(sents: DataFrame, levels: list[DataFrame], ids: tuple[str, ...] = ("lang", "doc_id", "sent_no"), by=BY) -> DataFrame:
    """ids, n_zero, logp, n_pairs under katz_ngram: each gram backs off until a level knows it."""
    order = len(levels)
    rows = sents.select(*ids, F.explode(grams_of(F.col("words"), order)).alias("x")).select(*ids, "x.h", "x.w")
    ask = rows.select(*by, "h", "w").distinct().withColumn("mult", F.lit(1.0)).withColumn("p", F.lit(None).cast("double")).withColumn("g", F.col("h"))
    for m in range(order, 1, -1):
        table = levels[m - 1]
        ask = ask.join(table.select(*by, F.col("h").alias("g"), "w", F.col("p").alias("pm")), [*by, "g", "w"], "left").join(table.select(*by, F.col("h").alias("g"), "backoff").distinct(), [*by, "g"], "left")
        ask = ask.withColumn("p", F.coalesce("p", F.col("mult") * F.col("pm"))).withColumn("mult", F.col("mult") * F.coalesce("backoff", F.lit(1.0))).drop("pm", "backoff")
        ask = ask.withColumn("g", F.substring_index("g", " ", -(m - 2)) if m > 2 else F.lit(""))
    unk = levels[0].groupBy(*by).agg(F.max("p_unk").alias("p_unk"))
    ask = ask.join(levels[0].select(*by, "w", F.col("p").alias("p1")), [*by, "w"], "left").join(F.broadcast(unk), list(by), "left")
    probs = ask.select(*by, "h", "w", F.coalesce("p", F.col("mult") * F.coalesce("p1", "p_unk", F.lit(0.0))).alias("p"))
    done = rows.join(probs, [*by, "h", "w"])
    return done.groupBy(*ids).agg(F.sum((F.col("p") <= 0).cast("long")).alias("n_zero"), F.sum(F.when(F.col("p") > 0, F.ln("p")).otherwise(0.0)).alias("logp"), F.count("*").alias("n_pairs"))
