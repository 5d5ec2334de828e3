"""Accuracy and cost measures over gold and predicted cuts."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def _spans(cuts: Column) -> Column:
    """Spans as numbers: start times 2^20 plus stop."""
    starts = F.concat(F.array(F.lit(0)), F.slice(cuts, 1, F.greatest(F.size(cuts) - 1, F.lit(0))))
    return F.zip_with(starts, cuts, lambda a, b: a * F.lit(1 << 20).cast("long") + b)


def best_hits(gold: Column, cands: Column) -> Column:
    """Most gold words that any of the chains has right; the gold spans are made once."""
    from ..functions.script import let

    return let(_spans(gold), lambda g: F.array_max(F.transform(cands, lambda c: F.size(F.array_intersect(g, _spans(c["cuts"]))).cast("long"))))


def token_hits(gold: Column, pred: Column) -> Column:
    """Gold words whose start and stop are both those of a predicted word."""
    return F.size(F.array_intersect(_spans(gold), _spans(pred))).cast("long")


def boundary_hits(gold: Column, pred: Column) -> Column:
    return F.size(F.array_intersect(gold, pred)).cast("long")


def counted(rows: DataFrame, *keep: str, gold: str = "gold", pred: str = "cuts") -> DataFrame:
    """keep, n_correct, n_gold, n_pred, n_bound (boundaries right), exact (0 or 1)."""
    g, p = F.col(gold), F.col(pred)
    return rows.select(*keep, token_hits(g, p).alias("n_correct"), F.size(g).cast("long").alias("n_gold"), F.size(p).cast("long").alias("n_pred"), boundary_hits(g, p).alias("n_bound"), (g == p).cast("long").alias("exact"))


def percent(part: Column, whole: Column) -> Column:
    return F.round(100 * part / whole, 6)


def accuracy_report(counts: DataFrame, by: tuple[str, ...] = (), total: bool = False) -> DataFrame:
    """Words right, words, and their percentage, pooled over each group; with total, rollup adds the pooled total (group null)."""
    grouped = counts.rollup(*by) if total else counts.groupBy(*by)
    n, t = F.sum("n_correct"), F.sum("n_gold")
    return grouped.agg(n.alias("n_correct"), t.alias("n_gold"), percent(n, t).alias("accuracy"))


def macro_accuracy(report: DataFrame) -> DataFrame:
    """Unweighted mean of the groups' ratios."""
    return report.agg(F.round(F.avg(100 * F.col("n_correct") / F.col("n_gold")), 6).alias("macro_accuracy"))


def full_report(counts: DataFrame, by: tuple[str, ...] = ()) -> DataFrame:
    """Recall (the accuracy), precision, F1, the same of boundaries, and the rate of sentences right as a whole."""
    n, g, p, b = F.sum("n_correct"), F.sum("n_gold"), F.sum("n_pred"), F.sum("n_bound")
    return counts.groupBy(*by).agg(
        F.count("*").alias("n_sents"), n.alias("n_correct"), g.alias("n_gold"), p.alias("n_pred"), percent(n, g).alias("recall"), percent(n, p).alias("precision"),
        percent(2 * n, g + p).alias("f1"), percent(b, g).alias("boundary_recall"), percent(b, p).alias("boundary_precision"), percent(F.sum("exact"), F.count("*")).alias("exact_match"),
    )


def coverage(oov: DataFrame, by: tuple[str, ...]) -> DataFrame:
    """by, n_tokens, n_known, coverage of an oov_report."""
    t, u = F.sum("n_tokens"), F.sum("n_unknown")
    return oov.groupBy(*by).agg(t.alias("n_tokens"), (t - u).alias("n_known"), percent(t - u, t).alias("coverage"))


def unseen_bigram_rate(pairs: DataFrame, bigrams: DataFrame, by: tuple[str, ...] = ("lang",)) -> DataFrame:
    """by, n_pairs, n_unseen, rate: pairs (by, h, w) of the test against counted bigrams."""
    seen = bigrams.select(*by, "h", "w").distinct().withColumn("seen", F.lit(1))
    rows = pairs.groupBy(*by, "h", "w").agg(F.count("*").alias("k")).join(seen, [*by, "h", "w"], "left")
    n, u = F.sum("k"), F.sum(F.when(F.col("seen").isNull(), F.col("k")).otherwise(0))
    return rows.groupBy(*by).agg(n.alias("n_pairs"), u.alias("n_unseen"), percent(u, n).alias("rate"))


def perplexity(scores: DataFrame, by: tuple[str, ...] = ("lang",)) -> DataFrame:
    """Over the factors that are not zero; n_zero counts the others (any makes the true perplexity infinite)."""
    lp, n, z = F.sum("logp"), F.sum("n_pairs"), F.sum("n_zero")
    return scores.groupBy(*by).agg(n.alias("n_pairs"), z.alias("n_zero"), F.round(-lp / (n - z), 6).alias("cross_entropy"), F.round(F.exp(-lp / (n - z)), 4).alias("perplexity"))


def work_counters(cands: DataFrame, by: tuple[str, ...] = ("lang",)) -> DataFrame:
    """Edges kept, chains made, chains that survived and were pruned, sentences skipped."""
    left = F.sum(F.size("cands").cast("long"))
    return cands.groupBy(*by).agg(F.count("*").alias("n_sents"), F.sum("n_edges").alias("n_edges"), F.sum("n_made").alias("n_made"), left.alias("n_left"), (F.sum("n_made") - left).alias("n_closed_or_pruned"), F.sum(F.col("skipped").cast("long")).alias("n_skipped"))
