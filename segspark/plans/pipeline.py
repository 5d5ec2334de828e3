"""The whole method in one call: text to words."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import script
from ..operators import matching, rerank
from ..operators.ngram import Model
from ..sources.staging import cut


@dataclass(frozen=True)
class Options:
    """n: chains kept (None: all). strategy: arrow (at scale) or fold. oov, phrase_cut, prune_by, select_by, expand, pool: see the operators."""

    n: int | None = 20
    prune_by: str = "weight"
    select_by: str = "count"
    oov: str = "syllable"
    phrase_cut: bool = True
    expand: str = "word"
    strategy: str = "arrow"
    pool: str = "beam"
    max_syl: int | None = None
    profile: script.ScriptProfile = script.FOLDED
    mark: str = " "

    def __post_init__(self):
        matching.check(self.n, self.prune_by, self.select_by, self.oov, self.expand)
        if self.strategy not in ("arrow", "fold"):
            raise ValueError("strategy must be arrow or fold")


def sentences(df: DataFrame, text_col: str, ids: tuple[str, ...], profile: script.ScriptProfile) -> DataFrame:
    """ids, sent_no, syl, gaps of script text."""
    rows = script.split_sentences(df.select(*ids, text_col), text_col, profile)
    phrases = F.filter(F.transform(script.split_phrases(F.col("sent"), profile), lambda p: script.split_syllables(p, profile)), lambda s: F.size(s) > 0)
    made = script.let(phrases, lambda ph: F.struct(F.flatten(ph).alias("syl"), script.running(F.transform(ph, lambda s: F.size(s))).alias("gaps")))
    return rows.select(*ids, "sent_no", F.explode(F.filter(F.array(made), lambda x: F.size(x["syl"]) > 0)).alias("x")).select(*ids, "sent_no", "x.*")


def segment(df: DataFrame, lexicon: DataFrame, model: Model | None = None, options: Options = Options(), text_col: str = "text", ids: tuple[str, ...] = ("lang", "doc_id")) -> DataFrame:
    """ids, sent_no, cuts_stage1, cuts, words, n_words, weight, rendered. The first of ids groups lexicon and model; model None: stage 1 alone."""
    keys = (*ids, "sent_no")
    sents = sentences(df, text_col, ids, options.profile)
    if options.strategy == "arrow" and (options.expand == "syllable" or options.max_syl):
        found = matching.beam_arrow(sents, lexicon, options.n, options.prune_by, options.oov, options.phrase_cut, options.expand, options.max_syl, ids[0])
    elif options.strategy == "arrow":
        found = matching.search(sents, lexicon, options.n, options.prune_by, options.oov, options.phrase_cut, ids[0], keys)
    else:
        found = matching.search(sents, lexicon, options.n, options.prune_by, options.oov, options.phrase_cut, ids[0], keys, -1)
    found = found.withColumn("best", matching.select_best(F.col("cands"), options.select_by))
    if model is None:
        done = found.withColumn("cuts", F.col("best.cuts"))
    else:
        found = cut(found)
        chosen = rerank.rerank(found, model, keys, options.pool, options.select_by).select(*keys, F.col("cuts"))
        done = found.join(chosen, list(keys), "left")
    done = done.where(F.col("cuts").isNotNull())
    words = script.words_of(F.col("syl"), F.col("cuts"))
    return done.select(*keys, F.col("best.cuts").alias("cuts_stage1"), "cuts", words.alias("words"), F.size("cuts").alias("n_words"), (-F.col("best.neg_weight")).alias("weight"), F.array_join(words, options.mark).alias("rendered"))
