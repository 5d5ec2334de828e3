"""Text of a script that marks syllables and phrases but not words, as column builders; and the Latin stand-in for it.

Everything here is a narrow projection over one row: no shuffle, no Python.
"""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: The breaking and the non-breaking syllable mark, and the stroke that ends a sentence (Unicode).
TSHEG = "་"
TSHEG_NB = "༌"
SHAD = "།"


@dataclass(frozen=True)
class ScriptProfile:
    """Marks of a script, as characters. `fold` maps variants of the syllable mark to the first one; empty: the marks stay apart."""

    syllable_marks: str = TSHEG
    sentence_marks: str = SHAD
    phrase_marks: str = " "
    fold: str = ""

    def folding(self) -> ScriptProfile:
        return replace(self, fold=TSHEG_NB)


#: Splits at the breaking mark only, as reported; FOLDED repairs the non-breaking one first.
TIBETAN = ScriptProfile()
FOLDED = TIBETAN.folding()
#: The Latin stand-in once encoded looks the same.
STANDIN = TIBETAN


def let(value: Column, use) -> Column:
    """use(value) with value computed once: without it the optimizer copies a projected expression into every lambda that names it."""
    return F.get(F.transform(F.array(value), lambda v: use(v)), F.lit(0))


def _cls(marks: str) -> str:
    return "[" + "".join(f"\\x{{{ord(m):x}}}" for m in marks) + "]+"


def _filled(parts: Column) -> Column:
    return F.filter(parts, lambda x: x != "")


def fold_marks(text: Column, profile: ScriptProfile = FOLDED) -> Column:
    return F.translate(text, profile.fold, profile.syllable_marks[0] * len(profile.fold)) if profile.fold else text


def split_sentences(df: DataFrame, text_col: str = "text", profile: ScriptProfile = TIBETAN) -> DataFrame:
    """One row for each non-empty sentence: all other columns, sent_no (position among all pieces), sent. Null text: no row."""
    rest = [c for c in df.columns if c != text_col]
    pieces = F.split(F.col(text_col), _cls(profile.sentence_marks))
    return df.select(*rest, F.posexplode(pieces).alias("sent_no", "sent")).withColumn("sent", F.trim("sent")).where("sent <> ''")


def split_phrases(text: Column, profile: ScriptProfile = TIBETAN) -> Column:
    return _filled(F.split(text, _cls(profile.phrase_marks)))


def split_syllables(text: Column, profile: ScriptProfile = TIBETAN) -> Column:
    return _filled(F.split(fold_marks(text, profile), _cls(profile.syllable_marks)))


def render(syl: Column, cuts: Column, mark: str = " ", glue: str = TSHEG) -> Column:
    """Words of syl that end at cuts, syllables joined by glue, words by mark."""
    return F.array_join(words_of(syl, cuts, glue), mark)


def words_of(syl: Column, cuts: Column, glue: str = TSHEG) -> Column:
    """Array of the words' keys."""
    starts = F.concat(F.array(F.lit(0)), F.slice(cuts, 1, F.greatest(F.size(cuts) - 1, F.lit(0))))
    return F.zip_with(starts, cuts, lambda a, b: F.array_join(F.slice(syl, a + 1, b - a), glue))


# The stand-in: Latin words of several syllable-like pieces, whose white space is the hand segmentation.

#: Vowels of the stand-in's four languages.
VOWELS = "aeiouyàâäáæèéêëìíîïòóôöœùúûüÿ"
SYLLABLE = f"[^{VOWELS}]*[{VOWELS}]+(?:[^{VOWELS}]+$)?|[^{VOWELS}]+$"
SENTENCE_END = r"[.\n!?]+"
SYMBOLS = {"drop": r"[^\p{L} ]+", "keep": r"[\t\r]+"}


def clean_words(phrase: Column, symbols: str = "drop") -> Column:
    """Words of a phrase in lower case; symbols and digits are dropped or kept."""
    return _filled(F.split(F.regexp_replace(phrase, SYMBOLS[symbols], ""), " +"))


def syllabify(word: Column) -> Column:
    return F.regexp_extract_all(word, F.lit(SYLLABLE), F.lit(0))


def running(sizes: Column) -> Column:
    """Running sums of an integer array."""
    start = F.expr("cast(array() as array<int>)")
    return F.aggregate(sizes, start, lambda acc, x: F.concat(acc, F.array(x + F.coalesce(F.get(acc, F.size(acc) - 1), F.lit(0)))))


def encode(syl: Column, gaps: Column, profile: ScriptProfile = STANDIN, mark: str | None = None) -> Column:
    """Text in the script: syllables joined by the mark, a space after each phrase, the stroke at the end."""
    glue = mark or profile.syllable_marks[0]
    starts = F.concat(F.array(F.lit(0)), F.slice(gaps, 1, F.greatest(F.size(gaps) - 1, F.lit(0))))
    return F.concat(F.array_join(F.zip_with(starts, gaps, lambda a, b: F.array_join(F.slice(syl, a + 1, b - a), glue)), " "), F.lit(profile.sentence_marks[0]))
