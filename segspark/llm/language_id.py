"""Op 10. Language identification by segmentation-marginalised unigrams.

The pieces are those of a fixed public vocabulary (never trained here). Per language, piece probabilities come from
the words of all labelled training documents, each cut by the vocabulary's own tokenizer, with additive smoothing. A text's
probability is the product over its words of the sum over all segmentations of the word into pieces, by the forward
recursion, rescaled on the way so that words of any length keep their sums. As pieces never cross white space, a word's vector of
log sums (one value a language) is worked out once for each Python worker (a cache of bounded size) and a document is a sum of vectors, so
cost follows distinct words. Substrings meet the vocabulary by 64-bit rolling hashes, all words of a length at once.

Words: lower case, letters only. A letter outside the vocabulary costs the same in every language. Prediction: the language with
the largest posterior under even priors; score: that posterior.

The vocabulary is read once on the driver (VOCABULARY, or the session's spark.segspark.vocabulary.pieces) and broadcast, so
executors need no file.

Null text, or one without a letter: `und`, score 0. Null lang: not learned from. No training rows: `und` for all.
Repeated rows: each counts. Empty table: empty result. Extra columns are ignored. Counts that reach the driver are
bounded by languages times vocabulary.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import load

VOCABULARY = "/opt/tokenizers/piece_bpe_32k.model"
SMOOTH = 0.1
MARK = "▁"
UNSEEN = 1e-7
CACHED = 400_000
CHUNK = 300_000
#: Sums below TINY are scaled up by its inverse.
TINY = 1e-100


def vocabulary_of(spark: SparkSession) -> bytes:
    with open(spark.conf.get("spark.segspark.vocabulary.pieces", VOCABULARY), "rb") as f:
        return f.read()


def processor(vocabulary: bytes):
    import sentencepiece

    return sentencepiece.SentencePieceProcessor(model_proto=vocabulary)


def letters(word: str) -> str:
    return word if word.isalpha() else "".join(filter(str.isalpha, word))


def chunks(texts: list) -> Iterator[list[tuple[int, list[str]]]]:
    """Documents' words, some documents at a time."""
    now, n = [], 0
    for i, t in enumerate(texts):
        words = t.lower().split() if t else []
        now.append((i, words))
        n += len(words)
        if n > CHUNK:
            yield now
            now, n = [], 0
    yield now


def piece_counts(train: DataFrame, vocabulary: bytes) -> DataFrame:
    """lang, piece, n over all rows of train (lang, text)."""
    shared = train.sparkSession.sparkContext.broadcast(vocabulary)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sp = processor(shared.value)
        counts: dict[str, Counter] = {}

        def pieces(words: Counter) -> Counter:
            sums: Counter = Counter()
            plain: Counter = Counter()
            for word, n in words.items():
                if word := letters(word):
                    plain[word] += n
            for ids, n in zip(sp.encode(list(plain), num_threads=1), plain.values(), strict=True):
                for i in ids:
                    sums[i] += n
            return sums

        seen: dict[str, Counter] = {}
        for batch in batches:
            for lang, text in zip(batch.column("lang").to_pylist(), batch.column("text").to_pylist(), strict=True):
                own = seen.setdefault(lang, Counter())
                own.update(text.lower().split())
                if len(own) > CACHED // 4:
                    counts.setdefault(lang, Counter()).update(pieces(seen.pop(lang)))
        for lang, own in seen.items():
            counts.setdefault(lang, Counter()).update(pieces(own))
        rows = [(lang, i, n) for lang, c in counts.items() for i, n in c.items()]
        yield pa.RecordBatch.from_arrays([pa.array([r[0] for r in rows], pa.string()), pa.array([r[1] for r in rows], pa.int32()), pa.array([r[2] for r in rows], pa.int64())], names=["lang", "piece", "n"])

    rows = train.where(F.col("lang").isNotNull() & F.col("text").isNotNull()).select("lang", "text")
    return rows.mapInArrow(run, "lang string, piece int, n long").groupBy("lang", "piece").agg(F.sum("n").alias("n"))


class Model:
    """Languages, and a matrix of piece probabilities, pieces by languages."""

    def __init__(self, langs: list[str], p: np.ndarray, vocabulary: bytes):
        self.langs, self.p, self.vocabulary = langs, p, vocabulary


def estimate(counts: list[tuple[str, int, int]], vocabulary: bytes) -> Model:
    langs = sorted({c[0] for c in counts})
    at = {lang: i for i, lang in enumerate(langs)}
    table = np.full((processor(vocabulary).get_piece_size(), len(langs)), SMOOTH)
    for lang, piece, c in counts:
        table[piece, at[lang]] += c
    return Model(langs, table / table.sum(axis=0), vocabulary)


def rolled(h: np.ndarray, letter: np.ndarray) -> np.ndarray:
    """The hash of a string from that of all but its last letter."""
    h = (h ^ letter) * np.uint64(0x9E3779B97F4A7C15)
    return h ^ (h >> np.uint64(32))


class Pieces:
    """The vocabulary's pieces by hash; a table of bits turns nearly all other strings away."""

    def __init__(self, ids: dict[str, int]):
        self.longest = max(map(len, ids))
        with np.errstate(over="ignore"):
            keys = np.array([self._hash(p) for p in ids], np.uint64)
        order = np.argsort(keys)
        self.keys, self.ids = keys[order], np.fromiter(ids.values(), np.int64, len(ids))[order]
        self.maybe = np.zeros(1 << 20, bool)
        self.maybe[(keys >> np.uint64(44)).astype(np.int64)] = True

    @staticmethod
    def _hash(piece: str) -> np.uint64:
        h = np.ones(1, np.uint64)
        for c in piece:
            h = rolled(h, np.uint64(ord(c)))
        return h[0]

    def find(self, h: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Places of h that are pieces, and their ids."""
        at = np.flatnonzero(self.maybe[(h >> np.uint64(44)).astype(np.int64)])
        if not len(at):
            return at, at
        k = np.minimum(np.searchsorted(self.keys, h[at]), len(self.keys) - 1)
        hit = self.keys[k] == h[at]
        return at[hit], self.ids[k[hit]]


def pieces_of(vocabulary: bytes) -> Pieces:
    sp = processor(vocabulary)
    return Pieces({sp.id_to_piece(i): i for i in range(sp.get_piece_size()) if not (sp.is_control(i) or sp.is_unknown(i) or sp.is_byte(i))})


def forward(words: list[str], p: np.ndarray, pieces: Pieces) -> np.ndarray:
    """Log of the sum over all segmentations, words by languages; p: pieces by languages."""
    out = np.zeros((len(words), p.shape[1]))
    lengths: dict[int, list[int]] = {}
    for row, word in enumerate(words):
        if word:
            lengths.setdefault(len(word) + 1, []).append(row)
    with np.errstate(over="ignore"):
        for n, rows in lengths.items():
            letter = np.array([MARK + words[r] for r in rows], dtype=f"U{n}").view(np.uint32).reshape(len(rows), n).astype(np.uint64)
            alpha = {0: np.ones((len(rows), p.shape[1]))}  # sums of the prefixes ahead, up to the longest piece
            scale = np.zeros_like(alpha[0])
            for j in range(n):
                now = alpha.pop(j)
                low = now < TINY
                if low.any():
                    up = np.where(low, 1 / TINY, 1.0)
                    scale += np.log(up)
                    now = now * up
                    alpha = {i: a * up for i, a in alpha.items()}
                h = np.ones(len(rows), np.uint64)
                for i in range(j + 1, min(n, j + pieces.longest) + 1):
                    h = rolled(h, letter[:, i - 1])
                    at, ids = pieces.find(h)
                    if i == j + 1:
                        none = np.ones(len(rows), bool)
                        none[at] = False
                        more = alpha.setdefault(i, np.zeros_like(now))
                        more[none] += now[none] * UNSEEN
                    if len(at):
                        alpha.setdefault(i, np.zeros_like(now))[at] += now[at] * p[ids]
            out[rows] = np.log(alpha[n]) - scale
    return out


def predict(docs: DataFrame, model: Model, keep: tuple[str, ...] = ()) -> DataFrame:
    """doc_id, keep, lang_pred, score for every row."""
    shared = docs.sparkSession.sparkContext.broadcast((model.langs, model.p, model.vocabulary))  # vocabulary times languages, and the vocabulary
    kept = docs.select("doc_id", *keep)
    names = kept.columns
    schema = f"{', '.join(f'`{f.name}` {f.dataType.simpleString()}' for f in kept.schema)}, lang_pred string, score double"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = Model(*shared.value)
        pieces = pieces_of(model.vocabulary) if model.langs else None
        cache: dict[str, int] = {}  # rows of the table by word as it stands, and by its letters
        known_rows: dict[str, int] = {}
        table = np.zeros((1024, len(model.langs) + 1))
        for batch in batches:
            texts = batch.column("text").to_pylist()
            sums = np.zeros((len(texts), len(model.langs) + 1))
            for part in chunks(texts) if model.langs else ():
                if len(cache) > CACHED:
                    cache.clear()
                    known_rows.clear()
                new = list(set().union(*(w for _, w in part)) - cache.keys())
                plain = [letters(w) for w in new]
                todo = list(set(plain) - known_rows.keys())
                base = len(known_rows)
                if base + len(todo) > len(table):
                    table = np.vstack([table, np.zeros((max(len(table), len(todo)), table.shape[1]))])
                table[base : base + len(todo), :-1] = forward(todo, model.p, pieces)
                table[base : base + len(todo), -1] = [bool(w) for w in todo]
                known_rows.update(zip(todo, range(base, base + len(todo)), strict=True))
                cache.update(zip(new, map(known_rows.__getitem__, plain), strict=True))
                for i, words in part:
                    if words:
                        sums[i] = table[np.fromiter(map(cache.__getitem__, words), np.int64, len(words))].sum(axis=0)
            known = sums[:, -1] > 0
            if model.langs:
                logs = sums[:, :-1]
                best = logs.argmax(axis=1)
                score = np.where(known, 1 / np.exp(logs - logs.max(axis=1, keepdims=True)).sum(axis=1), 0.0)
            else:
                best, score = np.zeros(len(texts), int), np.zeros(len(texts))
            preds = [model.langs[b] if k else "und" for b, k in zip(best, known, strict=True)]
            yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in names), pa.array(preds, pa.string()), pa.array(score, pa.float64())], names=[*names, "lang_pred", "score"])

    return docs.select(*kept.columns, "text").mapInArrow(run, schema)


def fit(train: DataFrame, vocabulary: bytes | None = None) -> Model:
    """From all rows of train; what is collected has at most languages times vocabulary rows."""
    vocabulary = vocabulary or vocabulary_of(train.sparkSession)
    got = piece_counts(train, vocabulary).toArrow().to_pydict()
    return estimate(list(zip(got["lang"], got["piece"], got["n"], strict=True)), vocabulary)


def fold(docs: DataFrame) -> DataFrame:
    return docs.withColumn("held_out", F.crc32(F.coalesce(F.col("doc_id").cast("string"), F.lit("")).cast("binary")) % 3 == 1)


def op10_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = fold(load(spark, sf_dir, "documents").select("doc_id", "text", "lang"))
    model = fit(docs.where(~F.col("held_out")))
    return predict(docs, model, keep=("held_out",))
