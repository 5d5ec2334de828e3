"""Op 4. Quality by nearest-neighbour voting in a latent-semantic space.

Terms are pairs of neighbouring byte classes (single letters keep their identity, digits, marks and the rest are
grouped) and words that repeat the one before or the one before that, counted over the whole text; counts are damped, weighted by inverse document frequency and normed, and a
truncated singular value decomposition of the labelled sample gives the latent space. The labelled vectors are broadcast
(at most SAMPLE rows of DIMENSIONS numbers: 2 MB); every document's cosine with all of them is an exact blocked matrix product,
and the NEAREST labels vote with their similarity, sharpened, as weight.

The classifier is fitted on a bounded sample: SAMPLE labelled rows, half of each class where there are enough, chosen by the hash of the id. Votes
are weighted back to the classes' shares among all labelled training rows. Scoring covers every document.

Null or empty text: no terms, the score is the training rows' share of label 1 (0.5 without any). Labels with a null
are left out; with repeated labels of an id each counts. Empty tables: empty result. Extra columns are ignored.
"""

from __future__ import annotations

import operator
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import load

SAMPLE = 4096
DIMENSIONS = 64
NEAREST = 24
SHARP = 12.0
THRESHOLD = 0.3
CODES = 64
#: Terms besides the pairs: words equal to the word before, and to the one before that.
REPEATS = 2
#: A repeated word weighs as much as the pairs of a word.
PAIRS_A_WORD = 6
TERMS = CODES * CODES + REPEATS
BLOCK = 512


def byte_classes() -> np.ndarray:
    table = np.full(256, 62, np.uint8)  # other marks
    table[ord("a") : ord("z") + 1] = np.arange(26)
    table[ord("A") : ord("Z") + 1] = np.arange(26, 52)
    table[ord("0") : ord("9") + 1] = 52
    table[128:192] = 60
    table[192:] = 61
    for i, marks in enumerate((" \t\r", "\n", ".", ",", "!", "|", "'\"-")):
        for m in marks:
            table[ord(m)] = 53 + i
    return table


def terms(texts: list) -> np.ndarray:
    """Counts of pairs of byte classes and of repeated words, texts by TERMS."""
    lut = byte_classes().astype(np.int64)
    out = np.zeros((len(texts), TERMS), np.float32)
    for i, t in enumerate(texts):
        if t:
            c = lut[np.frombuffer(t.encode("utf-8", "surrogatepass"), np.uint8)]
            out[i, : CODES * CODES] = np.bincount(c[:-1] * CODES + c[1:], minlength=CODES * CODES)
            words = t.split()
            for k in range(REPEATS):
                out[i, CODES * CODES + k] = PAIRS_A_WORD * sum(map(operator.eq, words, words[k + 1 :]))
    return out


class Space:
    """Term weights, the projection, and the labelled vectors with their votes."""

    def __init__(self, counts: np.ndarray, labels: np.ndarray, share: float, seed: int = 7):
        self.share = share
        self.idf = np.log((1 + len(counts)) / (1 + (counts > 0).sum(axis=0))).astype(np.float32) + 1
        self.basis = np.zeros((counts.shape[1], 1), np.float32)
        self.labels = labels.astype(np.float64)
        if len(counts):
            x = self._weigh(counts)
            rng = np.random.default_rng(seed)
            k = min(DIMENSIONS, len(counts))
            q = np.linalg.qr(x @ rng.standard_normal((x.shape[1], k + 16)).astype(np.float32))[0]
            for _ in range(4):
                q = np.linalg.qr(x @ np.linalg.qr(x.T @ q)[0])[0]
            self.basis = np.linalg.svd(q.T @ x, full_matrices=False)[2][:k].T.astype(np.float32)
            del x
        self.vectors = self.project(counts)
        ones = max(self.labels.mean(), 1e-9) if len(labels) else 0.5
        self.votes = np.where(self.labels == 1, share / ones, (1 - share) / max(1 - ones, 1e-9))

    def _weigh(self, counts: np.ndarray) -> np.ndarray:
        x = counts / np.maximum(counts.sum(axis=1, keepdims=True), 1)
        np.sqrt(x, out=x)  # in place: the sample's matrix is the driver's largest
        x *= self.idf
        x /= np.maximum(np.sqrt(np.einsum("ij,ij->i", x, x))[:, None], 1e-12)
        return x

    def project(self, counts: np.ndarray) -> np.ndarray:
        y = self._weigh(counts) @ self.basis
        return y / np.maximum(np.linalg.norm(y, axis=1, keepdims=True), 1e-12)

    def score(self, counts: np.ndarray) -> np.ndarray:
        out = np.full(len(counts), self.share)
        if not len(self.labels):
            return out
        k = min(NEAREST, len(self.labels))
        for at in range(0, len(counts), BLOCK):
            block = counts[at : at + BLOCK]
            cos = self.project(block) @ self.vectors.T
            near = np.argpartition(-cos, k - 1, axis=1)[:, :k]
            got = np.take_along_axis(cos, near, axis=1).astype(np.float64)
            w = np.exp(SHARP * (got - got.max(axis=1, keepdims=True))) * np.maximum(got, 1e-6) * self.votes[near]
            vote = (w * self.labels[near]).sum(axis=1) / w.sum(axis=1)
            out[at : at + BLOCK] = np.where(block.sum(axis=1) > 0, vote, self.share)
        return np.clip(out, 0.0, 1.0)


def held_out() -> F.Column:
    return F.crc32(F.coalesce(F.col("doc_id").cast("string"), F.lit("")).cast("binary")) % 5 == 0


def fit(docs: DataFrame, labels: DataFrame, sample: int = SAMPLE) -> Space:
    """Only the sample's ids are broadcast and only its counts are collected."""
    known = labels.select("doc_id", "quality").where(F.col("quality").isin(0, 1) & F.col("doc_id").isNotNull() & ~held_out())
    sums = {r["quality"]: r["n"] for r in known.groupBy("quality").agg(F.count("*").alias("n")).collect()}
    share = sums.get(1, 0) / sum(sums.values()) if sums else 0.5
    # half of each class, or the other class's rest
    want = {q: min(sums.get(q, 0), max(sample // 2, sample - sums.get(1 - q, 0))) for q in (0, 1)}
    picked = None
    for q, n in want.items():
        part = known.where(F.col("quality") == q).orderBy(F.xxhash64("doc_id"), "doc_id").limit(n)
        picked = part if picked is None else picked.unionByName(part)
    rows = docs.select("doc_id", "text").where(~held_out()).join(F.broadcast(picked), "doc_id").select("doc_id", "quality", "text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            counts = terms(batch.column("text").to_pylist())
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("quality"), pa.array([x.astype(np.float16 if x.max() < 2048 else np.float32).tobytes() for x in counts], pa.binary())], names=["doc_id", "quality", "counts"])

    got = rows.mapInArrow(run, f"doc_id {dict(rows.dtypes)['doc_id']}, quality {dict(rows.dtypes)['quality']}, counts binary").toArrow().sort_by([("doc_id", "ascending"), ("quality", "ascending")])
    counts = np.zeros((got.num_rows, TERMS), np.float32)
    for i, b in enumerate(got.column("counts")):
        raw = b.as_buffer()
        counts[i] = np.frombuffer(raw, np.float16 if raw.size == 2 * TERMS else np.float32)
    marks = np.array(got.column("quality").to_pylist(), np.int64)
    del got
    return Space(counts, marks, share)


def scored(docs: DataFrame, space: Space, keep: list[str]) -> DataFrame:
    """keep and score of every row."""
    shared = docs.sparkSession.sparkContext.broadcast(vars(space))
    kept = docs.select(*keep)
    names = kept.columns
    text = "text" if "text" in names else "__text"
    schema = f"{', '.join(f'`{f.name}` {f.dataType.simpleString()}' for f in kept.schema)}, __score double"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        space = Space.__new__(Space)
        vars(space).update(shared.value)
        for batch in batches:
            texts = batch.column(text).to_pylist()
            parts = [space.score(terms(texts[i : i + BLOCK])) for i in range(0, len(texts), BLOCK)]
            score = np.concatenate(parts) if parts else np.zeros(0)
            yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in names), pa.array(score, pa.float64())], names=[*names, "__score"])

    return docs.select(*keep, *([] if text == "text" else [F.col("text").alias(text)])).mapInArrow(run, schema)


def predicted(score: F.Column) -> F.Column:
    return (score >= THRESHOLD).cast("int")


def op4_latent_neighbours(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = load(spark, sf_dir, "documents")
    space = fit(docs, load(spark, sf_dir, "labels"))
    rows = scored(docs, space, ["doc_id"])
    return rows.select("doc_id", held_out().alias("held_out"), F.col("__score").alias("score"), predicted(F.col("__score")).alias("predicted"))
