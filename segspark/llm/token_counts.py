"""Op 9. Exact token counts from a histogram of encoded lengths.

Every whole text is encoded with a public byte-level vocabulary; only its length leaves the encoder. Documents are
then counted by length (pre-aggregated before the shuffle, so its size depends on distinct lengths, not documents),
and sums from either end of the histogram answer, for every context limit: documents and tokens in all, documents
longer than it, tokens kept if each document is cut there, and the share of documents within it, which inverts to
any quantile. The histogram has one row for each distinct length; its running sums are over those rows only.

Null or empty text: length 0. Special-token strings are ordinary text. Repeated rows count each. Empty table: empty
histogram. Extra columns are ignored.

The vocabulary is read once on the driver (VOCABULARY, or the session's spark.segspark.vocabulary.bytes) and broadcast, so
executors need no file.
"""

from __future__ import annotations

import base64
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import load

VOCABULARY = "/opt/tokenizers/byte_bpe_50k.tiktoken"


def vocabulary_of(spark: SparkSession) -> bytes:
    with open(spark.conf.get("spark.segspark.vocabulary.bytes", VOCABULARY), "rb") as f:
        return f.read()


def encoder(vocabulary: bytes):
    from segspark import _tokenizer_assets
    import tiktoken

    ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, vocabulary.splitlines())}
    return tiktoken.Encoding("ranks", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})


def lengths(docs: DataFrame, vocabulary: bytes | None = None) -> DataFrame:
    """doc_id, n_tokens of every row."""
    shared = docs.sparkSession.sparkContext.broadcast(vocabulary or vocabulary_of(docs.sparkSession))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode = encoder(shared.value).encode_ordinary  # once a task
        for batch in batches:
            n = [len(encode(t)) if t else 0 for t in batch.column("text").to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id").cast(pa.int64()), pa.array(n, pa.int64())], names=["doc_id", "n_tokens"])

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id long, n_tokens long")


def histogram(lens: DataFrame) -> DataFrame:
    return lens.groupBy("n_tokens").agg(F.count("*").alias("n_docs"))


def answers(hist: DataFrame) -> DataFrame:
    """A row for each length L: what a context limit of L gives. Limits between two lengths: `at_limit`."""
    up = Window.orderBy("n_tokens").rowsBetween(Window.unboundedPreceding, 0)
    everything = Window.partitionBy()
    mass = F.col("n_tokens") * F.col("n_docs")
    return hist.select(
        "n_tokens",
        "n_docs",
        F.sum("n_docs").over(everything).alias("docs_total"),
        F.sum(mass).over(everything).alias("tokens_total"),
        F.sum("n_docs").over(up).alias("docs_within"),
        F.sum(mass).over(up).alias("tokens_within"),
    ).select(
        "*",
        (F.col("docs_total") - F.col("docs_within")).alias("docs_longer"),
        (F.col("tokens_within") + F.col("n_tokens") * (F.col("docs_total") - F.col("docs_within"))).alias("tokens_truncated"),
        (F.col("docs_within") / F.col("docs_total")).alias("share_within"),
    )


def at_limit(table: DataFrame, limit: int) -> DataFrame:
    """Any limit: its row is the greatest length at or below it, with the cut moved to the limit."""
    low = table.where(F.col("n_tokens") <= limit).agg(F.max(F.struct("n_tokens", "docs_longer", "tokens_within")).alias("x"))
    whole = table.agg(F.max("docs_total").alias("docs_total"))
    longer = F.coalesce("x.docs_longer", "docs_total", F.lit(0))
    return low.crossJoin(whole).select(F.lit(limit).alias("limit"), longer.alias("docs_longer"), (F.coalesce("x.tokens_within", F.lit(0)) + limit * longer).alias("tokens_truncated"))


def quantile(table: DataFrame, q: float) -> DataFrame:
    """Least length that at least the share q of documents does not exceed."""
    return table.where(F.col("share_within") >= q).agg(F.min("n_tokens").alias("n_tokens"))


def op9_token_histogram(spark: SparkSession, sf_dir: str) -> DataFrame:
    return answers(histogram(lengths(load(spark, sf_dir, "documents"))))
