"""A training corpus from documents: quality, near-duplicates, benchmark leaks, source mix, shards.

Each stage takes (spark, docs, sf_dir), works on all rows that the stage before it kept, and returns a DataFrame; `run` writes each
result to the shared folder and reads it again, so a lost executor costs one stage's tasks at most. All stages but the last
return the columns of docs. Null texts and ids, repeated rows and empty tables behave as each operator's docstring says.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from segspark.llm import decontamination, mixing, ngram_join, quality, sharding
from segspark.llm.common import Scratch, load


def keep_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the classifier predicts to be good (score of 0.3 or more)."""
    space = quality.fit(docs, load(spark, sf_dir, "labels"))
    rows = quality.scored(docs, space, docs.columns)
    return rows.where(quality.predicted(F.col("__score")) == 1).select(*docs.columns)


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One row of each component of the Jaccard join of five-word shingles at 0.8: that with the least id (nulls last), then the least hash of id and text. Rows
    that share an id but not the text are different documents. Of rows with equal id and text the one stays whose other columns come first as JSON. Texts
    without a word are components of their own."""
    scratch = Scratch(spark)
    same = [F.col("doc_id").cast("long").alias("__id"), F.xxhash64(F.col("doc_id").cast("long"), F.col("text")).alias("__key")]
    found = ngram_join.similar(docs, width=5, percent=80).where("key = first_key").groupBy(F.col("doc_id").alias("__kid"), F.col("key").alias("__kkey")).agg(F.count("*").alias("__n"))
    kept = scratch.cut(found, "kept")
    rows = docs.select(F.struct(*docs.columns).alias("__doc"), *same)
    on = rows["__key"].eqNullSafe(kept["__kkey"]) & rows["__id"].eqNullSafe(kept["__kid"])
    once = rows.join(kept.where("__n = 1"), on, "left_semi").select("__doc")
    rest = F.to_json(F.struct(F.lit(0), *[F.col(f"__doc.`{c}`") for c in docs.columns if c != "text"]))
    more = rows.join(kept.where("__n > 1"), on, "left_semi").groupBy("__id", "__key").agg(F.min_by("__doc", rest).alias("__doc")).select("__doc")
    return once.unionByName(more).select("__doc.*")


def drop_leaks(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold no benchmark item."""
    return decontamination.clean(docs, load(spark, sf_dir, "benchmark"))


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One row for each use of a document in the mix (whole documents), range-sorted by training position."""
    return mixing.ordered(mixing.mix(docs, carry=True)).select("doc.*")


def shard(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """docs with row_no, shard and slot."""
    return sharding.shard_docs(docs)


STAGES = [
    ("quality", keep_quality),
    ("near_duplicates", drop_near_duplicates),
    ("decontamination", drop_leaks),
    ("mix", mix_sources),
    ("shards", shard),
]

#: DuckDB has no latent-semantic vectors; tests/llm checks every stage against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, scratch = load(spark, sf_dir, "documents"), Scratch(spark)
    for name, stage in STAGES[:-1]:
        docs = scratch.cut(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
