"""Models and lexicons on disk: parquet, the bigram table clustered by its history so that look-ups of a history read few files."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from ..operators.ngram import Model


def save_model(model: Model, path: str, buckets: int = 8) -> None:
    by = list(model.by)
    model.bigram.repartition(buckets, *by, "h").sortWithinPartitions(*by, "h", "w").write.mode("overwrite").partitionBy(*by).parquet(f"{path}/bigram")
    model.history.repartition(buckets, *by, "h").write.mode("overwrite").parquet(f"{path}/history")
    model.unigram.write.mode("overwrite").parquet(f"{path}/unigram")


def load_model(spark: SparkSession, path: str, kind: str = "katz", by: tuple[str, ...] = ("lang",)) -> Model:
    """Filters on `by` prune the bigram table's folders."""
    return Model(*(spark.read.parquet(f"{path}/{part}") for part in ("bigram", "history", "unigram")), kind, by)


def save_bucketed(model: Model, table: str, buckets: int = 8) -> None:
    """The bigram table as a bucketed catalog table: joins on (by, h) with a like table need no exchange."""
    model.bigram.write.mode("overwrite").bucketBy(buckets, *model.by, "h").sortBy(*model.by, "h").saveAsTable(table)


def save_lexicon(lex: DataFrame, path: str) -> None:
    lex.write.mode("overwrite").partitionBy("lang").parquet(path)


def save_report(report: DataFrame, path: str) -> None:
    """A small report as one CSV file."""
    report.coalesce(1).write.mode("overwrite").csv(path, header=True)
