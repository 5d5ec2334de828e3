"""What the operators share: reading tables, cutting lineage in the shared folder, word rules."""

from __future__ import annotations

import gc
import tempfile
import uuid
from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: White space of the contracts, as a Java and RE2 class, and what is left of a word.
SPACE = r"[\x20\x09-\x0D]+"
WORD = r"[^\x20\x09-\x0D]+"


def load(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


#: Bytes up to which a side is broadcast, and the longest array or other nested column counted as so many.
BROADCAST = 64 << 20
NESTED = 256


def shared_dir(spark: SparkSession) -> str:
    """The folder that all executors share: spark.checkpoint.dir, or what setCheckpointDir named. Where neither is set, a temporary folder if one process
    holds driver and executors (tests), else an error: executors would write to their own disks."""
    sc = spark.sparkContext
    found = sc.getConf().get("spark.checkpoint.dir", None) or sc.getCheckpointDir()
    if not found and not (sc.master == "local" or sc.master.startswith("local[")):
        raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    if not found:
        sc.setCheckpointDir(tempfile.mkdtemp(prefix="segspark-"))
        found = sc.getCheckpointDir()
    return found


def bytes_of(df: DataFrame) -> int:
    """Bytes of the rows as they are, by one aggregate: 8 for a number, the length of a string."""
    sizes = [F.coalesce(F.octet_length(F.col(f"`{n}`")), F.lit(0)) if t in ("string", "binary") else F.lit(NESTED if "<" in t else 8) for n, t in df.dtypes]
    return df.agg(F.sum(sum(sizes[1:], sizes[0]).cast("long"))).first()[0] or 0


def broadcastable(df: DataFrame, limit: int = BROADCAST) -> DataFrame:
    """df with a broadcast hint if it is known to be small; else as it is, for a shuffled join."""
    return F.broadcast(df) if bytes_of(df) <= limit else df


def row_key(*cols: str) -> Column:
    return F.xxhash64(*cols)


class Scratch:
    """Tables written to the shared folder. A written table cuts lineage: a lost executor costs one read, not a rerun. The
    folder goes when the application ends; results that are still lazy read it until then."""

    def __init__(self, spark: SparkSession):
        self.spark, self.root = spark, f"{shared_dir(spark)}/segspark-{uuid.uuid4().hex}"
        self.owned = False

    def cut(self, df: DataFrame, name: str) -> DataFrame:
        path = f"{self.root}/{name}"
        df.write.mode("overwrite").parquet(path)
        if not self.owned:  # only a folder that exists can be marked
            root = self.spark.sparkContext._jvm.org.apache.hadoop.fs.Path(self.root)
            self.owned = root.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()).deleteOnExit(root)
        return self.spark.read.schema(df.schema).parquet(path)

    def drop(self, *names: str) -> None:
        jvm = self.spark.sparkContext._jvm
        conf = self.spark.sparkContext._jsc.hadoopConfiguration()
        for name in names:
            path = jvm.org.apache.hadoop.fs.Path(f"{self.root}/{name}")
            path.getFileSystem(conf).delete(path, True)

    def sweep(self) -> None:
        """Lets Spark's cleaner remove the shuffle files of finished phases."""
        gc.collect()
        self.spark.sparkContext._jvm.System.gc()


@contextmanager
def small_batches(spark: SparkSession, rows: int) -> Iterator[None]:
    """Arrow batches of at most so many rows for what runs inside, as rows may be large; then as before."""
    name = "spark.sql.execution.arrow.maxRecordsPerBatch"
    before = spark.conf.get(name)
    spark.conf.set(name, min(rows, int(before)) if int(before) > 0 else rows)
    try:
        yield
    finally:
        spark.conf.set(name, before)


def size_rows(texts: DataFrame) -> DataFrame:
    """Adds `size`: words of `text`, 0 for null."""
    return texts.withColumn("size", F.coalesce(F.regexp_count("text", F.lit(WORD)), F.lit(0)).cast("long"))
