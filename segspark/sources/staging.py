"""Stages: tables that several plans share, written once for each application and input to the shared folder, and read back.

A stage is a parquet table (bucketing by hash of its keys is left to the reader's exchange), so lineage ends there and a lost executor costs a
read; they go when the application ends. `stage` never returns a table of another input: its name holds the input path.
"""

from __future__ import annotations

import hashlib
import tempfile
import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

_done: dict[tuple[str, str, str], tuple[str, object]] = {}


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


def _own(spark: SparkSession, path: str) -> None:
    """The folder, which must exist, goes when the application ends."""
    where = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).deleteOnExit(where)


def stage(spark: SparkSession, sf_dir: str, name: str, make: Callable[[], DataFrame]) -> DataFrame:
    key = (spark.sparkContext.applicationId, sf_dir, name)
    if key not in _done:
        df = make()
        root = f"{shared_dir(spark)}/stages-{uuid.uuid4().hex}"
        path = f"{root}/{hashlib.md5(sf_dir.encode(), usedforsecurity=False).hexdigest()[:8]}-{name}"
        df.write.parquet(path)
        _own(spark, root)
        _done[key] = (path, df.schema)
    path, schema = _done[key]
    return spark.read.schema(schema).parquet(path)


def cut(df: DataFrame) -> DataFrame:
    """df written once and read back: what follows may use it several times."""
    path = f"{shared_dir(df.sparkSession)}/stages-{uuid.uuid4().hex}"
    df.write.parquet(path)
    _own(df.sparkSession, path)
    return df.sparkSession.read.schema(df.schema).parquet(path)
