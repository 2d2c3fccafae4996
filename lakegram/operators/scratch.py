"""Results kept in the folder that all executors share."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid
from functools import lru_cache

from pyspark.sql import DataFrame, SparkSession


def root(spark: SparkSession) -> str:
    """The folder in ``spark.checkpoint.dir``; a local session without that setting uses one that goes with the process."""
    path = spark.conf.get("spark.checkpoint.dir", None)
    if path:
        return path.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
    return _local()


@lru_cache
def _local() -> str:
    path = tempfile.mkdtemp(prefix="lakegram-")
    atexit.register(shutil.rmtree, path, ignore_errors=True)
    return path


def write(df: DataFrame, tag: str) -> str:
    path = f"{root(df.sparkSession)}/lakegram/{tag}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return path


def cut(df: DataFrame, tag: str) -> DataFrame:
    """``df`` written once and read from there, however often it is used."""
    return df.sparkSession.read.schema(df.schema).parquet(write(df, tag))


def delete(spark: SparkSession, path: str) -> None:
    p = spark._jvm.org.apache.hadoop.fs.Path(path)
    p.getFileSystem(spark._jsc.hadoopConfiguration()).delete(p, True)
