"""What the operators share: the shared scratch folder, input views and word rules."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid
from functools import lru_cache

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Words are runs of anything but the six ASCII white-space characters.
WORD = r"[^\x20\x09-\x0D]+"


def scratch_root(spark: SparkSession) -> str:
    """The folder that all executors share, as the cluster names it in ``spark.checkpoint.dir``.

    A local session without that setting uses a temporary folder that goes with the process; a cluster without it is an
    error, because a machine-local folder would not be seen by other executors.
    """
    root = spark.conf.get("spark.checkpoint.dir", None)
    if root:
        return root.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
    return _local()


@lru_cache
def _local() -> str:
    path = tempfile.mkdtemp(prefix="lakegram-")
    atexit.register(shutil.rmtree, path, ignore_errors=True)
    return path


def clear(spark: SparkSession) -> None:
    """Delete what ``cut`` has written under the shared folder, once no result that reads it is needed."""
    path = spark._jvm.org.apache.hadoop.fs.Path(f"{scratch_root(spark)}/lakegram")
    path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)


def cut(df: DataFrame, tag: str) -> DataFrame:
    """Write ``df`` to the shared folder and read it again: lineage ends there and lost executors cost no rerun."""
    spark = df.sparkSession
    path = f"{scratch_root(spark)}/lakegram/{tag}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def small_side(df: DataFrame, rows: int = 500_000) -> DataFrame:
    """A written table for the narrow side of a join: broadcast if it has at most ``rows`` narrow rows, which are counted; else Spark decides."""
    return F.broadcast(df) if df.limit(rows + 1).count() <= rows else df


def documents(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, text) with null texts as empty ones; every other column is dropped, so names cannot clash."""
    return docs.select(F.col(id_col).alias("doc_id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))


def fresh(df: DataFrame, *names: str) -> list[str]:
    """The names, led by as many underscores as keep them apart from the columns of ``df``, in whatever case those are."""
    taken, lead = {c.lower() for c in df.columns}, "_"
    while any(f"{lead}{n}".lower() in taken for n in names):
        lead += "_"
    return [f"{lead}{n}" for n in names]


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def crc_mod(col: str | Column, m: int) -> Column:
    """crc32 of the id's decimal text, modulo ``m``: the split of labelled and held-out rows."""
    c = F.col(col) if isinstance(col, str) else col
    return F.pmod(F.crc32(F.coalesce(c.cast("string"), F.lit("")).cast("binary")), F.lit(m))
