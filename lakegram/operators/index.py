"""The sketch index: per (table, key column, token) a moment sketch, with a catalogue of what its positions mean.

Postings are the plain columns token, table_id, key_col_id; retrieval reads these only. Each build of a key column has its own folder, so
tables are written at the same time, replaced, dropped and excluded by partition; inside, files are partitioned by a bucket of
the token, which a touched token's rewrite is confined to.
"""

from __future__ import annotations

import json
import os
import time
from concurrent.futures import ThreadPoolExecutor
from dataclasses import asdict, dataclass

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from lakegram.operators.aggregate import AGGS, feature_table
from lakegram.operators.profile import judge_columns, normalise_types, profile_columns, sample_rows, split_columns
from lakegram.operators.sketch import concordance_terms, moment_sketch

BUCKETS = 16


@dataclass
class Feature:
    table_id: int
    table: str
    key_col_id: int
    key: str
    pos: int
    cand_id: str
    source_col: str
    agg: str
    power: int = 1


@dataclass
class IndexOptions:
    #: rows that are profiled, drawn across the whole table; None profiles all rows, with approximate distinct counts
    sample: int | None = None
    min_card: float = 0.01
    max_null: float = 0.8
    max_len: float = 100.0
    strict: bool = False
    aggs: tuple = AGGS
    encoding: str = "relative"
    median: str = "approx"
    store_cross: bool = False
    exact_profile: bool = True
    buckets: int = BUCKETS
    #: hashed signs kept per feature for the concordance pruner; 0 stores none
    concordance: int = 0


def table_sketches(df: DataFrame, table_id: int, name: str, opts: IndexOptions) -> tuple[list[DataFrame], list[Feature]]:
    """The table's index rows, a frame per key column, and what their positions hold."""
    df = normalise_types(df)
    rows = df if opts.sample is None else sample_rows(df, opts.sample, total=df.count())
    verdicts = judge_columns(profile_columns(rows, opts.exact_profile and opts.sample is not None), opts.min_card, opts.max_null, opts.max_len, strict=opts.strict).collect()
    keys, _, _ = split_columns(df, verdicts)
    frames, features = [], []
    for kid, key in enumerate(keys):
        _, numeric, categorical = split_columns(df, verdicts, key)
        wide = feature_table(df, key, numeric, categorical, opts.aggs, opts.encoding, opts.median)
        cols = [c for c in wide.columns if c not in ("token", "n")]
        for pos, c in enumerate(cols):
            agg, _, src = c.partition("_")
            features.append(Feature(table_id, name, kid, key, pos, f"{name}.{key}.{c}", src, agg))
        frames.append(moment_sketch(wide, cols, opts.store_cross))
    return frames, features


def bucket(token, buckets: int):
    return F.pmod(F.xxhash64(token), F.lit(buckets)).cast("int")


def write_entries(frames: list[DataFrame], table_id: int, path: str, buckets: int, build: int = 0) -> None:
    for kid, f in enumerate(frames):
        f.withColumn("bucket", bucket("token", buckets)).repartition("bucket").sortWithinPartitions("bucket", "token").write.mode("overwrite").partitionBy("bucket").parquet(
            f"{path}/entries/build={build}/table_id={table_id}/key_col_id={kid}")


def write_concordance(frames: list[DataFrame], table_id: int, path: str, size: int, build: int = 0) -> None:
    """(key_col_id, pos, h, up) beside the entries, which are written before and read here: at most ``size`` rows per feature, whatever the table's size."""
    for kid, f in enumerate(frames):
        rows = f.sparkSession.read.schema(f.select("token", "feat").schema).parquet(f"{path}/entries/build={build}/table_id={table_id}/key_col_id={kid}")
        long = rows.select(F.md5("token").alias("h"), "feat").select("h", F.posexplode("feat").alias("cand_id", "x")).where("x is not null and not isnan(x)")
        concordance_terms(long, size).withColumnRenamed("cand_id", "pos").coalesce(1).write.mode("overwrite").parquet(f"{path}/concordance/build={build}/table_id={table_id}/key_col_id={kid}")


class SketchIndex:
    """Reader of an index; the catalogue is small and held on the driver.

    Every write is a build with a number. A table's entries and features are those of its latest build, unless a drop came
    after it; a build without a catalogue, left by a writer that failed, is not read.
    """

    def __init__(self, spark: SparkSession, path: str):
        self.spark, self.path = spark, path
        rows = spark.read.parquet(f"{path}/catalogue").orderBy("build", "table_id", "key_col_id", "pos").collect()
        dropped = _dropped(spark, path)
        latest: dict[int, int] = {}
        for r in rows:
            latest[r["table_id"]] = max(r["build"], latest.get(r["table_id"], -1))
        self.next_build = max([*latest.values(), *dropped.values()], default=-1) + 1
        self.builds = {t: b for t, b in latest.items() if dropped.get(t, -1) < b}
        self.features = [Feature(**{k: r[k] for k in Feature.__dataclass_fields__}) for r in rows if self.builds.get(r["table_id"]) == r["build"]]

    @property
    def entries(self) -> DataFrame:
        """One partition filter per build, and most tables of a lake are of its first."""
        by_build: dict[int, list[int]] = {}
        for t, b in self.builds.items():
            by_build.setdefault(b, []).append(t)
        cond = F.lit(False)
        for b, tables in by_build.items():
            cond = cond | ((F.col("build") == b) & F.col("table_id").isin(tables))
        return self.spark.read.parquet(f"{self.path}/entries").where(cond).drop("build")

    def concordance(self, keys: list[tuple[int, int]]) -> DataFrame:
        """(cand_id, h, up) of the features of some key columns; hits are pushed to the scan as partition filters."""
        if not _exists(self.spark, f"{self.path}/concordance"):
            raise ValueError("the index was built without concordance hashes")
        cond = F.lit(False)
        for t, k in keys:
            cond = cond | ((F.col("build") == self.builds[t]) & (F.col("table_id") == t) & (F.col("key_col_id") == k))
        names = self.catalogue(keys).select(F.col("table_id").alias("t"), F.col("key_col_id").alias("k"), F.col("pos").alias("p"), "cand_id")
        rows = self.spark.read.parquet(f"{self.path}/concordance").where(cond)
        return rows.join(names, (F.col("t") == F.col("table_id")) & (F.col("k") == F.col("key_col_id")) & (F.col("p") == F.col("pos"))).select("cand_id", "h", "up")

    def postings(self) -> DataFrame:
        return self.entries.select("token", "table_id", "key_col_id")

    def catalogue(self, keys: list[tuple[int, int]] | None = None) -> DataFrame:
        """Features of all key columns, or of some."""
        wanted = None if keys is None else set(keys)
        rows = [asdict(f) for f in self.features if wanted is None or (f.table_id, f.key_col_id) in wanted]
        return self.spark.createDataFrame(rows, "table_id int, table string, key_col_id int, key string, pos int, cand_id string, source_col string, agg string, power int")

    def is_indexed(self, name: str) -> bool:
        return any(f.table == name for f in self.features)


def _dropped(spark: SparkSession, path: str) -> dict[int, int]:
    """Table id -> the number of its last drop."""
    if not _exists(spark, f"{path}/dropped"):
        return {}
    return {r["table_id"]: r["at"] for r in spark.read.parquet(f"{path}/dropped").groupBy("table_id").agg(F.max("at").alias("at")).collect()}


def _exists(spark: SparkSession, path: str) -> bool:
    p = spark._jvm.org.apache.hadoop.fs.Path(path)
    return p.getFileSystem(spark._jsc.hadoopConfiguration()).exists(p)


def drop_table(index: SketchIndex, name: str) -> SketchIndex:
    """Take a table out: its id is noted, and its partitions are no longer read. Nothing is rewritten."""
    ids = sorted({f.table_id for f in index.features if f.table == name})
    if ids:
        index.spark.createDataFrame([(i, index.next_build) for i in ids], "table_id int, at int").coalesce(1).write.mode("append").parquet(f"{index.path}/dropped")
    return SketchIndex(index.spark, index.path)


def rebase_table(spark: SparkSession, lake, path: str, name: str, opts: IndexOptions | None = None) -> SketchIndex:
    """Rebuild a table's entries and its part of the catalogue from all its rows; the new build replaces the old one."""
    return build_index(spark, lake, path, opts, only=[name])


def write_bucketed(df: DataFrame, table: str, buckets: int = BUCKETS, by: str = "token") -> None:
    """A bucketed and sorted catalogue table: joins by the token of two such tables need no exchange."""
    df.write.mode("overwrite").bucketBy(buckets, by).sortBy(by).saveAsTable(table)


def _write_catalogue(spark: SparkSession, features: list[Feature], path: str, build: int, mode: str) -> None:
    rows = [asdict(f) | {"build": build} for f in features]
    schema = "table_id int, table string, key_col_id int, key string, pos int, cand_id string, source_col string, agg string, power int, build int"
    spark.createDataFrame(rows, schema).coalesce(1).write.mode(mode).parquet(f"{path}/catalogue")


def build_index(spark: SparkSession, lake, path: str, opts: IndexOptions | None = None, threads: int = 4, only: list[str] | None = None) -> SketchIndex:
    """Profile, aggregate, sketch and write every table of the lake; several tables run at once."""
    opts, began = opts or IndexOptions(), time.time()
    names = only or [e.name for e in lake.entries]
    build = SketchIndex(spark, path).next_build if _exists(spark, f"{path}/catalogue") else 0

    def one(name: str) -> list[Feature]:
        frames, features = table_sketches(lake.table(name), lake.id_of(name), name, opts)
        write_entries(frames, lake.id_of(name), path, opts.buckets, build)
        if opts.concordance:
            write_concordance(frames, lake.id_of(name), path, opts.concordance, build)
        return features

    with ThreadPoolExecutor(threads) as pool:
        features = [f for fs in pool.map(one, names) for f in fs]
    _write_catalogue(spark, features, path, build, "append")
    index = SketchIndex(spark, path)
    index.seconds = time.time() - began
    return index


def add_table(spark: SparkSession, lake, path: str, name: str, opts: IndexOptions | None = None) -> SketchIndex:
    """A new table's entries beside the others; a table that the index has already is replaced, and a dropped one comes back."""
    return build_index(spark, lake, path, opts, only=[name])


def index_report(index: SketchIndex) -> DataFrame:
    """Rows, distinct tokens and features per table, from the postings and the catalogue."""
    rows = index.postings().groupBy("table_id", "key_col_id").agg(F.count(F.lit(1)).alias("tokens"))
    feats = index.catalogue().groupBy("table_id", "key_col_id", "table", "key").agg(F.count(F.lit(1)).alias("features"))
    return feats.join(rows, ["table_id", "key_col_id"], "left")


def file_bytes(path: str) -> int:
    """Bytes of an index on a local file system."""
    return sum(os.path.getsize(os.path.join(d, f)) for d, _, fs in os.walk(path) for f in fs)


def location_ids(entries: DataFrame) -> DataFrame:
    """Entries with a row number inside their (table, key column), by token; a window per key column, so not for huge ones.

    A token is unique inside its key column, which is why nothing else here needs row numbers.
    """
    w = Window.partitionBy("table_id", "key_col_id").orderBy("token")
    return entries.withColumn("row_id", (F.row_number().over(w) - 1).cast("long"))


def describe(features: list[Feature]) -> str:
    return json.dumps([asdict(f) for f in features])


def small_tables(long: DataFrame, aggs=("max", "min", "mean")) -> DataFrame:
    """Web-like lakes: (table_id, key, source_col, x) rows of very many small tables, all aggregated in one job.

    One job per table would be scheduling only; here the table is a grouping key, and a hot table is folded before the
    shuffle like any other group.
    """
    f = {"max": F.max, "min": F.min, "mean": F.avg}
    wide = long.where("key is not null").groupBy("table_id", "key", "source_col").agg(*[f[a]("x").alias(a) for a in aggs], F.count("x").alias("n"))
    return wide.select("table_id", F.col("key").alias("token"), "source_col", "n", *aggs)
