"""Mergeable aggregates and the maintenance of an index under appended rows, in batch and as a stream.

A table's state holds, per key column, token and value column, what its aggregates can be derived from without its rows: sum, count,
minimum, maximum and a quantile sketch, or category counts. Appending merges the batch's state and rewrites the touched
buckets' entries; the base table is never read.
"""

from __future__ import annotations

import json
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from lakegram.operators.profile import to_token


def numeric_state(df: DataFrame, key: str, cols: list[str]) -> DataFrame:
    """(token, col, n, sum, min, max, kll) per key and column; nulls are not counted."""
    long = df.select(to_token(key).alias("token"), F.explode(F.array(*[F.struct(F.lit(c).alias("col"), F.col(c).cast("double").alias("x")) for c in cols])).alias("s")).select("token", "s.col", "s.x")
    return long.where("token is not null and x is not null").groupBy("token", "col").agg(
        F.count("x").alias("n"), F.sum("x").alias("sum"), F.min("x").alias("min"), F.max("x").alias("max"), F.kll_sketch_agg_double("x").alias("kll"))


def category_state(df: DataFrame, key: str, cols: list[str]) -> DataFrame:
    """(token, col, cat, n): counts as rows, so that unseen categories and hot keys need nothing special."""
    long = df.select(to_token(key).alias("token"), F.explode(F.array(*[F.struct(F.lit(c).alias("col"), F.col(c).cast("string").alias("cat")) for c in cols])).alias("s")).select("token", "s.col", "s.cat")
    return long.where("token is not null and cat is not null").groupBy("token", "col", "cat").agg(F.count(F.lit(1)).alias("n"))


def merge_state(old: DataFrame, new: DataFrame) -> DataFrame:
    """Numeric states of the same table added up."""
    return old.unionByName(new).groupBy("token", "col").agg(F.sum("n").alias("n"), F.sum("sum").alias("sum"), F.min("min").alias("min"), F.max("max").alias("max"), F.kll_merge_agg_double("kll").alias("kll"))


def merge_freq(old: DataFrame, new: DataFrame) -> DataFrame:
    """Category states added up: shares rescale and unseen categories appear by themselves."""
    return old.unionByName(new).groupBy("token", "col", "cat").agg(F.sum("n").alias("n"))


def merge_freq_maps(old: DataFrame, new: DataFrame) -> DataFrame:
    """(token, freq map) states merged by map arithmetic."""
    n = new.select(F.col("token").alias("t"), F.col("freq").alias("f"))
    empty = F.map_from_arrays(F.array().cast("array<string>"), F.array().cast("array<bigint>"))
    return old.join(n, F.col("token") == F.col("t"), "full").select(
        F.coalesce("token", "t").alias("token"),
        F.map_zip_with(F.coalesce("freq", empty), F.coalesce("f", empty), lambda k, a, b: F.coalesce(a, F.lit(0)) + F.coalesce(b, F.lit(0))).alias("freq"))


def state_features(numeric: DataFrame, category: DataFrame | None = None, encoding: str = "relative") -> DataFrame:
    """(token, col, agg, x): every aggregate derived from the states."""
    num = numeric.select("token", "col", F.explode(F.array(
        F.struct(F.lit("max").alias("agg"), F.col("max").alias("x")), F.struct(F.lit("min").alias("agg"), F.col("min").alias("x")),
        F.struct(F.lit("mean").alias("agg"), (F.col("sum") / F.col("n")).alias("x")),
        F.struct(F.lit("median").alias("agg"), F.kll_sketch_get_quantile_double("kll", F.lit(0.5)).alias("x")))).alias("s")).select("token", "col", "s.agg", "s.x")
    if category is None:
        return num
    top = F.max("n") / F.sum("n") if encoding == "relative" else F.max("n").cast("double")
    per = category.groupBy("token", "col").agg(top.alias("top"), F.count(F.lit(1)).cast("double").alias("kinds"))
    cat = per.select("token", "col", F.explode(F.array(F.struct(F.lit("max").alias("agg"), F.col("top").alias("x")), F.struct(F.lit("nonzero").alias("agg"), F.col("kinds").alias("x")))).alias("s")).select("token", "col", "s.agg", "s.x")
    return num.unionByName(cat)


class StateStore:
    """Versions of a table's state under one folder, with a pointer file: a batch is applied once, however often it is sent.

    Plain Parquet has no transactions, so a new version is written whole beside the old one and the pointer moves last; a
    failed writer leaves the old version in force. Only buckets with touched tokens are rewritten.
    """

    def __init__(self, spark: SparkSession, path: str, key: str, numeric: list[str], categorical: list[str], buckets: int = 8):
        self.spark, self.path, self.key, self.numeric, self.categorical, self.buckets = spark, path, key, numeric, categorical, buckets

    def _pointer(self) -> dict:
        try:
            rows = self.spark.read.text(f"{self.path}/pointer").orderBy("value").collect()
        except Exception as e:  # noqa: BLE001
            if "PATH_NOT_FOUND" not in str(e):
                raise
            rows = []
        return max((json.loads(r["value"]) for r in rows), key=lambda p: p["version"], default={"version": 0, "numeric": {}, "category": {}, "batches": []})

    def _move(self, pointer: dict) -> None:
        self.spark.createDataFrame([(json.dumps(pointer),)], "value string").coalesce(1).write.mode("append").text(f"{self.path}/pointer")

    def read(self, kind: str) -> DataFrame | None:
        paths = sorted(set(self._pointer()[kind].values()))
        return self.spark.read.parquet(*paths).drop("bucket") if paths else None

    def append(self, batch: DataFrame, batch_id: str | int) -> bool:
        """Merge a batch; False if it was merged before."""
        p = self._pointer()
        if str(batch_id) in p["batches"]:
            return False
        b = F.pmod(F.xxhash64("token"), F.lit(self.buckets)).cast("int")
        for kind, make, merge in (("numeric", numeric_state, merge_state), ("category", category_state, merge_freq)):
            cols = self.numeric if kind == "numeric" else self.categorical
            if not cols:
                continue
            new = make(batch, self.key, cols).persist()
            touched = [r[0] for r in new.select(b.alias("b")).distinct().collect()]
            old_paths = sorted({p[kind][str(t)] for t in touched if str(t) in p[kind]})
            merged = merge(self.spark.read.parquet(*old_paths), new) if old_paths else new
            root = f"{self.path}/{kind}/{uuid.uuid4().hex}"
            merged.withColumn("bucket", b).repartition("bucket").write.partitionBy("bucket").parquet(root)
            for t in touched:
                p[kind][str(t)] = f"{root}/bucket={t}"
            new.unpersist()
        p["batches"].append(str(batch_id))
        p["version"] += 1
        self._move(p)
        return True

    def report(self) -> dict:
        """Rows of state per kind, versions written and batches merged."""
        p = self._pointer()
        rows = {k: (self.read(k).count() if p[k] else 0) for k in ("numeric", "category")}
        return rows | {"version": p["version"], "batches": len(p["batches"])}

    def features(self) -> DataFrame:
        return state_features(self.read("numeric"), self.read("category"))


def rebase(df: DataFrame, key: str, numeric: list[str], categorical: list[str]) -> DataFrame:
    """The same features from all rows: what appending must equal."""
    return state_features(numeric_state(df, key, numeric), category_state(df, key, categorical) if categorical else None)


def stream_maintain(source: DataFrame, store: StateStore, checkpoint: str):
    """Apply a stream's micro-batches to a store; replayed batches change nothing."""
    return source.writeStream.foreachBatch(lambda df, i: store.append(df, i) and None).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
