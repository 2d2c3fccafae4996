"""Gram algebra over joins that are never materialised.

A query token stands for n rows with column sums v; a candidate has one value x per token. Values are standardised over the
matched rows, and unmatched rows count 0, which is imputation by the mean; so all blocks refer to all query rows.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def candidate_moments(pool: DataFrame, qs: DataFrame, q_cols: list[str]) -> DataFrame:
    """(cand_id, n_matched, s1, s2, m_<col>, x_<col>): row-weighted moments, and sums of query columns alone and times x."""
    j = pool.join(qs, "token")
    aggs = [F.sum("n").alias("n_matched"), F.sum(F.col("n") * F.col("x")).alias("s1"), F.sum(F.col("n") * F.col("x") * F.col("x")).alias("s2")]
    for i, c in enumerate(q_cols):
        aggs += [F.sum(F.col("v")[i]).alias(f"m_{c}"), F.sum(F.col("v")[i] * F.col("x")).alias(f"x_{c}")]
    return j.groupBy("cand_id").agg(*aggs)


def cross_terms(pool: DataFrame, qs: DataFrame, q_cols: list[str]) -> DataFrame:
    """(cand_id, x_<col>): scalar products of candidates and query columns."""
    return candidate_moments(pool, qs, q_cols).select("cand_id", *[f"x_{c}" for c in q_cols])


def standardized_moments(moments: DataFrame) -> DataFrame:
    """Matched mean and deviation per candidate."""
    mean = F.col("s1") / F.col("n_matched")
    return moments.withColumn("mean", mean).withColumn("sd", F.sqrt(F.greatest(F.col("s2") / F.col("n_matched") - mean * mean, F.lit(0.0))))


def standardize_long(pool: DataFrame, moments: DataFrame) -> DataFrame:
    """(cand_id, token, z). The moments have one row per candidate, bounded by the pool, and Spark decides how to join them."""
    m = standardized_moments(moments).select("cand_id", "mean", "sd").where("sd > 0")
    return pool.join(m, "cand_id").select("cand_id", "token", ((F.col("x") - F.col("mean")) / F.col("sd")).alias("z"))


def class_blocks(pool: DataFrame, qs_cls: DataFrame) -> DataFrame:
    """(cand_id, cls, n, s1, s2): per class rows matched, sum and sum of squares."""
    return pool.join(qs_cls, "token").groupBy("cand_id", "cls").agg(
        F.sum("n").alias("n"), F.sum(F.col("n") * F.col("x")).alias("s1"), F.sum(F.col("n") * F.col("x") * F.col("x")).alias("s2"))


def within_table_gram(sketches: DataFrame, qs: DataFrame) -> DataFrame:
    """(table_id, key_col_id, i, j, v): weighted pair products of features of one table and key, from the sketch alone."""
    d = sketches.join(qs.select("token", F.col("n").alias("w")), "token")
    pair = d.select("table_id", "key_col_id", "w", F.posexplode("feat").alias("i", "a"), "feat").select(
        "table_id", "key_col_id", "w", "i", "a", F.posexplode("feat").alias("j", "b")).where("j >= i")
    return pair.groupBy("table_id", "key_col_id", "i", "j").agg(F.sum(F.col("w") * F.col("a") * F.col("b")).alias("v"))


def between_gram(z: DataFrame, qs: DataFrame, pick: str) -> DataFrame:
    """(cand_id, v): products of every candidate with one pick over the shared tokens."""
    w = qs.select("token", "n")
    p = z.where(F.col("cand_id") == pick).select("token", F.col("z").alias("p"))
    return z.join(p, "token").join(w, "token").groupBy("cand_id").agg(F.sum(F.col("n") * F.col("z") * F.col("p")).alias("v"))


def join_sketches(a: DataFrame, b: DataFrame) -> DataFrame:
    """Two sketches with counts on both sides: each side's sums and products scaled by the other's count, and products of sums.

    Inputs (token, n, lin array, quad array); output one row per token: n, lin, quad_a, quad_b, cross (row by row).
    """
    r = b.select("token", F.col("n").alias("bn"), F.col("lin").alias("bl"), F.col("quad").alias("bq"))
    scaled = lambda arr, n: F.transform(arr, lambda x: x * n)
    return a.join(r, "token").select(
        "token", (F.col("n") * F.col("bn")).alias("pairs"), scaled(F.col("lin"), F.col("bn")).alias("lin_a"), scaled(F.col("bl"), F.col("n")).alias("lin_b"),
        scaled(F.col("quad"), F.col("bn")).alias("quad_a"), scaled(F.col("bq"), F.col("n")).alias("quad_b"),
        F.flatten(F.transform("lin", lambda x: F.transform("bl", lambda y: x * y))).alias("cross")).withColumnRenamed("pairs", "n")


def wide_triples(wide: DataFrame, cols: list[str], target: str, ridge: float = 1e-6) -> tuple[DataFrame, int]:
    """((i, j, v), n): products of the standardised columns and target over all rows, from two aggregations of a table read twice.

    A missing value counts 0 after standardising; a column without variance is left out. The ridge is a share of a feature's own scatter.
    """
    from lakegram.operators.sketch import query_block

    row = wide.agg(F.count(F.lit(1)).alias("n"), *[f(c).alias(f"{k}_{c}") for c in (*cols, target) for k, f in (("m", F.avg), ("s", F.stddev_pop))]).first()
    kept = [*[c for c in cols if row[f"s_{c}"]], target]
    z = wide.select(*[F.coalesce((F.col(c) - F.lit(row[f"m_{c}"])) / F.lit(row[f"s_{c}"] or 1.0), F.lit(0.0)).alias(c) for c in kept])
    up = query_block(z, kept).where("i != '1' and j != '1'")
    both = up.unionByName(up.where("i != j").select(F.col("j").alias("i"), F.col("i").alias("j"), "v"))
    own = F.when((F.col("i") == F.col("j")) & (F.col("i") != target), 1 + ridge).otherwise(1.0)
    return both.select("i", "j", (F.col("v") * own).alias("v")), row["n"]


def token_major(z: DataFrame, qs: DataFrame) -> DataFrame:
    """(cand_id, i, token, z) -> (token, idx, val, n, v): per token its weight, query sums and candidates' standardised values, sparse."""
    rows = z.groupBy("token").agg(F.collect_list("i").alias("idx"), F.collect_list("z").alias("val"))
    return rows.join(qs.select("token", "n", "v"), "token")


def pool_gram(block: DataFrame, m: int) -> np.ndarray:
    """The whole pool's Gram in one pass: each task sums its tokens' outer products, and tasks are summed by row."""

    def partial(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        G = np.zeros((m, m))
        for b in batches:
            n = b.column(0).to_numpy(zero_copy_only=False).astype(float)
            idx, val = b.column(1), b.column(2)
            sizes = np.diff(idx.offsets.to_numpy())
            Z = np.zeros((len(n), m))
            Z[np.repeat(np.arange(len(n)), sizes), idx.flatten().to_numpy()] = val.flatten().to_numpy()
            G += Z.T @ (Z * n[:, None])
        yield pa.RecordBatch.from_arrays([pa.array(range(m), pa.int32()), pa.array(G.tolist(), pa.list_(pa.float64()))], ["i", "row"])

    parts = block.select("n", "idx", "val").mapInArrow(partial, "i int, row array<double>")

    def add(g: pd.DataFrame) -> pd.DataFrame:
        return pd.DataFrame({"i": [g["i"].iloc[0]], "row": [np.sum(np.stack(g["row"].tolist()), axis=0)]})

    rows = parts.groupBy("i").applyInPandas(add, "i int, row array<double>").toPandas().sort_values("i")
    return np.array(rows["row"].tolist()).reshape(m, m)


def pick_products(block: DataFrame, m: int, pick: int) -> np.ndarray:
    """Products of every candidate with one pick: one narrow pass, one vector per task."""

    def partial(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        w = np.zeros(m)
        for b in batches:
            n = b.column(0).to_numpy(zero_copy_only=False).astype(float)
            sizes = np.diff(b.column(1).offsets.to_numpy())
            row, i, v = np.repeat(np.arange(len(n)), sizes), b.column(1).flatten().to_numpy(), b.column(2).flatten().to_numpy()
            p = np.zeros(len(n))
            at = i == pick
            p[row[at]] = v[at]
            w += np.bincount(i, n[row] * v * p[row], m)
        yield pa.RecordBatch.from_arrays([pa.array(range(m), pa.int32()), pa.array(w)], ["i", "v"])

    got = block.select("n", "idx", "val").mapInArrow(partial, "i int, v double").groupBy("i").agg(F.sum("v").alias("v")).orderBy("i").toPandas()
    return got["v"].to_numpy()


def trial_products(block: DataFrame, cands: list[int], m: int, width: int, from_row: int = 0) -> tuple[np.ndarray, np.ndarray]:
    """Products of the candidates from ``from_row`` on with all of ``cands`` and with the ``width`` query columns: one narrow pass, a few rows per task."""
    k = len(cands)
    place = np.full(m, -1)
    place[cands] = np.arange(k)

    def partial(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        G = np.zeros((k - from_row, k + width))
        for b in batches:
            n = b.column(0).to_numpy(zero_copy_only=False).astype(float)
            v = np.nan_to_num(b.column(1).flatten().to_numpy(zero_copy_only=False).astype(float)).reshape(len(n), width)
            row = np.repeat(np.arange(len(n)), np.diff(b.column(2).offsets.to_numpy()))
            at = place[b.column(2).flatten().to_numpy()]
            Z = np.zeros((len(n), k))
            Z[row[at >= 0], at[at >= 0]] = b.column(3).flatten().to_numpy()[at >= 0]
            G += Z[:, from_row:].T @ np.hstack([Z * n[:, None], v])
        yield pa.RecordBatch.from_arrays([pa.array(range(len(G)), pa.int32()), pa.array(G.tolist(), pa.list_(pa.float64()))], ["i", "row"])

    out = np.zeros((k - from_row, k + width))
    for r in block.select("n", "v", "idx", "val").mapInArrow(partial, "i int, row array<double>").select("i", F.posexplode("row").alias("j", "x")).groupBy("i", "j").agg(F.sum("x").alias("x")).collect():
        out[r["i"], r["j"]] = r["x"]
    return out[:, :k], out[:, k:]


def gram_by_join(q: DataFrame, key: str, features: DataFrame, cols: list[str]) -> DataFrame:
    """The oracle: join every row with its features, impute means over matched rows, and sum products of centred columns."""
    from lakegram.operators.profile import to_token

    j = q.select(to_token(key).alias("token")).join(features.select("token", *cols), "token", "left")
    means = j.agg(*[F.avg(c).alias(c) for c in cols]).first()
    z = j.select(*[F.coalesce(F.col(c) - F.lit(means[c]), F.lit(0.0)).alias(c) for c in cols])
    pairs = [(a, b) for i, a in enumerate(cols) for b in cols[i:]]
    agg = z.agg(*[F.sum(F.col(a) * F.col(b)).alias(f"p{i}") for i, (a, b) in enumerate(pairs)])
    return agg.select(F.inline(F.array(*[F.struct(F.lit(a).alias("i"), F.lit(b).alias("j"), F.col(f"p{i}").alias("v")) for i, (a, b) in enumerate(pairs)])))


def ridge(G: np.ndarray, lam: float) -> np.ndarray:
    """A share of each column's own scatter on the diagonal."""
    return G + lam * np.diag(np.diag(G))
