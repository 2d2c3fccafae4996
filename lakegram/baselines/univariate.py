"""Baselines that judge each candidate alone: correlation, mutual information, and concordance of hashed quadrants."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from lakegram.operators.sketch import concordance_terms, qcr_sketch


def rank_by_corr(joined: DataFrame, top: int | None = None) -> DataFrame:
    """(cand_id, x, y) rows -> candidates by |correlation|; ties by name."""
    s = joined.groupBy("cand_id").agg(F.corr("x", "y").alias("r")).where("r is not null").orderBy(F.desc(F.abs("r")), "cand_id")
    return s.limit(top) if top else s


def rank_by_mi(joined: DataFrame, bins: int = 8, order: str = "token", top: int | None = None) -> DataFrame:
    """Mutual information (nats) of equi-height bins of candidate and target, ties broken by ``order``."""
    w = lambda c: Window.partitionBy("cand_id").orderBy(c, order)
    b = joined.withColumn("bx", F.ntile(bins).over(w("x"))).withColumn("by", F.ntile(bins).over(w("y")))
    cell = b.groupBy("cand_id", "bx", "by").agg(F.count(F.lit(1)).alias("n"))
    t, px, py = Window.partitionBy("cand_id"), Window.partitionBy("cand_id", "bx"), Window.partitionBy("cand_id", "by")
    cell = cell.select("cand_id", "n", F.sum("n").over(t).alias("t"), F.sum("n").over(px).alias("nx"), F.sum("n").over(py).alias("ny"))
    s = cell.groupBy("cand_id").agg(F.sum(F.col("n") / F.col("t") * F.log(F.col("n") * F.col("t") / (F.col("nx") * F.col("ny")))).alias("mi")).orderBy(F.desc("mi"), "cand_id")
    return s.limit(top) if top else s


def quadrant_topk(pool: DataFrame, target: DataFrame, f: int = 20, size: int = 1024) -> DataFrame:
    """(cand_id, token, x) and (token, y): the ``f`` candidates with the largest absolute hashed concordance."""
    q = concordance_terms(target.select(F.lit("y").alias("cand_id"), "token", F.col("y").alias("x")), size)
    return qcr_sketch(concordance_terms(pool, size), q).orderBy(F.desc(F.abs("qcr")), "cand_id").limit(f)
