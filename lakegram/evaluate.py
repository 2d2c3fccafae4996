"""Measures over predictions and over evaluation records (method, query, regime, model, metric, base, augmented, delta_pct, seconds)."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

EVAL_SCHEMA = "method string, query string, regime string, model string, metric string, base double, augmented double, delta_pct double, seconds double"


def rmse(pred: DataFrame) -> DataFrame:
    return pred.agg(F.sqrt(F.avg(F.pow(F.col("label") - F.col("prediction"), 2))).alias("rmse"))


def accuracy(pred: DataFrame) -> DataFrame:
    return pred.agg(F.avg((F.col("label") == F.col("prediction")).cast("double")).alias("accuracy"))


def f1(pred: DataFrame, average: str = "weighted") -> DataFrame:
    """Weighted or macro F1 from confusion counts."""
    c = pred.groupBy("label", "prediction").agg(F.count(F.lit(1)).alias("n"))
    tp = c.where("label = prediction").select(F.col("label").alias("cls"), F.col("n").alias("tp"))
    rows, cols = c.groupBy(F.col("label").alias("cls")).agg(F.sum("n").alias("actual")), c.groupBy(F.col("prediction").alias("p")).agg(F.sum("n").alias("said"))
    each = rows.join(tp, "cls", "left").join(cols, F.col("cls") == F.col("p"), "left").select(
        "actual", (2 * F.coalesce("tp", F.lit(0)) / (F.col("actual") + F.coalesce("said", F.lit(0)))).alias("f"))
    return each.agg((F.sum(F.col("f") * F.col("actual")) / F.sum("actual")).alias("f1") if average == "weighted" else F.avg("f").alias("f1"))


def delta_pct(base: Column, new: Column, lower_better: bool = True) -> Column:
    """Gain in per cent of the base; positive is better."""
    return F.when(base != 0, (base - new) / base * 100 if lower_better else (new - base) / base * 100)


def mean_improvement(ev: DataFrame) -> DataFrame:
    return ev.groupBy("method", "regime", "model").agg(F.avg("delta_pct").alias("mean_delta"))


def win_tie_loss(ev: DataFrame) -> DataFrame:
    d = F.col("delta_pct")
    share = lambda c: F.avg(F.when(c, 1.0).otherwise(0.0))
    return ev.groupBy("method").agg(share(d > 0).alias("win"), share(d == 0).alias("tie"), share(d < 0).alias("loss"))


def engaged_summary(ev: DataFrame) -> DataFrame:
    e = ev.where("delta_pct != 0")
    return e.groupBy("method").agg(F.percentile("delta_pct", 0.1).alias("p10"), F.percentile("delta_pct", 0.5).alias("p50"), F.avg("delta_pct").alias("mean"))


def runtime_summary(ev: DataFrame) -> DataFrame:
    return ev.groupBy("method").agg(F.sum("seconds").alias("total"), F.percentile("seconds", 0.25).alias("q1"), F.percentile("seconds", 0.5).alias("median"),
                                    F.percentile("seconds", 0.75).alias("q3"), F.exp(F.avg(F.log("seconds"))).alias("geo_mean"))


def speedup(a: Column, b: Column) -> Column:
    return a / b


def overhead_share(total: float, compute: float) -> float:
    return max(0.0, 1 - compute / total) if total > 0 else 0.0


def anytime_curve(ev: DataFrame) -> DataFrame:
    """Per method: elapsed seconds and mean gain as queries finish, the slowest counted last."""
    w = Window.partitionBy("method").orderBy("seconds", "query").rowsBetween(Window.unboundedPreceding, 0)
    return ev.select("method", "query", F.sum("seconds").over(w).alias("elapsed"), F.avg("delta_pct").over(w).alias("mean_delta"))


def completion(ev: DataFrame, budget: float = 1800.0) -> DataFrame:
    return ev.groupBy("method").agg(F.avg((F.col("seconds") <= budget).cast("double")).alias("completed"))


def redundancy(names: list[str], G: np.ndarray, most: float = 0.95) -> list[tuple[str, str, float]]:
    """Pairs of chosen columns whose correlation is above ``most``."""
    d = np.sqrt(np.diag(G))
    r = G / np.outer(d, d)
    return [(names[i], names[j], float(r[i, j])) for i in range(len(names)) for j in range(i + 1, len(names)) if abs(r[i, j]) > most]


def pool_counts(result) -> dict:
    return dict(result.counts)


def count_gram_ops(trace) -> dict:
    """Joint-Gram blocks computed per kind: query, candidate and cross."""
    return dict(trace.ops)


def sweep(run, grid: list[dict]) -> list[dict]:
    """Records of ``run(**setting)`` (a dict of measures) over a grid of settings."""
    return [setting | run(**setting) for setting in grid]
