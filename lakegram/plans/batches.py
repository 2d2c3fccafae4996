"""Trials in parallel: batches of candidates scored against the committed basis, for pools too large for one process."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from lakegram.functions.gso import SPAN, Basis, project
from lakegram.plans.selection import PoolGram


def candidate_rows(spark: SparkSession, pool: PoolGram, chosen: list[int], partitions: int = 4) -> DataFrame:
    """(cand_id, g, gamma, s): what a trial needs of each candidate left: products with the basis, itself and the targets."""
    rows = []
    for i, name in enumerate(pool.names):
        if i not in chosen:
            g = [*pool.G_bc[:, i], *(pool.products(c)[i] for c in chosen)]
            rows.append((name, [float(x) for x in g], float(pool.gamma[i]), [float(x) for x in pool.S_c[i]]))
    return spark.createDataFrame(rows, "cand_id string, g array<double>, gamma double, s array<double>").repartition(partitions, "cand_id")


def evaluate_batches(candidates: DataFrame, basis: Basis, n: int, yy: float, ridge: float = 1e-6, task: str = "regression") -> DataFrame:
    """(cand_id, gain, loss) of adding each candidate to the basis. The basis travels with the function; a batch is one product."""
    explained, df = float((basis.d**2).sum()), 1.0 + basis.size

    def score(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            g = np.array(b["g"].tolist(), float).reshape(len(b), basis.size).T
            A = project(basis, g)
            own = b["gamma"].to_numpy() * (1 + ridge)
            rho2 = own - (A**2).sum(0)
            left = np.array(b["s"].tolist(), float).reshape(len(b), -1) - A.T @ basis.d
            ok = rho2 > SPAN * own
            gain = np.where(ok, (left**2).sum(1) / np.where(ok, rho2, 1.0), 0.0)
            loss = (yy - explained - gain) / n / (1 - (df + 1) / n) ** 2 if task == "regression" else -(explained + gain)
            yield pd.DataFrame({"cand_id": b["cand_id"], "gain": gain, "loss": loss})

    return candidates.mapInPandas(score, "cand_id string, gain double, loss double")


def best_trial(scored: DataFrame) -> tuple[str, float] | None:
    """The trial with the least loss (ties: the smaller name), found by one aggregation."""
    row = scored.agg(F.min(F.struct("loss", "cand_id")).alias("b")).first()["b"]
    return (row["cand_id"], row["loss"]) if row else None
