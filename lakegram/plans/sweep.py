"""The relational sweep: conditional statistics as (i, j, v) triples, pivoted by joins.

Pivoting on p replaces v(i, j) by v(i, j) - v(i, p) v(p, j) / v(p, p) and drops p: what is left is the Gram of residuals
given p. A round of selection takes the feature with the largest v(i, y)² / v(i, i).
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def pivot(triples: DataFrame, p: str) -> DataFrame:
    row = triples.where(F.col("j") == p).select(F.col("i").alias("ri"), F.col("v").alias("rv"))
    col = triples.where(F.col("i") == p).select(F.col("j").alias("cj"), F.col("v").alias("cv"))
    dia = triples.where((F.col("i") == p) & (F.col("j") == p)).first()["v"]
    d = triples.where((F.col("i") != p) & (F.col("j") != p))
    return d.join(F.broadcast(row), d["i"] == F.col("ri")).join(F.broadcast(col), d["j"] == F.col("cj")).select("i", "j", (F.col("v") - F.col("rv") * F.col("cv") / F.lit(dia)).alias("v"))


def round_scores(triples: DataFrame, n: int, df: int, target: str = "y") -> DataFrame:
    """(cand_id, gain, loss): every remaining feature's fall of the residual and the generalised cross-validation after it."""
    yy = F.lit(triples.where((F.col("i") == target) & (F.col("j") == target)).first()["v"])
    dia = triples.where((F.col("i") == F.col("j")) & (F.col("i") != target)).select(F.col("i").alias("cand_id"), F.col("v").alias("vv"))
    s = triples.where((F.col("j") == target) & (F.col("i") != target)).select(F.col("i").alias("si"), F.col("v").alias("sv"))
    g = dia.join(s, F.col("cand_id") == F.col("si")).where("vv > 0").select("cand_id", (F.col("sv") * F.col("sv") / F.col("vv")).alias("gain"))
    return g.withColumn("loss", (yy - F.col("gain")) / n / F.pow(F.lit(1.0 - (df + 1) / n), 2))


def forward(triples: DataFrame, n: int, rounds: int, target: str = "y") -> list[tuple[int, str, float]]:
    """(round, pick, loss) of the greedy by sweeps; triples of a pool are m² rows and are cached between rounds."""
    out = []
    for r in range(1, rounds + 1):
        best = round_scores(triples, n, r, target).orderBy("loss", "cand_id").first()
        if best is None:
            break
        out.append((r, best["cand_id"], best["loss"]))
        triples = pivot(triples, best["cand_id"]).cache()
    return out
