"""Association pruners: how strongly a candidate alone goes with the target."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def pearson_from_moments(m: DataFrame, target: str = "y") -> DataFrame:
    """(…, r): correlation over matched rows; needs n_matched, s1, s2, m_<y>, x_<y> and yy_<y> (matched sum of squares)."""
    n = F.col("n_matched")
    cov = F.col(f"x_{target}") - F.col("s1") * F.col(f"m_{target}") / n
    vx = F.col("s2") - F.col("s1") * F.col("s1") / n
    vy = F.col(f"yy_{target}") - F.col(f"m_{target}") * F.col(f"m_{target}") / n
    return m.withColumn("r", F.when((vx > 0) & (vy > 0), cov / F.sqrt(vx * vy)).otherwise(0.0))


def qcr_exact(joined: DataFrame, by: str = "cand_id", x: str = "x", y: str = "y") -> DataFrame:
    """(cand_id, n, qcr): agreeing less disagreeing quadrants around both means, over rows (or weighted tokens)."""
    means = joined.groupBy(by).agg(F.avg(x).alias("mx"), F.avg(y).alias("my"))
    up = F.signum(F.col(x) - F.col("mx")) * F.signum(F.col(y) - F.col("my"))
    return joined.join(means, by).groupBy(by).agg(F.count(F.lit(1)).alias("n"), (F.sum(up) / F.count(F.lit(1))).alias("qcr"))


def eta_squared(blocks: DataFrame) -> DataFrame:
    """class_blocks() -> (cand_id, n, eta2): between-class over total sum of squares of each candidate."""
    a = blocks.groupBy("cand_id").agg(F.sum("n").alias("n"), F.sum("s1").alias("s"), F.sum("s2").alias("ss"), F.sum(F.col("s1") * F.col("s1") / F.col("n")).alias("b"))
    total, between = F.col("ss") - F.col("s") * F.col("s") / F.col("n"), F.col("b") - F.col("s") * F.col("s") / F.col("n")
    return a.select("cand_id", "n", F.when(total > 0, between / total).otherwise(0.0).alias("eta2"))


def prune(scored: DataFrame, measure: str, tau: float) -> DataFrame:
    """Candidates whose absolute score reaches ``tau``; negative association counts as much as positive."""
    return scored.where(F.abs(F.col(measure)) >= tau)


def leak_guard(scored: DataFrame, measure: str = "r", most: float = 0.99) -> DataFrame:
    """Without candidates that are the target in disguise: |r| above ``most``."""
    return scored.where(F.abs(F.col(measure)) <= most)
