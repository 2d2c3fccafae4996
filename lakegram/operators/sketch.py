"""Moment sketches of feature tables and of query tables, and hashed concordance sketches."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def triangle(vec: Column) -> Column:
    """Products of every pair i < j of an array, row by row; a null factor gives a null."""
    size = F.size(vec)
    rows = F.transform(F.sequence(F.lit(1), F.greatest(size - 1, F.lit(1))), lambda i: F.transform(F.slice(vec, i + 1, size), lambda x: F.element_at(vec, i) * x))
    return F.when(size > 1, F.flatten(rows)).otherwise(F.array().cast("array<double>"))


def moment_sketch(wide: DataFrame, cols: list[str], store_cross: bool = False) -> DataFrame:
    """(token, n, feat, sq[, cross]): values, squares and optionally pair products of a feature table's row.

    The pair products follow from the values, so they are recomputed when needed unless ``store_cross``.
    """
    d = wide.select("token", "n", F.array(*[F.col(c).cast("double") for c in cols]).alias("feat"))
    d = d.withColumn("sq", F.transform("feat", lambda x: x * x))
    return d.withColumn("cross", triangle(F.col("feat"))) if store_cross else d


def add_powers(wide: DataFrame, cols: list[str], degree: int) -> tuple[DataFrame, list[str], list[int]]:
    """Powers 2..degree of every column beside it: (table, names, group number of each name)."""
    out, names, groups = wide, [], []
    for g, c in enumerate(cols):
        for p in range(1, degree + 1):
            name = c if p == 1 else f"{c}^{p}"
            if p > 1:
                out = out.withColumn(name, F.pow(F.col(c), p))
            names.append(name)
            groups.append(g)
    return out, names, groups


def query_sketch(q: DataFrame, key: str, cols: list[str], cls: str | None = None) -> DataFrame:
    """(token[, class], n, v): rows and column sums of the query per token; null keys are left out."""
    from lakegram.operators.profile import to_token

    by = ["token"] + (["cls"] if cls else [])
    d = q.select(to_token(key).alias("token"), *([F.col(cls).alias("cls")] if cls else []), *[F.col(c).cast("double").alias(c) for c in cols]).where("token is not null")
    return d.groupBy(*by).agg(F.count(F.lit(1)).alias("n"), F.array(*[F.sum(c) for c in cols]).alias("v") if cols else F.array().cast("array<double>").alias("v"))


def query_block(q: DataFrame, cols: list[str]) -> DataFrame:
    """(i, j, v): sums of products of 1 and every pair of columns over all rows, in one aggregation."""
    one = {"1": F.lit(1.0)} | {c: F.col(c).cast("double") for c in cols}
    names = list(one)
    pairs = [(a, b) for i, a in enumerate(names) for b in names[i:]]
    agg = q.agg(*[F.sum(one[a] * one[b]).alias(f"p{i}") for i, (a, b) in enumerate(pairs)])
    return agg.select(F.inline(F.array(*[F.struct(F.lit(a).alias("i"), F.lit(b).alias("j"), F.col(f"p{i}").alias("v")) for i, (a, b) in enumerate(pairs)])))


# ---- concordance


def concordance_terms(long: DataFrame, size: int | None = 1024, value: str = "x") -> DataFrame:
    """(cand_id, token, x) -> (cand_id, term): the ``size`` smallest hashes of token and sign against the candidate's mean.

    A term's hash is that of its token, so sketches of different candidates keep the same tokens. Without a size all are kept.
    Rows may bring their hash as ``h``. Only hashes below a bound are sorted: the bound leaves four times ``size`` rows of a candidate on average, and a candidate of which it
    leaves fewer than ``size`` has none. Means and bounds, a row per candidate, are broadcast.
    """
    hashed = long.select("cand_id", F.col(value).alias("x"), F.col("h") if "h" in long.columns else F.md5("token").alias("h"))
    mean = hashed.groupBy("cand_id").agg(F.avg("x").alias("mean"), F.count(F.lit(1)).alias("n"))
    if size is None:
        return hashed.join(F.broadcast(mean.select("cand_id", "mean")), "cand_id").select("cand_id", "h", (F.col("x") >= F.col("mean")).alias("up"))
    lead = F.conv(F.substring("h", 1, 8), 16, 10).cast("long")
    bounds = mean.withColumn("bound", F.ceil(F.lit(4.0 * size * 2**32) / F.col("n")))
    kept = hashed.select("cand_id", "h", lead.alias("lead")).join(F.broadcast(bounds), "cand_id").where("lead < bound").groupBy("cand_id").agg(F.count(F.lit(1)).alias("left"))
    limits = bounds.join(kept, "cand_id", "left").select("cand_id", "mean", F.when(F.col("left") >= size, F.col("bound")).otherwise(2**32).alias("bound"))
    few = hashed.join(F.broadcast(limits), "cand_id").where(lead < F.col("bound")).select("cand_id", "h", (F.col("x") >= F.col("mean")).alias("up"))
    first = Window.partitionBy("cand_id").orderBy("h")
    return few.withColumn("place", F.row_number().over(first)).where(F.col("place") <= size).select("cand_id", "h", "up")


def qcr_sketch(terms: DataFrame, q_terms: DataFrame) -> DataFrame:
    """(cand_id, matches, qcr): agreeing less disagreeing signs over the terms that both sketches keep."""
    q = q_terms.select(F.col("h").alias("q_h"), F.col("up").alias("q_up"))
    return terms.join(q, F.col("h") == F.col("q_h")).groupBy("cand_id").agg(
        F.count(F.lit(1)).alias("matches"), (F.sum(F.when(F.col("up") == F.col("q_up"), 1).otherwise(-1)) / F.count(F.lit(1))).alias("qcr"))


def qcr_to_r(qcr: Column) -> Column:
    """Pearson correlation of Gaussian pairs with this concordance."""
    return F.sin(F.lit(3.141592653589793) / 2 * qcr)
