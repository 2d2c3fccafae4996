"""Relational operators around discovery: joins Spark has no single word for, bins, ranks, running sums, sets."""

from __future__ import annotations

from collections.abc import Sequence
from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def broadcast_join(big: DataFrame, small: DataFrame, on: Sequence[str], limit: int = 1_000_000) -> DataFrame:
    """An inner join that broadcasts ``small`` after counting that it has at most ``limit`` rows, and shuffles it otherwise."""
    few = small.limit(limit + 1).count() <= limit
    return big.join(F.broadcast(small) if few else small, list(on))


def merge_join(a: DataFrame, b: DataFrame, on: Sequence[str], how: str = "inner") -> DataFrame:
    return a.join(b.hint("merge"), list(on), how)


def shuffle_join(a: DataFrame, b: DataFrame, on: Sequence[str], how: str = "inner") -> DataFrame:
    return a.join(b.hint("shuffle_hash"), list(on), how)


def asof_join(left: DataFrame, right: DataFrame, by: str, ts: str, values: list[str], prefix: str = "last_") -> DataFrame:
    """Each left row with the latest right row of the same key at or before its time: one sort, no join.

    Of right rows at one time the one with the largest values counts. A left row without an earlier right row gets nulls.
    """
    packed = F.struct(*[F.col(v) for v in values])
    names = left.columns
    l = left.select(F.col(by).alias("__by"), F.col(ts).alias("__ts"), F.lit(1).alias("__side"), F.struct(*[F.col(c) for c in names]).alias("__row"), F.lit(None).cast(right.select(packed.alias("p")).schema["p"].dataType).alias("__v"))  # noqa: E741
    r = right.select(F.col(by).alias("__by"), F.col(ts).alias("__ts"), F.lit(0).alias("__side"), F.lit(None).cast(l.schema["__row"].dataType).alias("__row"), packed.alias("__v"))
    order = Window.partitionBy("__by").orderBy("__ts", "__side", F.col("__v").asc_nulls_last()).rowsBetween(Window.unboundedPreceding, 0)
    both = l.unionByName(r).withColumn("__last", F.last("__v", ignorenulls=True).over(order)).where("__side = 1")
    return both.select("__row.*", *[F.col("__last")[v].alias(f"{prefix}{v}") for v in values])


def interval_join(points: DataFrame, spans: DataFrame, by: list[str], at: str, start: str, stop: str, width: int) -> DataFrame:
    """Points inside [start, stop] of a span with the same key; times in seconds.

    A span is copied to the buckets of ``width`` seconds that it touches, so the join is by key and bucket; a point is in one bucket.
    """
    p = points.withColumn("__b", F.floor(F.col(at) / width))
    s = spans.withColumn("__b", F.explode(F.sequence(F.floor(F.col(start) / width), F.floor(F.col(stop) / width))))
    return p.join(s, [*by, "__b"]).where(F.col(at).between(F.col(start), F.col(stop))).drop("__b")


def path_join(tables: list[DataFrame], keys: list[tuple[str, str]], how: str = "left") -> DataFrame:
    """A chain of joins: ``keys[i]`` joins what is there so far with ``tables[i + 1]``."""
    out = tables[0]
    for t, (a, b) in zip(tables[1:], keys):
        out = out.join(t, F.col(a) == F.col(b), how)
    return out


def fuzzy_join(a: DataFrame, b: DataFrame, left: str, right: str, max_dist: int = 1, block: int = 3) -> DataFrame:
    """Pairs of texts within an edit distance, among those that share the first ``block`` characters."""
    x = a.withColumn("__b", F.substring(left, 1, block))
    y = b.withColumn("__c", F.substring(right, 1, block))
    d = F.levenshtein(F.col(left), F.col(right))
    return x.join(y, F.col("__b") == F.col("__c")).withColumn("dist", d).where(F.col("dist") <= max_dist).drop("__b", "__c")


def topk_per_group(df: DataFrame, by: list[str], order: list[Column], k: int = 1) -> DataFrame:
    return df.withColumn("__r", F.row_number().over(Window.partitionBy(*by).orderBy(*order))).where(F.col("__r") <= k).drop("__r")


def equi_height_bins(df: DataFrame, col: str, order: list[str], n: int = 4) -> DataFrame:
    """ntile over all rows, repeatable through ``order``; for tables that fit one sorted pass. Large ones use bin_edges."""
    return df.withColumn("bin", F.ntile(n).over(Window.orderBy(col, *order)))


def bin_edges(df: DataFrame, col: str, n: int = 4, accuracy: int = 10_000) -> list[float]:
    """Inner edges of equi-height bins by a mergeable quantile sketch."""
    qs = [i / n for i in range(1, n)]
    return list(df.agg(F.percentile_approx(col, qs, accuracy).alias("e")).first()["e"] or [])


def bin_join(df: DataFrame, col: str, edges: DataFrame) -> DataFrame:
    """Values to bins (bin, lo, hi) by range; the edges are as many as there are bins."""
    return df.join(F.broadcast(edges), (F.col(col) >= F.col("lo")) & (F.col(col) < F.col("hi")))


def dummies(df: DataFrame, col: str, levels: list) -> DataFrame:
    """0/1 columns for all levels but the first."""
    return df.select("*", *[(F.col(col) == F.lit(v)).cast("int").alias(f"{col}_{v}") for v in levels[1:]])


def apply_regime(q: DataFrame, key: str, target: str, numeric: list[str], categorical: list[str], regime: str = "key", bins: int = 4) -> tuple[DataFrame, list[str]]:
    """(table, base features): the key only; with categoricals as dummies; or also numerics as equi-height dummies."""
    if regime == "key":
        return q.select(key, target), []
    out, cols = q, []
    for c in categorical:
        levels = [r[0] for r in q.select(c).distinct().orderBy(c).limit(101).collect()]
        if len(levels) > 100:
            continue
        out = dummies(out, c, levels)
        cols += [f"{c}_{v}" for v in levels[1:]]
    if regime == "binned":
        for c in numeric:
            edges = bin_edges(q, c, bins)
            b = sum(((F.col(c) > F.lit(e)).cast("int") for e in edges), F.lit(0))
            out = out.withColumn(f"{c}_bin", b)
            out = dummies(out, f"{c}_bin", list(range(bins)))
            cols += [f"{c}_bin_{i}" for i in range(1, bins)]
    return out.select(key, target, *cols), cols


def running_gain(trace: DataFrame, order: str = "round", value: str = "gain") -> DataFrame:
    w = Window.orderBy(order).rowsBetween(Window.unboundedPreceding, 0)
    return trace.withColumn("total", F.sum(value).over(w))


def token_sets(a: DataFrame, b: DataFrame, op: str) -> DataFrame:
    return {"intersect": a.intersect, "except": a.subtract, "except_all": a.exceptAll, "union": lambda x: a.union(x).distinct()}[op](b)


def union_parts(parts: list[DataFrame]) -> DataFrame:
    return reduce(lambda x, y: x.unionByName(y, allowMissingColumns=True), parts)


def pivot_features(long: DataFrame, names: list[str]) -> DataFrame:
    """(cand_id, token, x) -> one row per token with a column per candidate."""
    return long.groupBy("token").pivot("cand_id", names).agg(F.first("x"))


def clean_query(q: DataFrame, key: str, target: str) -> DataFrame:
    return q.dropna(subset=[key, target])


def impute_mode(df: DataFrame, cols: list[str]) -> DataFrame:
    """Missing categories become the column's most frequent one (ties: the smallest)."""
    fill = {}
    for c in cols:
        best = df.where(F.col(c).isNotNull()).groupBy(c).count().orderBy(F.desc("count"), c).first()
        if best is not None:
            fill[c] = best[c]
    return df.fillna(fill) if fill else df


def impute_bayes(df: DataFrame, cols: list[str], iters: int = 10, tol: float = 1e-3) -> DataFrame:
    """Missing numbers predicted from the other columns by ridge regression, column by column until they settle.

    Each step needs one aggregation (the Gram of the other columns over rows where the column is known); the strengths of noise
    and weights are set by maximising the evidence.
    """
    import numpy as np

    means = df.agg(*[F.avg(c).alias(c) for c in cols]).first()
    known = {c: f"__known_{c}" for c in cols}
    out = df.select("*", *[F.col(c).isNotNull().alias(known[c]) for c in cols])
    start = {c: F.coalesce(F.col(c).cast("double"), F.lit(float(means[c] or 0.0))) for c in cols}
    models: dict[str, list[float]] = {}

    def filled(models) -> DataFrame:
        d = out.select(*[c for c in out.columns if c not in cols], *[start[c].alias(c) for c in cols])
        for c, beta in models.items():
            rest = [x for x in cols if x != c]
            pred = sum((F.col(x) * F.lit(b) for x, b in zip(rest, beta[1:])), F.lit(beta[0]))
            d = d.withColumn(c, F.when(F.col(known[c]), F.col(c)).otherwise(pred))
        return d

    for _ in range(iters):
        change = 0.0
        for c in cols:
            d = filled(models).where(F.col(known[c]))
            rest = [x for x in cols if x != c]
            names = ["__one", *rest, c]
            e = {x: F.col(x) for x in (*rest, c)} | {"__one": F.lit(1.0)}
            pairs = [(a, b) for i, a in enumerate(names) for b in names[i:]]
            row = d.agg(*[F.sum(e[a] * e[b]).alias(f"p{i}") for i, (a, b) in enumerate(pairs)]).first()
            if row["p0"] is None:
                continue
            G = np.zeros((len(names), len(names)))
            for i, (a, b) in enumerate(pairs):
                G[names.index(a), names.index(b)] = G[names.index(b), names.index(a)] = row[f"p{i}"]
            n, mu = G[0, 0], G[0, 1:-1] / G[0, 0]
            X, s = G[1:-1, 1:-1] - n * np.outer(mu, mu), G[1:-1, -1] - mu * G[0, -1]
            yy = G[-1, -1] - G[0, -1] ** 2 / n
            alpha, lam = 1.0 / max(yy / n, 1e-12), 1.0
            for _ in range(30):
                A = lam * np.eye(len(X)) + alpha * X
                w = alpha * np.linalg.solve(A, s)
                gamma = float(np.trace(alpha * np.linalg.solve(A, X)))
                rss = max(yy - 2 * w @ s + w @ X @ w, 1e-12)
                lam, alpha = gamma / max(w @ w, 1e-12), (n - gamma) / rss
            beta = [float(G[0, -1] / n - mu @ w), *map(float, w)]
            change = max(change, max(abs(a - b) for a, b in zip(beta, models.get(c, [0.0] * len(beta)))))
            models[c] = beta
        if change < tol:
            break
    return filled(models).select(*df.columns)
