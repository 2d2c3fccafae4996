"""Augmenters to compare with. Each returns a DiscoveryResult-like record: names chosen, the augmented table, seconds."""

from __future__ import annotations

import time
from collections.abc import Callable
from dataclasses import dataclass

import numpy as np
from pyspark.ml.classification import LogisticRegression, RandomForestClassifier
from pyspark.ml.feature import VectorAssembler
from pyspark.ml.regression import LinearRegression, RandomForestRegressor
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from lakegram.models import cv_loss, fold
from lakegram.plans.discover import QuerySpec, assemble, standardise_query
from lakegram.plans.selection import forward_select


@dataclass
class Augmented:
    selected: list[str]
    table: DataFrame
    seconds: float


def _join(q: DataFrame, key: str, wide: DataFrame, cols: list[str]) -> DataFrame:
    from lakegram.operators.augment import augment_wide

    return augment_wide(q, key, wide, cols)


def base_model(q: DataFrame, spec: QuerySpec, model: str = "forest", folds: int = 5) -> float:
    """The loss without augmentation."""
    return cv_loss(q, spec, spec.features, model, folds)


def coreset_noise(q: DataFrame, spec: QuerySpec, wide: DataFrame, cols: list[str], sample: float = 0.3, noise: int = 10, quantiles=(0.5, 0.8, 0.95), seed: int = 42) -> Augmented:
    """Join everything on a sample, add random columns, and keep candidates that a forest ranks above the noise.

    The threshold is swept over quantiles of the noise columns' importance; the set with the least loss on the rest wins.
    """
    began = time.time()
    j = _join(q, spec.key, wide, cols).fillna(0.0, subset=cols)
    for i in range(noise):
        j = j.withColumn(f"__noise{i}", F.pmod(F.xxhash64(F.lit(seed + i), F.col(spec.key)), F.lit(10_000)) / 10_000.0)
    j = j.withColumn("__part", fold(F.col(spec.key), 100))
    names = [*spec.features, *cols, *[f"__noise{i}" for i in range(noise)]]
    forest = (RandomForestRegressor if spec.task == "regression" else RandomForestClassifier)(labelCol=spec.target, featuresCol="__x", numTrees=20, maxDepth=6, seed=seed)
    data = VectorAssembler(inputCols=names, outputCol="__x", handleInvalid="keep").transform(j)
    weight = forest.fit(data.where(F.col("__part") < int(100 * sample))).featureImportances.toArray()
    own, rand = weight[len(spec.features) : len(spec.features) + len(cols)], weight[-noise:]
    best = (cv_loss(q, spec, spec.features), [])
    for qn in quantiles:
        keep = [c for c, w in zip(cols, own) if w > np.quantile(rand, qn)]
        if keep:
            loss = cv_loss(j, spec, [*spec.features, *keep])
            if loss < best[0]:
                best = (loss, keep)
    return Augmented(best[1], _join(q, spec.key, wide, best[1]), time.time() - began)


def path_ranker(q: DataFrame, spec: QuerySpec, tables: dict[str, DataFrame], edges: list[tuple[str, str, str, str]], start: str, hops: int = 2, kappa: int = 10) -> Augmented:
    """Breadth first over a graph of keys: join each path, and pick columns by |rank correlation| with the target less
    their mean |rank correlation| with those picked before, until none gains more than 0.01.

    ``edges`` are (table, column, other table, other column). A table may end several paths, but is once on each; a column that
    another path or the query has already is named by its path. All columns are brought to one row per query key, so any two
    can be compared; cost is the number of paths, which grows with the degree to the power ``hops``.
    """
    began = time.time()
    frontier = [((start,), q)]
    key = _free("__k", q.columns)
    wide = q.groupBy(F.col(spec.key).alias(key)).agg(F.avg(spec.target).alias(spec.target))
    cands: list[str] = []
    for _ in range(hops):
        grown = []
        for path, df in frontier:
            for a, ca, b, cb in edges:
                if a != path[-1] or b in path or ca not in df.columns:
                    continue
                kinds = {c: k for c, k in tables[b].dtypes if c != cb}
                numbers = [c for c, k in kinds.items() if k in ("double", "float", "int", "bigint", "smallint") or k.startswith("decimal")]
                name = {c: c if c not in cands and c not in q.columns else ">".join((*path[1:], b, c)) for c in numbers}
                at = _free("__at", df.columns)
                t = tables[b].groupBy(F.col(cb).alias(at)).agg(*[F.avg(c).alias(name[c]) for c in numbers])
                j = df.join(t.where(F.col(at).isNotNull()), F.col(f"`{ca}`") == F.col(at), "left").drop(at)
                # the next hop finds its keys under their own names
                hop = j.select("*", *[F.col(f"`{name[c]}`").alias(c) for c in numbers if name[c] != c and c not in j.columns])
                grown.append(((*path, b), hop))
                if numbers:
                    own = _free("__own", wide.columns)
                    part = j.groupBy(F.col(spec.key).alias(own)).agg(*[F.avg(f"`{name[c]}`").alias(name[c]) for c in numbers])
                    wide = wide.join(part, F.col(key) == F.col(own), "left").drop(own)
                    cands += name.values()
        frontier = grown
    r = _rank_corrs(wide, [*cands, spec.target])
    rel, red, chosen = {c: abs(r[c, spec.target]) for c in cands}, dict.fromkeys(cands, 0.0), []
    while len(chosen) < kappa and len(chosen) < len(cands):
        worth = {c: rel[c] - (red[c] / len(chosen) if chosen else 0.0) for c in cands if c not in chosen}
        best = min(worth, key=lambda c: (-worth[c], c))
        if worth[best] <= 0.01:
            break
        chosen.append(best)
        for c in cands:
            red[c] += abs(r[c, best])
    table = q.join(wide.select(key, *[F.col(f"`{c}`") for c in chosen]), F.col(spec.key) == F.col(key), "left").drop(key)
    return Augmented(chosen, table, time.time() - began)


def _free(name: str, taken: list[str]) -> str:
    while name in taken:
        name += "_"
    return name


def _rank_corrs(df: DataFrame, cols: list[str], grid: int = 64) -> dict[tuple[str, str], float]:
    """Spearman correlations of all pairs of columns over quantile ranks, where both have values: two jobs for all pairs."""
    x = df.select(*[F.col(f"`{c}`").cast("double").alias(f"c{i}") for i, c in enumerate(cols)])
    cuts = x.agg(*[F.percentile_approx(f"c{i}", [g / grid for g in range(1, grid)], 2000).alias(f"c{i}") for i in range(len(cols))]).first()
    def rank(c: str):
        below = F.filter(F.lit(sorted(set(cuts[c] or [0.0]))), lambda v: v < F.col(c))
        return F.when(F.col(c).isNotNull(), F.size(below)).cast("double").alias(c)

    ranks = x.select(*[rank(c) for c in x.columns])
    pairs = [(i, j) for i in range(len(cols)) for j in range(i)]
    got = ranks.agg(*[F.corr(f"c{i}", f"c{j}").alias(f"p{i}_{j}") for i, j in pairs]).first() if pairs else []
    out = {(c, c): 1.0 for c in cols}
    for (i, j), v in zip(pairs, got):
        out[cols[i], cols[j]] = out[cols[j], cols[i]] = 0.0 if v is None or np.isnan(v) else float(v)
    return out


def linear_proxy_single(q: DataFrame, spec: QuerySpec, tables: dict[str, tuple[DataFrame, list[str]]], eps: float = 1e-3) -> Augmented:
    """Greedy over whole tables with the linear proxy: a table's means are accepted together when the loss falls."""
    from lakegram.functions import gso

    began = time.time()
    clean, n = standardise_query(q, spec)
    parts = [t.select("token", *c).unpivot(["token"], c, "cand_id", "x").where("x is not null") for t, c in tables.values()]
    pool = parts[0]
    for p in parts[1:]:
        pool = pool.unionByName(p)
    stats = assemble(pool, clean, spec, n, strategy="full")
    at = {c: i for i, c in enumerate(stats.names)}
    G = np.block([[stats.G_bb, stats.G_bc], [stats.G_bc.T, stats.G_cc]])
    S, b = np.vstack([stats.S_b, stats.S_c]), len(stats.G_bb)

    def loss(cols: list[int]) -> float:
        out = gso.empty(S.shape[1])
        for i, c in enumerate(cols):
            try:
                out = gso.append(out, G[np.ix_(cols[:i], [c])][:, 0] if out.size == i else G[np.ix_(kept, [c])][:, 0], G[c, c] * (1 + 1e-6), S[c])
            except np.linalg.LinAlgError:
                return np.inf
            kept = cols[: i + 1]
        e = float((out.d**2).sum())
        return (stats.yy - e) / stats.n / (1 - (1 + len(cols)) / stats.n) ** 2 if spec.task == "regression" else -e

    have, names = list(range(b)), []
    now = loss(have)
    todo = dict(tables)
    while todo:
        tried = sorted((loss([*have, *(b + at[c] for c in cols if c in at)]), name) for name, (_, cols) in todo.items())
        if not tried or now - tried[0][0] < eps:
            break
        now, name = tried[0]
        have += [b + at[c] for c in todo[name][1] if c in at]
        names += todo.pop(name)[1]
    table = q
    for t, cols in tables.values():
        if any(c in names for c in cols):
            table = _join(table, spec.key, t, cols)
    return Augmented(names, table, time.time() - began)


def default_proposer(cols: list[str], round_: int) -> list[tuple[str, F.Column]]:
    """Ratios, products and logs of base columns: what a writer of features proposes, without a network."""
    out = []
    for i, a in enumerate(cols):
        out.append((f"log_{a}", F.log1p(F.abs(F.col(a)))))
        for b in cols[i + 1 :]:
            out += [(f"{a}_x_{b}", F.col(a) * F.col(b)), (f"{a}_per_{b}", F.col(a) / F.when(F.col(b) != 0, F.col(b)))]
    return out[round_::3]


def group_statistics(q: DataFrame, spec: QuerySpec) -> tuple[DataFrame, list[str]]:
    """Beside each text column of the query: the rows of its group, and the group's means of the base features. The target is not read.

    Groups are counted before they are joined back, and a null is a group of its own.
    """
    names, out = [], q
    for c in [c for c, k in q.dtypes if k == "string" and c not in (spec.key, spec.target)]:
        new = {f"rows_by_{c}": F.count(F.lit(1)).cast("double")} | {f"mean_{f}_by_{c}": F.avg(f) for f in spec.features}
        new = {n: e for n, e in new.items() if n not in q.columns}
        at = _free("__g", out.columns)
        g = q.groupBy(F.col(c).alias(at)).agg(*[e.alias(n) for n, e in new.items()]) if new else None
        if g is not None:
            out = out.join(g, F.col(c).eqNullSafe(F.col(at)), "left").drop(at)
            names += new
    return out, names


def proposer_loop(q: DataFrame, spec: QuerySpec, proposer: Callable = default_proposer, rounds: int = 3, model: str = "linear") -> Augmented:
    """Propose, validate, keep if better; each proposal costs a cross-validated fit. Group statistics are proposed before the proposer's own."""
    began, have = time.time(), list(spec.features)
    table, stats = group_statistics(q, spec)
    best = cv_loss(table, spec, have, model)
    kept = []
    for r in range(rounds):
        for name, expr in [*((c, F.col(c)) for c in stats if r == 0), *proposer(spec.features, r)]:
            trial = table.withColumn(name, F.coalesce(expr, F.lit(0.0)))
            loss = cv_loss(trial, spec, [*have, name], model)
            if loss < best - 1e-9:
                best, table, have = loss, trial, [*have, name]
                kept.append(name)
    table = table.drop(*[c for c in stats if c not in kept])
    return Augmented(kept, table, time.time() - began)


def l1_select(wide: DataFrame, spec: QuerySpec, cols: list[str], alpha: float = 0.01) -> list[str]:
    """Columns with a weight in a lasso (or L1 logistic) fit on the materialised join."""
    d = VectorAssembler(inputCols=cols, outputCol="__x").transform(wide.fillna(0.0, subset=cols))
    if spec.task == "regression":
        sd = wide.agg(F.stddev_pop(spec.target).alias("s")).first()["s"] or 1.0
        fit = LinearRegression(labelCol=spec.target, featuresCol="__x", elasticNetParam=1.0, regParam=alpha * sd).fit(d)
        w = fit.coefficients.toArray()
    else:
        w = np.abs(LogisticRegression(labelCol=spec.target, featuresCol="__x", elasticNetParam=1.0, regParam=alpha).fit(d).coefficientMatrix.toArray()).sum(0)
    return [c for c, x in zip(cols, w) if abs(x) > 1e-12]


def retrieve_join_select(q: DataFrame, spec: QuerySpec, wide: DataFrame, cols: list[str], sample: float = 0.1, alpha: float = 0.01) -> Augmented:
    """Retrieve, materialise the wide join on a sample of the query, and select on it."""
    began = time.time()
    j = _join(q.where(fold(F.col(spec.key), 1000) < int(1000 * sample)), spec.key, wide, cols)
    keep = l1_select(j, spec, cols, alpha)
    return Augmented(keep, _join(q, spec.key, wide, keep), time.time() - began)


def retrieve_all(q: DataFrame, spec: QuerySpec, wide: DataFrame, cols: list[str]) -> Augmented:
    """Keep every retrieved feature."""
    began = time.time()
    return Augmented(cols, _join(q, spec.key, wide, cols), time.time() - began)


def naive_forward(q: DataFrame, spec: QuerySpec, wide: DataFrame, cols: list[str], budget: int = 3, eps: float = 1e-3) -> list[tuple[str, float]]:
    """Join everything and refit a linear regression per trial: the reference for exactness, O(m k) fits."""
    j = _join(q, spec.key, wide, cols)
    mean = j.agg(*[F.avg(c).alias(c) for c in cols]).first()
    j = j.fillna({c: mean[c] for c in cols}).cache()
    row = j.agg(F.count(F.lit(1)).alias("n"), F.var_pop(spec.target).alias("v")).first()
    n, var = row["n"], row["v"]

    def loss(xs: list[str]) -> float:
        d = VectorAssembler(inputCols=xs, outputCol="__x").transform(j)
        s = LinearRegression(labelCol=spec.target, featuresCol="__x", solver="normal").fit(d).summary
        return s.meanSquaredError / var / (1 - (1 + len(xs)) / n) ** 2

    have, out, now = list(spec.features), [], 1 / (1 - 1 / n) ** 2
    if have:
        now = loss(have)
    while len(out) < budget:
        tried = sorted((loss([*have, c]), c) for c in cols if c not in have)
        if not tried or now - tried[0][0] < eps:
            break
        now, c = tried[0]
        have.append(c)
        out.append((c, now))
    j.unpersist()
    return out


def mean_only(q: DataFrame, spec: QuerySpec, pool: DataFrame, budget: int = 10) -> list[str]:
    """Our selection on means alone."""
    clean, n = standardise_query(q, spec)
    return forward_select(assemble(pool.where(F.col("cand_id").startswith("mean_")), clean, spec, n), budget).selected
