"""From a query table to selected features and the augmented table, with a timer per step."""

from __future__ import annotations

import time
from dataclasses import dataclass, field, replace

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from lakegram.operators import gram, prune, retrieve, scratch, sketch
from lakegram.operators.augment import augment
from lakegram.operators.index import Feature, SketchIndex
from lakegram.plans.selection import PoolGram, Trace, backward_eliminate, forward_refit, forward_select, guard_degree


@dataclass
class QuerySpec:
    """What to predict: key column, target, task, and numeric base features."""

    key: str
    target: str
    task: str = "regression"
    features: list[str] = field(default_factory=list)


@dataclass
class DiscoveryConfig:
    k: int = 20
    tau_reg: float = 0.55
    tau_cls: float = 0.01
    eps: float | str = 1e-3
    ridge: float = 1e-6
    budget: int = 10
    degree: int = 1
    algo: str = "forward"
    reuse: str = "full"
    solver: str = "gso"
    strategy: str = "auto"
    full_gram_limit: int = 4000
    unit: str = "key"
    prune_measure: str = "pearson"
    prune_scale: str = "pearson"
    min_overlap: int = 1
    min_coverage: float = 0.0
    guard: float = 0.99
    exclude: list[int] = field(default_factory=list)
    tau_col: float = 1e-4


@dataclass
class DiscoveryResult:
    selected: list[Feature]
    trace: Trace
    augmented: DataFrame
    seconds: dict
    counts: dict


def _block(q: DataFrame, spec: QuerySpec) -> tuple[int, dict, dict]:
    """n, means and deviations of base columns and target over all rows with a key and a target."""
    cols = [*spec.features, *([spec.target] if spec.task == "regression" else [])]
    row = q.agg(F.count(F.lit(1)).alias("n"), *[F.avg(c).alias(f"m_{c}") for c in cols], *[F.stddev_pop(c).alias(f"s_{c}") for c in cols]).first()
    return row["n"], {c: row[f"m_{c}"] for c in cols}, {c: row[f"s_{c}"] for c in cols}


def standardise_query(q: DataFrame, spec: QuerySpec) -> tuple[DataFrame, int]:
    """Rows with key and target; base columns and a numeric target standardised, missing base cells at the mean."""
    q = q.where(F.col(spec.key).isNotNull() & F.col(spec.target).isNotNull())
    n, mean, sd = _block(q, spec)
    for c in mean:
        q = q.withColumn(c, F.coalesce((F.col(c) - F.lit(mean[c])) / F.lit(sd[c] or 1.0), F.lit(0.0)))
    return q, n


def assemble(pool: DataFrame, q: DataFrame, spec: QuerySpec, n: int, keep: list[str] | None = None, strategy: str = "auto", limit: int = 4000,
             degree: int = 1, power_groups: bool = True) -> PoolGram:
    """Second-order statistics of a pool (cand_id, token, x) and a standardised query, as the selector wants them.

    Spark sends one row per candidate (and class), and either the pool's Gram or, above ``limit`` candidates, one vector per pick.
    """
    if keep is not None:
        pool = pool.where(F.col("cand_id").isin(keep)) if len(keep) <= 1000 else pool.join(pool.sparkSession.createDataFrame([(c,) for c in keep], "cand_id string"), "cand_id", "left_semi")
    cls = spec.target if spec.task == "classification" else None
    cols = [*spec.features, *([] if cls else [spec.target])]
    qs = sketch.query_sketch(q, spec.key, cols).persist()
    # powers are taken of standardised values, and standardised again
    if degree > 1:
        z = gram.standardize_long(pool, gram.candidate_moments(pool, qs, []))
        pool = z.select(F.explode(F.array(*[F.struct((F.col("cand_id") if p == 1 else F.concat("cand_id", F.lit(f"^{p}"))).alias("cand_id"), F.pow("z", F.lit(p)).alias("x")) for p in range(1, degree + 1)])).alias("s"), "token").select("s.cand_id", "token", "s.x")
    m = gram.standardized_moments(gram.candidate_moments(pool, qs, cols)).where("sd > 1e-12").orderBy("cand_id").collect()
    names = [r["cand_id"] for r in m]
    mean, sd = np.array([r["mean"] for r in m]), np.array([r["sd"] for r in m])
    gamma = np.array([float(r["n_matched"]) for r in m])
    dot = lambda c: (np.array([r[f"x_{c}"] for r in m]) - mean * np.array([r[f"m_{c}"] for r in m])) / sd if m else np.zeros(0)
    G_bc = np.array([dot(c) for c in spec.features]).reshape(len(spec.features), len(names))
    blk = {(r["i"], r["j"]): r["v"] for r in sketch.query_block(q.select(*cols), cols).collect()}
    sym = lambda a, b: blk.get((a, b), blk.get((b, a)))
    G_bb = np.array([[sym(a, b) for b in spec.features] for a in spec.features], float).reshape(len(spec.features), len(spec.features))
    # the moments are on the driver already, one row per candidate: no second aggregation over the pool
    stats = pool.sparkSession.createDataFrame([(c, i, float(a), float(b)) for i, (c, a, b) in enumerate(zip(names, mean, sd))], "cand_id string, i int, mean double, sd double")
    z = pool.join(F.broadcast(stats), "cand_id").select("cand_id", "i", "token", ((F.col("x") - F.col("mean")) / F.col("sd")).alias("z"))
    block = gram.token_major(z, qs)
    mass, shift = None, None
    if cls:
        qc = sketch.query_sketch(q, spec.key, spec.features, cls)
        sizes = {r["cls"]: r["n"] for r in q.groupBy(F.col(cls).alias("cls")).agg(F.count(F.lit(1)).alias("n")).collect()}
        labels = sorted(sizes)
        if len(labels) > 100:
            raise ValueError("more than 100 classes")
        at = {c: i for i, c in enumerate(labels)}
        mass = np.array([sizes[c] for c in labels], float)
        sums = np.zeros((len(names), len(labels)))
        pos = {c: i for i, c in enumerate(names)}
        for r in gram.class_blocks(z.withColumnRenamed("z", "x"), qc).collect():
            if r["cand_id"] in pos:
                sums[pos[r["cand_id"]], at[r["cls"]]] = r["s1"]
        base_sums = np.zeros((len(spec.features), len(labels)))
        if spec.features:
            for r in q.groupBy(F.col(cls).alias("cls")).agg(*[F.sum(c).alias(c) for c in spec.features]).collect():
                base_sums[:, at[r["cls"]]] = [r[c] for c in spec.features]
        S_c, S_b = sums / np.sqrt(mass), base_sums / np.sqrt(mass)
        shift = (S_b, S_c)
        G_bb, G_bc, gamma = G_bb - S_b @ S_b.T, G_bc - S_b @ S_c.T, gamma - (S_c**2).sum(1)
        yy = 0.0
    else:
        S_c = dot(spec.target)[:, None] if names else np.zeros((0, 1))
        S_b = np.array([sym(c, spec.target) for c in spec.features], float).reshape(-1, 1)
        yy = float(sym(spec.target, spec.target))
    groups = None
    if degree > 1:
        stems: dict[str, list[int]] = {}
        for i, c in enumerate(names):
            stems.setdefault(c.split("^")[0], []).append(i)
        groups = list(stems.values()) if power_groups else None
    full = strategy == "full" or (strategy == "auto" and len(names) <= limit)
    out = PoolGram(names, n, yy, G_bb, S_b, G_bc, gamma, S_c, spec.task, groups=groups)
    if full:
        G = gram.pool_gram(block, len(names)) if names else np.zeros((0, 0))
        out.G_cc = G - shift[1] @ shift[1].T if cls else G
        out.ops["candidate"] += 1
        qs.unpersist()
    else:
        kept = block.persist()

        def cross(i: int) -> np.ndarray:
            w = gram.pick_products(kept, len(names), i)
            return w - shift[1] @ shift[1][i] if cls else w

        out.cross = cross
    written: list[str] = []

    def rows() -> tuple[DataFrame, DataFrame]:
        """The sketch's rows and the query's, written by the first trial: a trial computes its products anew, not the features and the query."""
        spark, own = pool.sparkSession, q.select(*cols)
        if not written:
            written.append(scratch.write(block.select("n", "v", "idx", "val"), "trial-rows"))
            written.append(scratch.write(own, "trial-query"))
        return spark.read.schema("n long, v array<double>, idx array<int>, val array<double>").parquet(written[0]), spark.read.schema(own.schema).parquet(written[1])

    def release() -> None:
        if not full:
            kept.unpersist()
            qs.unpersist()
        while written:
            scratch.delete(pool.sparkSession, written.pop())

    out.release = release
    if not cls:
        out.fetch = lambda cands, last_only: _fetch(*rows(), len(names), spec, cands, last_only)
    return out


def _fetch(rows: DataFrame, q: DataFrame, m: int, spec: QuerySpec, cands: list[int], last_only: bool) -> tuple[np.ndarray, np.ndarray]:
    """One trial's Gram and target products, base columns first, from the sketch's rows: the block that is computed again where nothing is reused.

    With ``last_only`` a row is computed, the last candidate's; the base columns' own block is computed only without it.
    """
    b, k = len(spec.features), len(cands)
    from_row = k - 1 if last_only else 0
    own_g, sums = gram.trial_products(rows, cands, m, b + 1, from_row)
    G, S = np.zeros((b + k, b + k)), np.zeros((b + k, 1))
    G[b + from_row :, b:], G[b + from_row :, :b], S[b + from_row :, 0] = own_g, sums[:, :b], sums[:, b]
    if last_only:
        return G, S
    G[:b, b:] = sums[:, :b].T
    cols = [*spec.features, spec.target]
    own = {(r["i"], r["j"]): r["v"] for r in sketch.query_block(q.select(*cols), cols).collect()}
    for i, a in enumerate(spec.features):
        G[i, :b] = [own.get((c, a), own.get((a, c))) for c in spec.features]
        S[i] = own[(a, spec.target)]
    return G, S


def score_pool(pool: DataFrame, q: DataFrame, spec: QuerySpec, measure: str = "pearson") -> DataFrame:
    """(cand_id, score): the pruning measure of each candidate, from one aggregation over the pool."""
    if spec.task == "classification":
        return prune.eta_squared(gram.class_blocks(pool, sketch.query_sketch(q, spec.key, [], spec.target))).select("cand_id", F.col("eta2").alias("score"))
    square = next(n for i in range(len(q.columns) + 1) if (n := f"__yy{i}") not in q.columns)
    rows = q.withColumn(square, F.col(spec.target) * F.col(spec.target))
    qs = sketch.query_sketch(rows, spec.key, [spec.target, square])
    if measure == "qcr":  # concordance over tokens, the target being the token's mean
        j = pool.join(qs.select("token", (F.col("v")[0] / F.col("n")).alias("y")), "token")
        return prune.qcr_exact(j).select("cand_id", sketch.qcr_to_r(F.col("qcr")).alias("score"))
    m = gram.candidate_moments(pool, qs, [spec.target, square]).withColumnRenamed(f"m_{square}", f"yy_{spec.target}")
    return prune.pearson_from_moments(m, spec.target).select("cand_id", F.col("r").alias("score"))


def hashed_scores(index: SketchIndex, found: list[tuple[int, int]], q: DataFrame, spec: QuerySpec) -> DataFrame:
    """(cand_id, score): concordance with the target from the hashes that the index holds; no entry is read.

    A token's target is its mean. The query's own hashes are all kept, so every stored hash of a shared token counts.
    """
    y = sketch.query_sketch(q, spec.key, [spec.target]).select(F.lit("y").alias("cand_id"), "token", (F.col("v")[0] / F.col("n")).alias("x"))
    terms = index.concordance(found)
    if terms.limit(1_000_001).count() <= 1_000_000:  # the query's hashes, one a token, then stay where they are
        terms = F.broadcast(terms)
    return sketch.qcr_sketch(terms, sketch.concordance_terms(y, None)).select("cand_id", sketch.qcr_to_r(F.col("qcr")).alias("score"))


def discover(q: DataFrame, spec: QuerySpec, index: SketchIndex, cfg: DiscoveryConfig | None = None) -> DiscoveryResult:
    """Retrieve joinable tables, prune their features, select by the linear proxy, and join the winners."""
    cfg = cfg or DiscoveryConfig()
    seconds: dict[str, float] = {}
    mark = time.time()

    def lap(step: str) -> None:
        nonlocal mark
        now = time.time()
        seconds[step], mark = seconds.get(step, 0.0) + now - mark, now

    degree = guard_degree(spec.task, cfg.degree)
    clean, n = standardise_query(q, spec)
    tokens = retrieve.query_tokens(clean, spec.key).persist()
    n_tokens = tokens.count()
    hits = retrieve.overlap_topk(index.postings(), tokens, cfg.k, cfg.unit, cfg.exclude, cfg.min_overlap, cfg.min_coverage, n_tokens=n_tokens).collect()
    found = [(r["table_id"], r["key_col_id"]) for r in hits]
    lap("retrieval")
    sketches = retrieve.fetch_sketches(index.entries, found, tokens, n_tokens).persist()  # read once, used by each step below
    pool = retrieve.to_long(sketches, index.catalogue(found))
    if cfg.prune_measure == "qcr_sketch" and spec.task == "regression":
        scores = hashed_scores(index, found, clean, spec)
    else:
        scores = score_pool(pool, clean, spec, cfg.prune_measure)
    scored = {r["cand_id"]: r["score"] for r in scores.collect() if r["score"] is not None}
    tau = cfg.tau_cls if spec.task == "classification" else cfg.tau_reg
    keep = sorted(c for c, s in scored.items() if tau <= abs(s) <= (cfg.guard if spec.task == "regression" else 1.0))
    lap("pruning")
    stats = assemble(pool, clean, spec, n, keep, cfg.strategy, cfg.full_gram_limit, degree)
    lap("sketching")
    if cfg.algo == "backward":
        trace = backward_eliminate(stats, cfg.eps, cfg.ridge, cfg.tau_col, cfg.budget)
    elif cfg.solver == "gso" and cfg.reuse == "full":
        trace = forward_select(stats, cfg.budget, cfg.eps, cfg.ridge)
    else:
        trace = forward_refit(stats, cfg.budget, cfg.eps, cfg.ridge, "cholesky" if cfg.solver == "gso" else cfg.solver, cfg.reuse)
    lap("selection")
    stats.release()
    by_name = {f.cand_id: f for f in index.features}
    chosen = []
    for i in trace.picks:
        stem, _, power = stats.names[i].partition("^")
        chosen.append(replace(by_name[stem], cand_id=stats.names[i], power=int(power or 1)))
    out = augment(q, spec.key, chosen, index.entries)
    lap("augmentation")
    tokens.unpersist()
    sketches.unpersist()
    return DiscoveryResult(chosen, trace, out, seconds, {"retrieved": len(scored), "kept": len(stats.names), "selected": len(trace.picks), "tables": len(found)})


def chosen_aggregates(result: DiscoveryResult) -> list[tuple[str, str, str]]:
    """(table, source column, aggregate) of every pick: which aggregate won where several competed."""
    return [(f.table, f.source_col, f.agg) for f in result.selected]
