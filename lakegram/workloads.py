"""The experiment workloads on the given tables. ``run(id, spark, sf_dir)`` returns rows of measures as a DataFrame.

Each workload needs an index of the lake; ``index_for`` builds it once per folder and set of options under the scratch
root and finds it again. Targets that are raw columns are negative controls, derived ones must be found.
"""

from __future__ import annotations

import atexit
import hashlib
import json
import os
import resource
import shutil
import subprocess
import sys
import tempfile
import time
from dataclasses import replace
from functools import lru_cache

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from lakegram import evaluate
from lakegram.baselines import augmenters, retrieval, univariate
from lakegram.models import cv_loss
from lakegram.operators import relational, retrieve
from lakegram.operators.index import IndexOptions, SketchIndex, build_index, file_bytes
from lakegram.operators.profile import to_token
from lakegram.plans import discover as d
from lakegram.plans import selection
from lakegram.sources import lake as L
from lakegram.streaming import maintain


def _root(spark: SparkSession) -> str:
    root = spark.conf.get("spark.checkpoint.dir", None)
    if root:
        return root.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
    return _local()


@lru_cache
def _local() -> str:
    path = tempfile.mkdtemp(prefix="lakegram-")
    atexit.register(shutil.rmtree, path, ignore_errors=True)
    return path


def index_for(spark: SparkSession, sf_dir: str, opts: IndexOptions | None = None, tables: list[str] | None = None, **lake) -> tuple[L.LakeCatalog, SketchIndex]:
    opts = opts or IndexOptions(sample=100_000)
    cat = L.base(spark, sf_dir, **lake)
    if tables:
        cat.entries = [e for e in cat.entries if e.name in tables]
    tag = hashlib.md5(f"{sf_dir}{opts}{[e.name for e in cat.entries]}{spark.sparkContext.applicationId}".encode()).hexdigest()[:12]
    path = f"{_root(spark)}/index-{tag}"
    try:
        return cat, SketchIndex(spark, path)
    except Exception as e:  # noqa: BLE001
        if "PATH_NOT_FOUND" not in str(e):
            raise
    return cat, build_index(spark, cat, path, opts)


# ---- query tables by workload


def query_table(wid: str, spark: SparkSession, sf_dir: str) -> tuple[DataFrame, d.QuerySpec, dict]:
    """(query, spec, lake options) of a workload with one query."""
    t = lambda n: L.load(spark, sf_dir, n)
    rev = lambda: L.q_revenue(t("orders"), t("lineitem"))
    if wid == "W1":
        return rev(), d.QuerySpec("o_orderkey", "y"), {}
    if wid == "W2":
        return rev(), d.QuerySpec("o_orderkey", "y"), {"redundant": True}
    if wid == "W3":
        return L.q_spend(t("customer"), t("orders")), d.QuerySpec("c_custkey", "y"), {}
    if wid == "W4":
        return L.q_sale(t("lineitem"), t("part")), d.QuerySpec("l_partkey", "y", features=["l_quantity", "l_discount", "l_tax"]), {}
    if wid == "W5":
        return t("events").select("user_id", F.col("value").alias("y")), d.QuerySpec("user_id", "y"), {}
    if wid == "W5b":
        return t("customer").select("c_custkey", F.col("c_acctbal").alias("y")), d.QuerySpec("c_custkey", "y"), {}
    if wid == "W6":
        total = t("events").groupBy("user_id").agg(F.sum("value").alias("y"))
        c = t("customer").select("c_custkey").join(total, F.col("c_custkey") == F.col("user_id"), "left").select("c_custkey", F.coalesce("y", F.lit(0.0)).alias("y"))
        return c, d.QuerySpec("c_custkey", "y"), {}
    if wid == "W7":
        f = t("lineitem").groupBy("l_orderkey").agg(F.max("l_extendedprice").alias("p"), F.count_distinct("l_returnflag").alias("f"))
        m = f.agg(F.avg("p").alias("mp"), F.stddev_pop("p").alias("sp"), F.avg("f").alias("mf"), F.stddev_pop("f").alias("sf")).first()
        y = 3 * (F.col("p") - m["mp"]) / m["sp"] - 2 * (F.col("f") - m["mf"]) / m["sf"] + L.jitter(F.col("l_orderkey"))
        return f.select(F.col("l_orderkey").alias("o_orderkey"), y.alias("y")), d.QuerySpec("o_orderkey", "y"), {}
    if wid in ("W8", "W9"):
        return t("labels").select("doc_id", F.col("quality" if wid == "W8" else "toxic").alias("y")), d.QuerySpec("doc_id", "y", "classification"), {}
    if wid == "W10":
        return t("customer").select("c_custkey", F.col("c_mktsegment").alias("y")), d.QuerySpec("c_custkey", "y", "classification"), {}
    if wid == "W11":
        return L.q_big(t("orders"), t("lineitem")), d.QuerySpec("o_orderkey", "y", "classification"), {}
    if wid in ("W24cube", "W24square"):
        f = t("lineitem").groupBy("l_orderkey").agg(F.avg("l_quantity").alias("q"))
        m = f.agg(F.avg("q").alias("m"), F.stddev_pop("q").alias("s")).first()
        z = (F.col("q") - m["m"]) / m["s"]
        return f.select(F.col("l_orderkey").alias("o_orderkey"), (F.pow(z, 3 if wid == "W24cube" else 2) + L.jitter(F.col("l_orderkey"))).alias("y")), d.QuerySpec("o_orderkey", "y"), {}
    raise KeyError(wid)


def config(spec: d.QuerySpec, **kw) -> d.DiscoveryConfig:
    return replace(d.DiscoveryConfig(tau_reg=0.1, budget=6, eps=1e-3), **kw)


def discover_one(wid: str, spark: SparkSession, sf_dir: str, opts: IndexOptions | None = None, **kw) -> tuple[d.DiscoveryResult, DataFrame, d.QuerySpec, SketchIndex]:
    q, spec, lake = query_table(wid, spark, sf_dir)
    cat, index = index_for(spark, sf_dir, opts, **lake)
    own = {"W5": ["event_k"], "W5b": ["customer"], "W10": ["customer"]}.get(wid, [])
    return d.discover(q, spec, index, config(spec, exclude=[cat.id_of(n) for n in own], **kw)), q, spec, index


# ---- reports


def _frame(spark: SparkSession, rows: list[dict], schema: str) -> DataFrame:
    names = [f.split()[0] for f in schema.split(", ")]
    return spark.createDataFrame([tuple(r.get(n) for n in names) for r in rows], schema)


def trace_report(wid: str, spark: SparkSession, sf_dir: str, **kw) -> DataFrame:
    """Picks with their loss and gain."""
    r, *_ = discover_one(wid, spark, sf_dir, **kw)
    return _frame(spark, [{"query": wid, "round": x[0], "cand_id": x[1], "loss": float(x[2]), "gain": float(x[3])} for x in r.trace.rows], "query string, round int, cand_id string, loss double, gain double")


#: Base columns of the queries' own tables: (table, key, numeric, categorical).
BASE = {"W1": ("orders", "o_orderkey", [], ["o_orderstatus", "o_orderpriority"]), "W11": ("orders", "o_orderkey", [], ["o_orderstatus", "o_orderpriority"]),
        "W3": ("customer", "c_custkey", ["c_acctbal"], ["c_mktsegment"])}


def with_regime(wid: str, spark: SparkSession, sf_dir: str, q: DataFrame, spec: d.QuerySpec, regime: str) -> tuple[DataFrame, list[str]]:
    """The query with its base columns in a regime: none, categoricals as dummies, or also numerics in four dummy-coded bins."""
    if regime == "key" or wid not in BASE:
        return q, [c for c in spec.features if regime != "key"]
    table, key, numeric, categorical = BASE[wid]
    own = L.load(spark, sf_dir, table).select(F.col(key).alias("__k"), *numeric, *categorical)
    wide = q.join(own, F.col(spec.key) == F.col("__k"), "left").drop("__k")
    out, cols = relational.apply_regime(wide, spec.key, spec.target, numeric, categorical, regime)
    names = [f"b{i}" for i in range(len(cols))]
    return out.toDF(spec.key, spec.target, *names), names


def accuracy_report(spark: SparkSession, sf_dir: str, wids=("W1", "W3", "W8", "W11"), regimes=("key", "categorical", "binned"), models=("forest",), folds: int = 3) -> DataFrame:
    """Held-out loss with and without augmentation, by regime and model."""
    rows = []
    for wid in wids:
        q0, spec0, lake = query_table(wid, spark, sf_dir)
        _, index = index_for(spark, sf_dir, **lake)
        for regime in regimes:
            q, cols = with_regime(wid, spark, sf_dir, q0, spec0, regime)
            spec = replace(spec0, features=cols)
            began = time.time()
            r = d.discover(q, spec, index, config(spec))
            took = time.time() - began
            names = [f"f{i}" for i in range(len(r.selected))]
            table = r.augmented.toDF(*q.columns, *names).cache()
            for model in models:
                b = cv_loss(table, spec, cols, model, folds)
                a = cv_loss(table, spec, [*cols, *names], model, folds)
                rows.append({"method": "OURS", "query": wid, "regime": regime, "model": model, "metric": "rmse" if spec.task == "regression" else "1-f1", "base": float(b), "augmented": float(a),
                             "delta_pct": float((b - a) / b * 100 if b else 0.0), "seconds": took})
            table.unpersist()
    return _frame(spark, rows, evaluate.EVAL_SCHEMA)


def rival_report(spark: SparkSession, sf_dir: str, wid: str = "W1", folds: int = 3) -> DataFrame:
    """All augmenters on one query, with the same candidates from the order lines."""
    from lakegram.queries.core import NAMES, line_features

    q, spec, _ = query_table(wid, spark, sf_dir)
    wide = line_features(spark, sf_dir).cache()
    base = cv_loss(q, spec, [], "forest", folds)
    rows = []

    def put(method: str, names: list[str], table: DataFrame, seconds: float) -> None:
        loss = cv_loss(table, spec, names, "forest", folds) if names else base
        rows.append({"method": method, "query": wid, "regime": "key", "model": "forest", "metric": "rmse", "base": base, "augmented": loss, "delta_pct": (base - loss) / base * 100, "seconds": seconds})

    began = time.time()
    clean, n = d.standardise_query(q, spec)
    pool = wide.unpivot(["token"], NAMES, "cand_id", "x").where("x is not null")
    t = selection.forward_select(d.assemble(pool, clean, spec, n), 6)
    put("OURS", t.selected, augmenters._join(q, spec.key, wide, t.selected), time.time() - began)
    for name, run in {
        "CORESET": lambda: augmenters.coreset_noise(q, spec, wide, NAMES),
        "LINPROXY": lambda: augmenters.linear_proxy_single(q, spec, {"lines": (wide, [c for c in NAMES if c.startswith("mean_")])}),
        "JOIN-L1": lambda: augmenters.retrieve_join_select(q, spec, wide, NAMES),
        "RETRIEVE-ALL": lambda: augmenters.retrieve_all(q, spec, wide, NAMES),
        "LLMFE": lambda: augmenters.proposer_loop(q, spec),
    }.items():
        a = run()
        put(name, a.selected, a.table, a.seconds)
    began = time.time()
    y = clean.select(to_token(spec.key).alias("token"), "y")
    top = [r["cand_id"] for r in univariate.quadrant_topk(pool, y, 6).collect()]
    put("QUADRANT", top, augmenters._join(q, spec.key, wide, top), time.time() - began)
    wide.unpersist()
    return _frame(spark, rows, evaluate.EVAL_SCHEMA)


def leave_one_out(spark: SparkSession, sf_dir: str, tables=("customer", "supplier", "part", "orders"), folds: int = 3) -> DataFrame:
    """Each table with a numeric target as the query, itself out of the lake; a tie is no selection."""
    cat, index = index_for(spark, sf_dir)
    rows = []
    for name, key, target in (("customer", "c_custkey", "c_acctbal"), ("supplier", "s_suppkey", "s_acctbal"), ("part", "p_partkey", "p_retailprice"), ("orders", "o_orderkey", "o_totalprice")):
        if name not in tables:
            continue
        q, spec = cat.table(name).select(key, F.col(target).alias("y")), d.QuerySpec(key, "y")
        began = time.time()
        r = d.discover(q, spec, index, config(spec, exclude=[cat.id_of(name)], eps="auto"))
        took = time.time() - began
        names = [f"f{i}" for i in range(len(r.selected))]
        b = cv_loss(q, spec, [], "forest", folds)
        a = cv_loss(r.augmented.toDF(key, "y", *names), spec, names, "forest", folds) if names else b
        rows.append({"method": "OURS", "query": name, "regime": "key", "model": "forest", "metric": "rmse", "base": b, "augmented": a, "delta_pct": (b - a) / b * 100 if b else 0.0, "seconds": took})
    return _frame(spark, rows, evaluate.EVAL_SCHEMA)


def step_breakdown(spark: SparkSession, sf_dir: str, wids=("W1", "W3")) -> DataFrame:
    """Seconds and share per online step."""
    rows = []
    for wid in wids:
        r, *_ = discover_one(wid, spark, sf_dir)
        total = sum(r.seconds.values())
        rows += [{"query": wid, "step": k, "seconds": v, "share": v / total} for k, v in r.seconds.items()]
    return _frame(spark, rows, "query string, step string, seconds double, share double")


def offline_cost(spark: SparkSession, sf_dir: str, path: str) -> DataFrame:
    """Build seconds and bytes with and without stored pair products."""
    rows = []
    for cross in (False, True):
        cat = L.base(spark, sf_dir)
        cat.entries = [e for e in cat.entries if e.name in ("orders", "lineitem", "customer")]
        began = time.time()
        build_index(spark, cat, f"{path}-{cross}", IndexOptions(sample=100_000, store_cross=cross))
        rows.append({"store_cross": cross, "seconds": time.time() - began, "bytes": file_bytes(f"{path}-{cross}")})
    return _frame(spark, rows, "store_cross boolean, seconds double, bytes long")


def retrieval_engines(spark: SparkSession, sf_dir: str, k: int = 5) -> DataFrame:
    """Recall of approximate engines against exact overlap."""
    from lakegram.queries.core import lake_postings

    c = lake_postings(spark, sf_dir).select(F.concat_ws(".", "table_id", "key_col_id").alias("col_id"), "token").cache()
    q = L.load(spark, sf_dir, "customer").select(to_token("c_custkey").alias("token"))
    exact = retrieval.exact_topk(c, q, k)
    approx = retrieval.minhash_query(retrieval.minhash_index(c, 64, 2), retrieval.minhash_signatures(c, 64), q, 0.1, 64, 2)
    vectors = retrieval.embed_topk(retrieval.embed_columns(c), retrieval.embed_columns(q.withColumn("col_id", F.lit("q"))), k)
    rows = [{"engine": n, "recall": float(retrieval.recall_at_k(exact, a).first()["recall"])} for n, a in (("R-EXACT", exact), ("R-MINHASH", approx), ("R-EMBED", vectors))]
    return _frame(spark, rows, "engine string, recall double")


def sweep_k(spark: SparkSession, sf_dir: str, wid: str = "W1", ks=(5, 10, 20, 50)) -> DataFrame:
    """Loss and pool against the number of joinable tables."""
    def one(k: int) -> dict:
        r, *_ = discover_one(wid, spark, sf_dir, k=k)
        return {"pool": r.counts["kept"], "loss": float(r.trace.loss), "seconds": sum(r.seconds.values())}
    return _frame(spark, evaluate.sweep(one, [{"k": k} for k in ks]), "k int, pool int, loss double, seconds double")


def sweep_tau(spark: SparkSession, sf_dir: str, wid: str = "W1", taus=(0.1, 0.3, 0.55, 0.75)) -> DataFrame:
    """Candidates kept and loss against the pruning threshold."""
    def one(tau: float) -> dict:
        r, *_ = discover_one(wid, spark, sf_dir, tau_reg=tau, tau_cls=tau)
        return {"pool": r.counts["kept"], "loss": float(r.trace.loss), "seconds": sum(r.seconds.values())}
    return _frame(spark, evaluate.sweep(one, [{"tau": t} for t in taus]), "tau double, pool int, loss double, seconds double")


def _noise_pool(m: int, n: int = 2000, seed: int = 1) -> selection.PoolGram:
    """A dense synthetic pool for driver-side timing: m columns, a sparse target."""
    r = np.random.default_rng(seed)
    X = r.normal(size=(n, m)) + 0.4 * r.normal(size=(n, 1))
    X = (X - X.mean(0)) / X.std(0)
    y = X[:, : min(12, m)] @ r.normal(size=min(12, m)) + r.normal(size=n)
    y = (y - y.mean()) / y.std()
    return selection.PoolGram([f"c{i:04d}" for i in range(m)], n, float(y @ y), np.zeros((0, 0)), np.zeros((0, 1)), np.zeros((0, m)), (X**2).sum(0), (X.T @ y)[:, None], G_cc=X.T @ X)


def incremental_vs_refit(spark: SparkSession, sizes=(20, 60, 120), budget: int = 12) -> DataFrame:
    """The same picks by the incremental basis and by refits, with the time of each."""
    rows = []
    for m in sizes:
        t0 = time.time()
        a = selection.forward_select(_noise_pool(m), budget)
        t1 = time.time()
        b = selection.forward_refit(_noise_pool(m), budget)
        rows.append({"candidates": m, "incremental_s": t1 - t0, "refit_s": time.time() - t1, "same": a.selected == b.selected})
    return _frame(spark, rows, "candidates int, incremental_s double, refit_s double, same boolean")


def maintenance(spark: SparkSession, sf_dir: str, path: str) -> DataFrame:
    """Append against rebase on orders by customer, the last tenth being the batch."""
    o = L.load(spark, sf_dir, "orders")
    base, batch = o.where(F.col("o_orderkey") % 10 != 9), o.where(F.col("o_orderkey") % 10 == 9)
    store = maintain.StateStore(spark, path, "o_custkey", ["o_totalprice"], ["o_orderpriority"])
    store.append(base, 0)
    t0 = time.time()
    store.append(batch, 1)
    t1 = time.time()
    maintain.rebase(o, "o_custkey", ["o_totalprice"], ["o_orderpriority"]).write.mode("overwrite").parquet(f"{path}/rebased")
    t2 = time.time()
    a = store.features().where("agg != 'median'").select("token", "col", "agg", F.round("x", 6).alias("x"))
    b = spark.read.parquet(f"{path}/rebased").where("agg != 'median'").select("token", "col", "agg", F.round("x", 6).alias("x"))
    return _frame(spark, [{"append_s": t1 - t0, "rebase_s": t2 - t1, "differing": a.exceptAll(b).count() + b.exceptAll(a).count()}], "append_s double, rebase_s double, differing long")


def powers(spark: SparkSession, sf_dir: str, wid: str = "W24cube", degrees=(1, 2, 3)) -> DataFrame:
    """Loss against the degree of power groups."""
    def one(degree: int) -> dict:
        r, *_ = discover_one(wid, spark, sf_dir, degree=degree, tau_reg=0.0, guard=1.0, budget=3)
        return {"loss": float(r.trace.loss), "pick": r.trace.rows[0][1] if r.trace.rows else None, "seconds": sum(r.seconds.values())}
    return _frame(spark, evaluate.sweep(one, [{"degree": g} for g in degrees]), "degree int, loss double, pick string, seconds double")


def forward_vs_backward(spark: SparkSession, sf_dir: str, wid: str = "W1", taus=(0.3, 0.5)) -> DataFrame:
    """Features, loss and selection time of both directions."""
    rows = []
    for tau in taus:
        for algo in ("forward", "backward"):
            r, *_ = discover_one(wid, spark, sf_dir, tau_reg=tau, algo=algo, budget=None if algo == "backward" else 10)
            rows.append({"tau": tau, "algo": algo, "features": len(r.selected), "loss": float(r.trace.loss), "seconds": r.seconds["selection"]})
    return _frame(spark, rows, "tau double, algo string, features int, loss double, seconds double")


def reuse_ablation(spark: SparkSession, m: int = 40, budget: int = 6) -> DataFrame:
    """Gram blocks computed under each reuse level; picks must agree."""
    rows = []
    for reuse in ("none", "query", "full"):
        p = _noise_pool(m)
        t = selection.forward_select(p, budget) if reuse == "full" else selection.forward_refit(p, budget, reuse=reuse)
        rows.append({"reuse": reuse, "query": t.ops["query"], "candidate": t.ops["candidate"], "cross": t.ops["cross"], "picks": ",".join(t.selected)})
    return _frame(spark, rows, "reuse string, query int, candidate int, cross int, picks string")


def reuse_levels(spark: SparkSession, sf_dir: str, wid: str = "W1", budget: int = 2, tau: float = 0.5) -> DataFrame:
    """A query's selection with every trial's Gram asked anew, with the query's block kept, and with all blocks kept; picks agree."""
    rows = []
    for reuse in ("none", "query", "full"):
        r, *_ = discover_one(wid, spark, sf_dir, reuse=reuse, budget=budget, tau_reg=tau)
        o = r.trace.ops
        rows.append({"reuse": reuse, "candidates": r.counts["kept"], "blocks": o["query"] + o["candidate"] + o["cross"], "seconds": r.seconds["sketching"] + r.seconds["selection"], "picks": ",".join(r.trace.selected)})
    return _frame(spark, rows, "reuse string, candidates int, blocks int, seconds double, picks string")


def aggregate_ablation(spark: SparkSession, sf_dir: str, wid: str = "W1") -> DataFrame:
    """Adaptive aggregates against means only."""
    rows = []
    for name, aggs in (("adaptive", ("max", "min", "mean", "median")), ("mean", ("mean",))):
        r, *_ = discover_one(wid, spark, sf_dir, IndexOptions(sample=100_000, aggs=aggs))
        rows.append({"aggregates": name, "loss": float(r.trace.loss), "features": len(r.selected)})
    return _frame(spark, rows, "aggregates string, loss double, features int")


def hidden_keys(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Two hops (lines, order, customer) against one, for big orders by customer balance."""
    t = lambda n: L.load(spark, sf_dir, n)
    q = L.q_spend(t("customer"), t("orders"))
    spec = d.QuerySpec("c_custkey", "y")
    tables = {"orders": t("orders").select(F.col("o_custkey"), "o_orderkey", "o_totalprice"), "lineitem": t("lineitem").select("l_orderkey", "l_extendedprice", "l_quantity")}
    a = augmenters.path_ranker(q, spec, tables, [("customer", "c_custkey", "orders", "o_custkey"), ("orders", "o_orderkey", "lineitem", "l_orderkey")], "customer", 2)
    return _frame(spark, [{"pick": c} for c in a.selected], "pick string")


def preprocess(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Null targets dropped, modes and Bayesian-ridge means filled; nulls left per column."""
    li = L.load(spark, sf_dir, "lineitem").select("l_orderkey", "l_returnflag", F.when(F.col("l_orderkey") % 5 != 0, F.col("l_extendedprice")).alias("price"), F.col("l_quantity").cast("double").alias("qty"))
    done = relational.impute_bayes(relational.impute_mode(relational.clean_query(li, "l_orderkey", "qty"), ["l_returnflag"]), ["price", "qty"], iters=2)
    return done.agg(F.count_if(F.col("price").isNull()).alias("price_nulls"), F.count(F.lit(1)).alias("rows"))


def overlap_stress(spark: SparkSession, sf_dir: str, n_tables: int = 20) -> DataFrame:
    """Retrieval over many small tables in one job."""
    parts = [e.loader().select(F.lit(e.table_id).alias("table_id"), F.lit(0).alias("key_col_id"), to_token("o_orderkey").alias("token")).distinct() for e in L.web_like(spark, sf_dir, n_tables).entries]
    q = L.load(spark, sf_dir, "orders").where("o_orderkey < 500")
    return retrieve.overlap_topk(relational.union_parts(parts), retrieve.query_tokens(q, "o_orderkey"), 5)


def parallel_scaling(spark: SparkSession, sf_dir: str, cores=(1, 2, 4), wid: str = "W1") -> DataFrame:
    """Seconds of one query in a session of its own per number of cores, and the share of it in which neither tasks (per core) nor this process computed."""
    rows = []
    for c in cores:
        out = subprocess.run([sys.executable, "-m", "lakegram.workloads", wid, sf_dir, str(c)], capture_output=True, text=True, check=True, cwd=os.path.dirname(os.path.dirname(os.path.abspath(__file__))))
        rows.append({"cores": c} | json.loads(out.stdout.strip().splitlines()[-1]))
    return _frame(spark, rows, "cores int, seconds double, selection double, overhead_share double")


def _one_session(wid: str, sf_dir: str, cores: str) -> dict:
    """The measures of one run in a fresh local session."""
    spark = SparkSession.builder.master(f"local[{cores}]").config("spark.ui.enabled", "false").config("spark.sql.shuffle.partitions", cores).getOrCreate()
    index_for(spark, sf_dir, **query_table(wid, spark, sf_dir)[2])
    before, began, cpu = _task_seconds(spark), time.time(), time.process_time()
    r, *_ = discover_one(wid, spark, sf_dir)
    total = time.time() - began
    compute = (_task_seconds(spark) - before) / int(cores) + time.process_time() - cpu
    spark.stop()
    return {"seconds": total, "selection": r.seconds["selection"], "overhead_share": evaluate.overhead_share(total, min(total, compute))}


def _task_seconds(spark: SparkSession) -> float:
    """Seconds that all tasks so far have run, over all executors, as Spark's own status store has them."""
    listed = spark.sparkContext._jsc.sc().statusStore().executorList(False)
    return sum(listed.apply(i).totalDuration() for i in range(listed.size())) / 1000


def resource_report(index: SketchIndex) -> dict:
    """Peak memory of this process in MB and bytes of the index."""
    return {"peak_mb": resource.getrusage(resource.RUSAGE_SELF).ru_maxrss / 1024, "bytes": file_bytes(index.path)}


WORKLOADS = {
    **{w: (lambda spark, sf_dir, w=w: trace_report(w, spark, sf_dir, **({"eps": "auto"} if w.startswith("W5") or w == "W9" else {"tau_reg": 0.03} if w == "W4" else {}))) for w in ("W1", "W2", "W3", "W4", "W5", "W5b", "W6", "W7", "W8", "W9", "W10", "W11")},
    "W12": hidden_keys, "W13": leave_one_out, "W14": accuracy_report,
    "W15": lambda spark, sf_dir: evaluate.anytime_curve(accuracy_report(spark, sf_dir)),
    "W16": step_breakdown, "W17": lambda spark, sf_dir: offline_cost(spark, sf_dir, f"{_root(spark)}/offline-{time.time_ns()}"),
    "W18": retrieval_engines, "W19": sweep_k, "W20": sweep_tau, "W21": lambda spark, sf_dir: incremental_vs_refit(spark), "W22": parallel_scaling,
    "W23": lambda spark, sf_dir: maintenance(spark, sf_dir, f"{_root(spark)}/maintain-{time.time_ns()}"),
    "W24": powers, "W24square": lambda spark, sf_dir: powers(spark, sf_dir, "W24square"), "W25": forward_vs_backward, "W26": reuse_levels, "W27": aggregate_ablation, "W28": preprocess,
    "rivals": rival_report, "web_like": overlap_stress,
}


def run(wid: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    return WORKLOADS[wid](spark, sf_dir)


if __name__ == "__main__":
    print(json.dumps(_one_session(*sys.argv[1:4])))
