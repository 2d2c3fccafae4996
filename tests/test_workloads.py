"""Experiment workloads keep the behaviour that the method promises, on the smallest tables."""

import pytest

from lakegram import evaluate, workloads as W
from lakegram.baselines import augmenters
from lakegram.plans import selection
from lakegram.plans.discover import QuerySpec
from lakegram.queries import core

SF = "/root/testdata/sf0.001"


def test_planted_support_is_recovered(spark):
    t = W.run("W7", spark, SF).collect()
    assert [r["cand_id"].split(".")[-1] for r in t] == ["max_l_extendedprice", "nonzero_l_returnflag"]


def test_negative_control_selects_nothing(spark):
    assert W.run("W5", spark, SF).count() == 0


def test_quality_is_found(spark):
    assert "uniq_word_ratio" in W.run("W8", spark, SF).first()["cand_id"]


def test_thresholds_only_shrink_pools(spark):
    s = W.sweep_tau(spark, SF, taus=(0.1, 0.4, 0.6)).collect()
    assert s[0]["pool"] >= s[1]["pool"] >= s[2]["pool"]


def test_cubes_need_degree_three(spark):
    s = {r["degree"]: r for r in W.powers(spark, SF).collect()}
    assert s[3]["loss"] < 0.6 * s[1]["loss"] and "mean_l_quantity" in s[3]["pick"]


def test_adaptive_aggregates_beat_means(spark):
    s = {r["aggregates"]: r["loss"] for r in W.aggregate_ablation(spark, SF).collect()}
    assert s["adaptive"] < s["mean"]


def test_same_picks_at_every_reuse_level(spark):
    s = W.reuse_ablation(spark, m=15, budget=4).collect()
    assert len({r["picks"] for r in s}) == 1
    ops = {r["reuse"]: r["query"] + r["candidate"] + r["cross"] for r in s}
    assert ops["full"] < ops["query"] < ops["none"]


def test_incremental_equals_refit(spark):
    assert all(r["same"] for r in W.incremental_vs_refit(spark, sizes=(10, 20), budget=5).collect())


def test_maintenance_and_retrieval(spark, tmp_path):
    assert W.maintenance(spark, SF, str(tmp_path / "m")).first()["differing"] == 0
    r = {x["engine"]: x["recall"] for x in W.retrieval_engines(spark, SF, 4).collect()}
    assert r["R-EXACT"] == 1.0 and 0 <= r["R-MINHASH"] <= 1


def test_rivals(spark):
    q, spec, wide = core.revenue(spark, SF), QuerySpec("o_orderkey", "y"), core.line_features(spark, SF).cache()
    c = augmenters.coreset_noise(q, spec, wide, core.NAMES, noise=4, quantiles=(0.8,))
    assert set(c.selected) <= set(core.NAMES) and c.table.count() == q.count()
    lp = augmenters.linear_proxy_single(q, spec, {"lines": (wide, ["mean_price"]), "flags": (wide, ["nz_flag"])})
    assert lp.selected and lp.table.count() == q.count()
    keep = augmenters.retrieve_join_select(q, spec, wide, core.NAMES, sample=0.5).selected
    assert "max_price" in keep
    assert len(augmenters.retrieve_all(q, spec, wide, core.NAMES).selected) == len(core.NAMES)
    assert W.run("W12", spark, SF).count() >= 1
    assert augmenters.mean_only(q, spec, core.line_pool(spark, SF)) == ["mean_price"]


def test_proposals_are_kept_only_if_better(spark):
    from pyspark.sql import functions as F

    d = spark.range(300).select(F.col("id").alias("k"), (F.pmod(F.xxhash64("id"), F.lit(100)) / 10.0 + 1).alias("a"), (F.pmod(F.xxhash64("id", F.lit(1)), F.lit(100)) / 10.0 + 1).alias("b"))
    d = d.withColumn("y", F.col("a") * F.col("b"))
    p = augmenters.proposer_loop(d, QuerySpec("k", "y", features=["a", "b"]), rounds=3)
    assert "a_x_b" in p.selected


def test_measures(spark):
    assert evaluate.overhead_share(10, 4) == pytest.approx(0.6)
    e = spark.createDataFrame([("M", "q", "key", "forest", "rmse", 10.0, 5.0, 50.0, 2.0), ("M", "r", "key", "forest", "rmse", 1.0, 1.0, 0.0, 8.0)], evaluate.EVAL_SCHEMA)
    assert evaluate.mean_improvement(e).first()["mean_delta"] == 25 and evaluate.runtime_summary(e).first()["geo_mean"] == pytest.approx(4)
    r = W.accuracy_report(spark, SF, wids=("W1",), regimes=("key", "categorical"), folds=2).collect()
    assert [x["regime"] for x in r] == ["key", "categorical"] and all(x["delta_pct"] > 10 for x in r)


def test_reuse_levels_fetch_what_they_do_not_keep(spark, monkeypatch):
    """Each trial of the lower levels asks Spark again, and all levels pick the same."""
    from lakegram.plans import discover as D

    asked, fetch = [], D._fetch
    monkeypatch.setattr(D, "_fetch", lambda *a: asked.append(a[-1]) or fetch(*a))
    q = spark.createDataFrame([(i, float(i % 7) + 0.3 * (i % 3), float(i % 5)) for i in range(60)], "k long, y double, b double")
    pool = spark.createDataFrame([(c, str(i), f(i)) for i in range(50) for c, f in (("a", lambda i: float(i % 7)), ("c", lambda i: float(i % 3)), ("d", lambda i: float(i * i % 11)))], "cand_id string, token string, x double")
    spec = D.QuerySpec("k", "y", features=["b"])
    clean, n = D.standardise_query(q, spec)
    picks = {}
    for reuse in ("none", "query", "full"):
        stats = D.assemble(pool, clean, spec, n)
        t = selection.forward_refit(stats, 2, 0.0, reuse=reuse) if reuse != "full" else selection.forward_select(stats, 2, 0.0)
        picks[reuse] = [(r[1], round(r[2], 8)) for r in t.rows]
    assert picks["none"] == picks["query"] == picks["full"] and len(picks["full"]) == 2
    assert asked == [False] * 5 + [True] * 5


def test_paths_compare_columns_of_different_joins(spark):
    """A copy that another path brings is redundant; two paths may end at the same table."""
    q = spark.createDataFrame([(i, i % 10, i % 7, float(i % 10) + 0.1 * (i % 7)) for i in range(140)], "k long, a long, b long, y double")
    left = spark.createDataFrame([(i, float(i)) for i in range(10)], "ida long, x double")
    copy = spark.createDataFrame([(i, 2.0 * i) for i in range(10)], "idb long, x2 double")
    last = spark.createDataFrame([(i, float(i)) for i in range(7)], "idc long, w double")
    edges = [("q", "a", "left", "ida"), ("q", "a", "copy", "idb"), ("q", "b", "last", "idc"), ("q", "a", "last", "idc")]
    r = augmenters.path_ranker(q, QuerySpec("k", "y"), {"left": left, "copy": copy, "last": last}, edges, "q", 1, kappa=2)
    assert r.selected == ["x", "w"] and r.table.count() == 140
    assert set(r.table.columns) == {*q.columns, *r.selected}


def test_group_statistics_are_proposed(spark):
    rows = [(i, "ab"[i % 3 == 0], float(i % 3 == 0) * 5 + 0.01 * (i % 11)) for i in range(120)]
    q = spark.createDataFrame(rows, "k long, g string, y double")
    p = augmenters.proposer_loop(q, QuerySpec("k", "y"), rounds=1)
    assert p.selected == ["rows_by_g"] and p.table.count() == 120


def test_partitioned_minhash_finds_contained_columns(spark):
    """Columns that hold the whole query are found at every size; columns too small or disjoint are not."""
    from lakegram.baselines import retrieval

    q = [f"t{i}" for i in range(64)]
    cols = {"same": q, "more": q + [f"u{i}" for i in range(64)], "other": [f"v{i}" for i in range(64)], "tiny": q[:4]}
    df = spark.createDataFrame([(c, t) for c, ts in cols.items() for t in ts], "col_id string, token string")
    tokens = spark.createDataFrame([(t,) for t in q], "token string")
    got = {r["col_id"]: r["est"] for r in retrieval.minhash_partitioned(df, tokens, 0.5, 64).collect()}
    assert set(got) == {"same", "more"} and got["same"] == 1.0
    assert retrieval.band_rows(0.5, 64, 20, 64) <= retrieval.band_rows(0.5, 64, 6, 64)
    exact = retrieval.exact_topk(df, tokens, 3).collect()
    assert [(r["col_id"], r["overlap"]) for r in exact] == [("more", 64), ("same", 64), ("tiny", 4)]


def test_hashed_pruner_keeps_what_goes_with_the_target(spark):
    t = W.run("W7", spark, SF).collect()
    r, *_ = W.discover_one("W7", spark, SF, W.IndexOptions(sample=100_000, concordance=512), prune_measure="qcr_sketch", tau_reg=0.1)
    assert set(r.trace.selected) <= {f.cand_id for f in r.selected} and t[0]["cand_id"] in r.trace.selected


def test_trials_do_not_compute_the_features_anew(spark):
    """However many trials ask, the pool's and the query's rows are computed once more than without trials; their files go with ``release``."""
    import os

    from lakegram.operators import scratch
    from lakegram.plans import discover as D

    made = spark.sparkContext.accumulator(0)

    def count(batches):
        for b in batches:
            made.add(b.num_rows)
            yield b

    q = spark.createDataFrame([(i, float(i % 7) + 0.3 * (i % 3), float(i % 5)) for i in range(60)], "k long, y double, b double")
    pool = spark.createDataFrame([(c, str(i), f(i)) for i in range(50) for c, f in (("a", lambda i: float(i % 7)), ("c", lambda i: float(i % 3)), ("d", lambda i: float(i * i % 11)))], "cand_id string, token string, x double")
    spec = D.QuerySpec("k", "y", features=["b"])
    clean, n = D.standardise_query(q, spec)
    before = set(os.listdir(f"{scratch.root(spark)}/lakegram")) if os.path.exists(f"{scratch.root(spark)}/lakegram") else set()
    stats = D.assemble(pool.mapInArrow(count, pool.schema), clean, spec, n)
    assembled = made.value
    t = selection.forward_refit(stats, 3, 0.0)
    assert len(t.rows) == 2 and made.value - assembled == 150
    stats.release()
    assert set(os.listdir(f"{scratch.root(spark)}/lakegram")) <= before
