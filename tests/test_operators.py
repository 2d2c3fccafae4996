"""Operators on small inline tables and on the smallest given ones."""

import math

import numpy as np
import pytest
from pyspark.sql import functions as F

from lakegram.operators import aggregate, augment, gram, profile, prune, relational, retrieve, sketch
from lakegram.operators.index import IndexOptions, SketchIndex, add_table, build_index, index_report
from lakegram.plans import discover as D
from lakegram.plans import selection, sweep
from lakegram.queries import core
from lakegram.sources import lake as L

SF = "/root/testdata/sf0.001"


def rows(df, *order):
    return [tuple(r) for r in df.orderBy(*order).collect()]


def test_tokens(spark):
    d = spark.createDataFrame([(" 12 ", 12, 12.0), ("12", -3, 0.5), ("Köln", 7, 7.0)], "a string, b int, c double")
    assert rows(d.select(profile.to_token("a").alias("a"), profile.to_token("b").alias("b"), profile.to_token("c").alias("c")), "b") == [("12", "-3", "0.5"), ("12", "12", "12"), ("Köln", "7", "7")]
    assert d.select(profile.to_token("a", lower=True).alias("a")).where("a = 'köln'").count() == 1


def test_verdicts(spark):
    r = [(1, None if i % 100 < 81 else i, "x" * 101 + str(i), i % 2, i) for i in range(1000)]
    d = spark.createDataFrame(r, "constant int, holes int, prose string, few int, clean int")
    v = {x["col"]: x for x in profile.judge_columns(profile.profile_columns(d)).collect()}
    assert [c for c in v if v[c]["is_key"]] == ["clean"] and sorted(c for c in v if v[c]["is_feature"]) == ["clean", "few"]
    s = {x["col"]: x["is_feature"] for x in profile.judge_columns(profile.profile_columns(d, exact=False), strict=True).collect()}
    assert s["clean"] and not s["few"]


def test_frequency_encoding(spark):
    d = spark.createDataFrame([("A", "New"), ("A", "New"), ("A", "Old"), ("B", "Old"), (None, "Closed"), ("C", None), ("D", "Closed")], "k string, c string")
    rel = {r["token"]: r for r in aggregate.aggregate_categorical(d, "k", ["c"]).collect()}
    assert rel["A"]["max_c"] == pytest.approx(2 / 3) and rel["A"]["nonzero_c"] == 2 and rel["B"]["max_c"] == 1 and rel["A"]["mean_c"] == pytest.approx(1 / 3) and "C" not in rel
    cnt = {r["token"]: r for r in aggregate.aggregate_categorical(d, "k", ["c"], "count").collect()}
    assert cnt["A"]["mean_c"] == pytest.approx(1) and cnt["B"]["mean_c"] == pytest.approx(1 / 3)


def test_all_keys_in_one_scan_equal_a_scan_each(spark):
    o = L.load(spark, SF, "orders")
    a, b = (aggregate.aggregate_all_keys(o, ["o_custkey", "o_orderstatus"], ["o_totalprice"], how=h) for h in ("sets", "loop"))
    assert rows(a.select([F.round(c, 6).alias(c) if "price" in c else c for c in a.columns]), "key_col", "token") == rows(b.select([F.round(c, 6).alias(c) if "price" in c else c for c in b.columns]), "key_col", "token")


def test_mergeable_medians_are_close(spark):
    d = spark.range(4000).select((F.col("id") % 4).alias("k"), F.pmod(F.xxhash64("id"), F.lit(10_000)).cast("double").alias("x"))
    e = {r["token"]: r["median_x"] for r in aggregate.aggregate_numeric(d, "k", ["x"]).collect()}
    for how in ("approx", "kll"):
        got = {r["token"]: r["median_x"] for r in aggregate.aggregate_numeric(d, "k", ["x"], median=how).collect()}
        assert all(abs(got[t] - e[t]) < 400 for t in e)


def test_sketch_of_three_keys(spark):
    w = spark.createDataFrame([("111", 1, 1.0, 17.0), ("222", 1, 1.0, 30.0), ("333", 1, 1.0, None)], "token string, n long, a double, b double")
    s = {r["token"]: r for r in sketch.moment_sketch(w, ["a", "b"], store_cross=True).collect()}
    assert s["111"]["sq"] == [1, 289] and s["111"]["cross"] == [17] and s["333"]["cross"] == [None]


QUERY = [("p", 1.0, 2.0), ("p", 3.0, 4.0), ("q", 5.0, 6.0), ("r", 7.0, 8.0), (None, 9.0, 9.0)]
CAND = [("p", 10.0, 1.0), ("q", 20.0, 0.0), ("s", 99.0, 9.0)]


def test_worked_sketch_join(spark):
    q = spark.createDataFrame(QUERY, "k string, a double, b double")
    wide = spark.createDataFrame(CAND, "token string, f double, h double").withColumn("n", F.lit(1))
    qs = sketch.query_sketch(q, "k", ["a", "b"])
    m = {r["cand_id"]: r for r in gram.candidate_moments(wide.unpivot(["token"], ["f", "h"], "cand_id", "x"), qs, ["a", "b"]).collect()}
    assert (m["f"]["s2"], m["h"]["s2"], m["f"]["x_a"], m["f"]["x_b"], m["f"]["n_matched"]) == (600, 2, 140, 180, 3)
    assert m["f"]["s2"] - m["f"]["s1"] ** 2 / 3 == pytest.approx(200 / 3)
    sk = sketch.moment_sketch(wide, ["f", "h"]).withColumn("table_id", F.lit(0)).withColumn("key_col_id", F.lit(0))
    assert {(r["i"], r["j"]): r["v"] for r in gram.within_table_gram(sk, qs).collect()} == {(0, 0): 600, (0, 1): 20, (1, 1): 2}
    g = {(r["i"], r["j"]): r["v"] for r in gram.gram_by_join(q.where("k is not null"), "k", wide, ["f", "h"]).collect()}
    assert g[("f", "f")] == pytest.approx(200 / 3)


def test_two_sided_sketch_join_equals_the_join(spark):
    a, b = [("p", 1.0), ("p", 3.0), ("q", 5.0)], [("p", 10.0), ("p", 20.0), ("p", 30.0), ("q", 7.0), ("z", 1.0)]
    side = lambda r: spark.createDataFrame(r, "token string, x double").groupBy("token").agg(F.count("*").alias("n"), F.array(F.sum("x")).alias("lin"), F.array(F.sum(F.col("x") * F.col("x"))).alias("quad"))
    got = gram.join_sketches(side(a), side(b)).agg(F.sum("n"), F.sum(F.col("lin_a")[0]), F.sum(F.col("lin_b")[0]), F.sum(F.col("quad_b")[0]), F.sum(F.col("cross")[0])).first()
    pairs = [(x, y) for s, x in a for t, y in b if s == t]
    assert tuple(got) == (len(pairs), sum(x for x, _ in pairs), sum(y for _, y in pairs), sum(y * y for _, y in pairs), sum(x * y for x, y in pairs))


def materialised(spark, q, wide, cols):
    """Left join, impute means over matched rows, standardise: a matrix for numpy."""
    j = q.join(wide.withColumnRenamed("token", "t"), profile.to_token("o_orderkey") == F.col("t"), "left").orderBy("o_orderkey").toPandas()
    X = j[cols].to_numpy(float)
    X = (X - np.nanmean(X, 0)) / np.nanstd(X, 0)
    y = j["y"].to_numpy()
    return np.nan_to_num(X), (y - y.mean()) / y.std()


@pytest.mark.parametrize("strategy", ["full", "per_round"])
def test_sketch_statistics_equal_the_materialised_join(spark, strategy):
    wide = core.line_features(spark, SF)
    q = L.load(spark, SF, "orders").select("o_orderkey", F.col("o_totalprice").alias("y"))  # some orders have no lines
    spec = D.QuerySpec("o_orderkey", "y")
    clean, n = D.standardise_query(q, spec)
    p = D.assemble(core.line_pool(spark, SF), clean, spec, n, strategy=strategy)
    X, y = materialised(spark, q, wide, p.names)
    assert np.allclose(p.gamma, (X**2).sum(0)) and np.allclose(p.S_c[:, 0], X.T @ y, atol=1e-6) and p.yy == pytest.approx(n)
    G = X.T @ X
    assert np.allclose(p.products(3), G[3], atol=1e-6)


def test_selection_equals_naive_refits(spark):
    from lakegram.baselines.augmenters import naive_forward

    q, wide = core.revenue(spark, SF), core.line_features(spark, SF)
    t = selection.forward_select(core._stats(spark, SF), 3)
    ref = naive_forward(q, D.QuerySpec("o_orderkey", "y"), wide, core.NAMES, 3)
    assert t.selected == [c for c, _ in ref] and np.allclose([r[2] for r in t.rows], [x for _, x in ref], rtol=1e-4)


def test_base_features_and_classes(spark):
    q = L.q_sale(L.load(spark, SF, "lineitem"), L.load(spark, SF, "part"))
    pool = L.load(spark, SF, "part").select(F.lit("price").alias("cand_id"), profile.to_token("p_partkey").alias("token"), F.col("p_retailprice").alias("x"))
    for feats, most in (([], 0.05), (["l_quantity"], 1.0)):
        spec = D.QuerySpec("l_partkey", "y", features=feats)
        clean, n = D.standardise_query(q, spec)
        s = D.assemble(pool, clean, spec, n)
        before = 1 - (0 if not feats else (s.S_b[0, 0] ** 2 / s.G_bb[0, 0]) / n)
        t = selection.forward_select(s, 1, eps=-1)
        assert (before - t.rows[0][2]) / before <= most
        if feats:  # the price matters only beside the quantity
            assert (before - t.rows[0][2]) / before > 0.5


def test_retrieval(spark):
    post = spark.createDataFrame([("a", 0, 0), ("b", 0, 0), ("c", 0, 0), ("a", 0, 1), ("b", 1, 0), ("c", 1, 0), ("z", 2, 0)], "token string, table_id int, key_col_id int")
    tok = spark.createDataFrame([("a",), ("b",), ("c",), ("d",)], "token string")
    assert [(r["table_id"], r["key_col_id"], r["overlap"], r["coverage"], r["rank"]) for r in retrieve.overlap_topk(post, tok, 2).collect()] == [(0, 0, 3, 0.75, 1), (1, 0, 2, 0.5, 2)]
    assert [r["table_id"] for r in retrieve.overlap_topk(post, tok, None, unit="table", exclude=[0]).collect()] == [1]
    assert retrieve.overlap_topk(post, tok, None, with_rows=True).first()["tokens"] == ["a", "b", "c"]
    assert rows(retrieve.sql_overlap(spark, post, tok, 1), "table_id") == [(0, 0, 3)]
    none = retrieve.overlap_topk(post, tok.where("token = 'd'"), 5)
    assert none.count() == 0


def test_index_discovery_and_augmentation(spark, tmp_path):
    cat = L.base(spark, SF, redundant=True)
    keep = ("orders", "lineitem", "lines_copy", "order_noise", "customer")
    cat.entries = [e for e in cat.entries if e.name in keep]
    ix = build_index(spark, cat, str(tmp_path), IndexOptions(sample=100_000))
    assert ix.is_indexed("lineitem") and index_report(ix).count() > 5
    q, spec = core.revenue(spark, SF), D.QuerySpec("o_orderkey", "y")
    r = D.discover(q, spec, ix, D.DiscoveryConfig(tau_reg=0.1, budget=4))
    assert set(r.seconds) == {"retrieval", "pruning", "sketching", "selection", "augmentation"}
    price = [f for f in r.selected if "max_amount" in f.cand_id or "max_l_extendedprice" in f.cand_id]
    assert len(price) == 1  # redundant copies are not both chosen
    assert r.augmented.count() == q.count() and [x["o_orderkey"] for x in r.augmented.orderBy("o_orderkey").limit(5).collect()] == [x["o_orderkey"] for x in q.orderBy("o_orderkey").limit(5).collect()]
    assert all(a in ("max", "min", "mean", "median", "nonzero") for _, _, a in D.chosen_aggregates(r))
    from lakegram.operators.index import location_ids

    ids = location_ids(ix.postings()).groupBy("table_id", "key_col_id").agg(F.count("*").alias("n"), F.max("row_id").alias("m")).collect()
    assert all(x["n"] == x["m"] + 1 for x in ids)
    few = D.discover(q, spec, ix, D.DiscoveryConfig(tau_reg=0.5))
    assert few.counts["kept"] <= r.counts["kept"]
    cat.add("part", lambda: L.load(spark, SF, "part"))
    add_table(spark, cat, str(tmp_path), "part")
    assert SketchIndex(spark, str(tmp_path)).is_indexed("part")
    with pytest.raises(ValueError):
        cat.add("part", None)


def test_retrieval_reads_no_payload(spark, tmp_path):
    cat = L.base(spark, SF, derived=False, noise=False)
    cat.entries = [e for e in cat.entries if e.name == "orders"]
    ix = build_index(spark, cat, str(tmp_path))
    plan = retrieve.overlap_topk(ix.postings(), retrieve.query_tokens(L.load(spark, SF, "orders"), "o_orderkey"), 5, n_tokens=10)._jdf.queryExecution().executedPlan().toString()
    assert "feat" not in plan and "BroadcastHashJoin" in plan and "Cartesian" not in plan


def test_concordance_and_scores(spark):
    r = np.random.default_rng(0)
    x = r.normal(size=3000)
    y = 0.7 * x + r.normal(size=3000)
    d = spark.createDataFrame([("f", str(i), float(a), float(b)) for i, (a, b) in enumerate(zip(x, y))], "cand_id string, token string, x double, y double")
    exact = prune.qcr_exact(d).first()["qcr"]
    flip = prune.qcr_exact(d.withColumn("x", -F.col("x"))).first()["qcr"]
    assert exact == pytest.approx(-flip) and abs(exact) <= 1
    assert math.sin(math.pi / 2 * exact) == pytest.approx(np.corrcoef(x, y)[0, 1], abs=0.05)
    t = sketch.concordance_terms(d.select("cand_id", "token", "x"), 512)
    q = sketch.concordance_terms(d.select("cand_id", "token", F.col("y").alias("x")), 512)
    assert sketch.qcr_sketch(t, q).first()["qcr"] == pytest.approx(exact, abs=0.1)


def test_sweep_equals_basis(spark):
    G = np.array([[4.0, 1.0, 2.0], [1.0, 3.0, 1.0], [2.0, 1.0, 5.0]])
    names = ["a", "b", "y"]
    t = spark.createDataFrame([(names[i], names[j], float(G[i, j])) for i in range(3) for j in range(3)], "i string, j string, v double")
    got = {(r["i"], r["j"]): r["v"] for r in sweep.pivot(t, "a").collect()}
    assert got[("y", "y")] == pytest.approx(5 - 4 / 4) and got[("b", "y")] == pytest.approx(1 - 2 / 4)


def test_relational_operators(spark):
    e = spark.createDataFrame([(1, 5, "e1"), (1, 9, "e2"), (2, 1, "e3"), (None, 3, "e4")], "k int, t int, id string")
    o = spark.createDataFrame([(1, 4, 10.0), (1, 5, 11.0), (1, 5, 12.0), (2, 2, 20.0)], "k int, t int, v double")
    assert rows(relational.asof_join(e, o, "k", "t", ["v"]).select("id", "last_v"), "id") == [("e1", 12.0), ("e2", 12.0), ("e3", None), ("e4", None)]
    p, s = spark.createDataFrame([(1, 10), (1, 20), (2, 10)], "k int, at int"), spark.createDataFrame([(1, 5, 15, "s"), (1, 0, 100, "w")], "k int, lo int, hi int, n string")
    assert rows(relational.interval_join(p, s, ["k"], "at", "lo", "hi", 7).select("at", "n"), "at", "n") == [(10, "s"), (10, "w"), (20, "w")]
    b = relational.equi_height_bins(spark.range(10).withColumnRenamed("id", "x"), "x", [])
    assert [r["count"] for r in b.groupBy("bin").count().orderBy("bin").collect()] == [3, 3, 2, 2]
    edges = spark.createDataFrame([(0, 0.0, 5.0), (1, 5.0, 10.0)], "bin int, lo double, hi double")
    assert relational.bin_join(spark.range(10), "id", edges).where("bin = 1").count() == 5
    parts = relational.union_parts([e.select("k"), e.select("k", F.lit(1).alias("y"))])
    assert parts.where("y is null").count() == 4
    for j in (relational.merge_join, relational.shuffle_join, relational.broadcast_join):
        assert j(p, s.select("k", "n"), ["k"]).count() == 4
    z = relational.pivot_features(spark.createDataFrame([("a", "t", 1.0), ("b", "t", 2.0)], "cand_id string, token string, x double"), ["a", "b", "c"]).first()
    assert (z["a"], z["b"], z["c"]) == (1.0, 2.0, None)


def test_preprocessing(spark):
    d = spark.createDataFrame([(1, "a", 1.0), (2, None, 2.0), (3, "a", None), (None, "b", 1.0), (5, "b", None)], "k int, c string, y double")
    assert relational.clean_query(d, "k", "y").count() == 2
    assert [r["c"] for r in relational.impute_mode(d, ["c"]).where("k = 2").collect()] == ["a"]
    r = np.random.default_rng(1)
    x = r.normal(size=400)
    z = 3 * x + 1 + 0.1 * r.normal(size=400)
    m = spark.createDataFrame([(i, float(a), None if i % 4 == 0 else float(b)) for i, (a, b) in enumerate(zip(x, z))], "i int, x double, z double")
    got = {q["i"]: q["z"] for q in relational.impute_bayes(m, ["x", "z"], iters=3).collect()}
    assert max(abs(got[i] - (3 * x[i] + 1)) for i in range(0, 400, 4)) < 0.1
    t = profile.normalise_types(spark.createDataFrame([("1.5", "x", True)], "a string, b string, c boolean"))
    assert dict(t.dtypes) == {"a": "double", "b": "string", "c": "string"}


def test_regimes(spark):
    o = L.load(spark, SF, "orders")
    for regime, least in (("key", 0), ("categorical", 2), ("binned", 5)):
        q, cols = relational.apply_regime(o, "o_orderkey", "o_totalprice", ["o_custkey"], ["o_orderstatus"], regime)
        assert len(cols) >= least and q.count() == o.count()


def test_formats_round_trip(spark, tmp_path):
    n = L.load(spark, SF, "nation")
    n.write.option("header", True).csv(f"{tmp_path}/c")
    n.write.json(f"{tmp_path}/j")
    assert rows(L.load_text(spark, f"{tmp_path}/c").select(n.columns), "n_nationkey") == rows(n, "n_nationkey") and L.load_text(spark, f"{tmp_path}/j", "json").count() == 25


def test_augment_missing_and_rowcount(spark):
    q = spark.createDataFrame([("p", 1), ("p", 2), ("x", 3), (None, 4)], "k string, i int")
    f = spark.createDataFrame([("p", 9.0)], "token string, v double")
    assert rows(augment.augment_wide(q, "k", f, ["v"]).select("i", "v"), "i") == [(1, 9.0), (2, 9.0), (3, None), (4, None)]


def test_drop_rebase_and_buckets(spark, tmp_path):
    from lakegram.operators.index import drop_table, rebase_table

    cat = L.base(spark, SF, derived=False, noise=False)
    cat.entries = [e for e in cat.entries if e.name in ("orders", "supplier")]
    ix = build_index(spark, cat, str(tmp_path))
    n = ix.entries.count()
    assert rebase_table(spark, cat, str(tmp_path), "supplier").entries.count() == n
    less = drop_table(ix, "supplier")
    assert not less.is_indexed("supplier") and less.is_indexed("orders")
    assert {r[0] for r in less.postings().select("table_id").distinct().collect()} == {cat.id_of("orders")}
    assert core.bucketed_join_tokens(spark, SF).first()[0] > 0


def test_batches_score_like_the_selector(spark):
    from lakegram.functions import gso
    from lakegram.functions.udfs import udf_score
    from lakegram.plans import batches

    p = core._stats(spark, SF)
    t = selection.forward_select(p, 2)
    first = p.names.index(t.selected[0])
    basis = gso.append(gso.empty(), np.zeros(0), p.gamma[first] * (1 + 1e-6), p.S_c[first])
    name, loss = batches.best_trial(batches.evaluate_batches(batches.candidate_rows(spark, p, [first]), basis, p.n, p.yy))
    assert name == t.selected[1] and loss == pytest.approx(t.rows[1][2], rel=1e-6)
    d = spark.createDataFrame([(2.0, 4.0), (1.0, 0.0)], "s double, g double")
    assert [r[0] for r in d.select(udf_score()("s", "g")).collect()] == [1.0, None]


def test_discriminants_as_expressions(spark):
    from lakegram.functions import score

    r = np.random.default_rng(1)
    X, c = r.normal(size=(300, 2)), r.integers(0, 3, 300)
    X[:, 1] += 2 * c
    X -= X.mean(0)
    n = np.bincount(c).astype(float)
    M = np.array([X[c == k].mean(0) for k in range(3)])
    m = score.fit_lda(score.within(X.T @ X, M, n), M, n)
    d = spark.createDataFrame([(i, float(a), float(b)) for i, (a, b) in enumerate(X)], "i int, a double, b double")
    got = [x["prediction"] for x in augment.score_lda(d, m, ["a", "b"], ["p", "q", "r"]).orderBy("i").collect()]
    assert got == ["pqr"[k] for k in score.predict_lda(m, X)]


@pytest.mark.parametrize("sample", [None, 2000])
def test_profile_sees_the_whole_sorted_table(spark, sample):
    """Columns that are constant or null in the first 10,000 rows still vary: they must be features."""
    from lakegram.operators.index import table_sketches

    df = spark.range(0, 24_000, 1, 4).selectExpr("id % 4000 as k", "if(id < 18000, 1.0D, id * 1.0D) as late", "if(id < 12000, null, id % 7) as missing")
    _, features = table_sketches(df, 0, "t", IndexOptions(sample=sample))
    cols = {f.cand_id for f in features}
    assert any(c.endswith("_late") for c in cols) and any(c.endswith("_missing") for c in cols)


def test_queries_over_the_whole_pool_and_all_events(spark):
    """No event is left out as an anchor, and all nine features are scored."""
    from lakegram.entry_queries import QUERIES
    from lakegram.queries.core import NAMES

    sf = "/root/testdata/sf0.001"
    ids = {r["event_id"] for r in spark.read.parquet(f"{sf}/events.parquet").collect()}
    assert {r["event_id"] for r in QUERIES["range_join_events"](spark, sf).collect()} == ids
    every = QUERIES["qcr_sketch_orders"](spark, sf).collect()
    assert {r["cand_id"] for r in QUERIES["qcr_exact_orders"](spark, sf).collect()} == {r["cand_id"] for r in every} == set(NAMES)
    top = {r["cand_id"] for r in QUERIES["baseline_quadrant_topk"](spark, sf).collect()}
    assert len(top) == 2 and top <= set(NAMES)


def test_a_source_column_called_token(spark):
    df = spark.createDataFrame([("a", 100.0), ("a", 200.0), ("b", 5.0)], "k string, token double")
    got = {r["token"]: r["max_token"] for r in aggregate.aggregate_numeric(df, "k", ["token"], aggs=("max",)).collect()}
    assert got == {"a": 200.0, "b": 5.0}
    sets = aggregate.aggregate_all_keys(df, ["k"], ["token"], aggs=("max",))
    assert {r["token"]: r["max_token"] for r in sets.collect()} == {"a": 200.0, "b": 5.0}


def test_rebase_replaces_the_catalogue_and_drops_can_be_undone(spark, tmp_path):
    from lakegram.operators.index import drop_table, rebase_table
    from lakegram.sources.lake import LakeCatalog

    data = {"t": spark.createDataFrame([(i, i % 7, "same") for i in range(40)], "id long, a long, b string")}
    cat = LakeCatalog()
    cat.add("t", lambda: data["t"])
    opts = IndexOptions(min_card=0.9, median="exact")
    first = build_index(spark, cat, str(tmp_path), opts)
    assert {f.source_col for f in first.features} == {"a"}
    # column b now varies, a no longer does: positions mean other columns than before
    data["t"] = spark.createDataFrame([(i, 3, f"c{i % 4}") for i in range(50)], "id long, a long, b string")
    ix = rebase_table(spark, cat, str(tmp_path), "t", opts)
    assert {f.source_col for f in ix.features} == {"b"} and ix.entries.count() == 50
    assert {len(r["feat"]) for r in ix.entries.collect()} == {len(ix.features)}
    gone = drop_table(ix, "t")
    assert gone.features == [] and gone.entries.count() == 0
    back = add_table(spark, cat, str(tmp_path), "t", opts)
    again = add_table(spark, cat, str(tmp_path), "t", opts)
    assert back.features == again.features == ix.features and again.entries.count() == 50


def test_range_join_rounds_seconds_as_its_sql_does(spark, tmp_path):
    """Fractions of a second decide at both ends of the six hours."""
    import duckdb

    from lakegram.entry_queries import ORACLES, QUERIES

    con = duckdb.connect()
    con.execute("""CREATE TABLE events AS SELECT event_id, TIMESTAMP '2024-01-01 06:00:00' + to_microseconds(us) AS ts, u AS user_id, 'view' AS event_type, 1.25 + event_id AS value, '{}' AS props
      FROM (VALUES (0, 0, 7), (1, 700000, 7), (2, 21600400000, 7), (3, 21600600000, 7), (4, 500000, 8), (5, 1500000, 8), (6, 1400000, 8), (7, 21602500000, 8)) v(event_id, us, u)""")
    con.execute(f"COPY events TO '{tmp_path}/events.parquet' (FORMAT parquet)")
    got = sorted(tuple(r) for r in QUERIES["range_join_events"](spark, str(tmp_path)).select("event_id", "n", "total").collect())
    assert got == sorted(con.execute(ORACLES["range_join_events"]).fetchall())


def test_triples_of_wide_rows_against_joined_pairs(spark):
    """Every pair of columns, both ways, without a join of rows with rows: missing values are means, constants are left out."""
    r = [(float(i % 7), None if i % 5 == 0 else float(i * i % 11), 3.0, 2.0 * i - i % 3) for i in range(40)]
    d = spark.createDataFrame(r, "a double, b double, c double, y double")
    t, n = gram.wide_triples(d, ["a", "b", "c"], "y")
    assert n == 40 and "Join" not in t._jdf.queryExecution().optimizedPlan().toString()
    x = np.array([[np.nan if v is None else v for v in row] for row in r])[:, [0, 1, 3]]
    z = np.nan_to_num((x - np.nanmean(x, 0)) / np.nanstd(x, 0))
    G = z.T @ z * (1 + 1e-6 * np.diag([1, 1, 0]))
    got = {(v["i"], v["j"]): v["v"] for v in t.collect()}
    assert set(got) == {(i, j) for i in "aby" for j in "aby"}
    assert all(got["aby"[i], "aby"[j]] == pytest.approx(G[i, j], abs=1e-9) for i in range(3) for j in range(3))


def test_the_long_pool_stays_partitioned_by_token(spark):
    """Joined with a sketch by token, the pool adds no exchange of its nine rows a token."""
    q = sketch.query_sketch(core.revenue(spark, SF), "o_orderkey", ["y"])
    wide, pool = core.line_features(spark, SF).join(q, "token"), core.line_pool(spark, SF).join(q, "token")
    exchanges = lambda d: d._jdf.queryExecution().executedPlan().toString().count("Exchange hashpartitioning")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        assert exchanges(pool) <= exchanges(wide)
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")


def test_concordance_terms_keep_the_smallest_hashes(spark, tmp_path):
    """The bound leaves out no hash that counts, and one that would is not used: rows whose hashes crowd, and few rows."""
    r = [("a", str(i), float(i % 13)) for i in range(3000)] + [("b", str(i), float(i % 5)) for i in range(20)] + [("c", "7", float(i)) for i in range(500)]
    d = spark.createDataFrame(r, "cand_id string, token string, x double").withColumn("h", F.when(F.col("cand_id") == "c", F.concat(F.lit("f"), F.md5(F.col("x").cast("string")))).otherwise(F.md5("token")))
    got = sketch.concordance_terms(d, 64)
    every = d.join(d.groupBy("cand_id").agg(F.avg("x").alias("m")), "cand_id").select("cand_id", "h", (F.col("x") >= F.col("m")).alias("up")).collect()
    want = [t for c in "abc" for t in sorted((tuple(e) for e in every if e[0] == c), key=lambda t: t[1])[:64]]
    assert sorted(map(tuple, got.collect())) == sorted(want) and len(want) == 148
    assert "bound" in got._jdf.queryExecution().analyzed().toString()


def test_concordance_reads_the_written_entries(spark, tmp_path):
    """The features are aggregated once for the entries, not again for their hashes."""
    from lakegram.operators import index

    made = spark.sparkContext.accumulator(0)

    def count(batches):
        for b in batches:
            made.add(b.num_rows)
            yield b

    f = spark.createDataFrame([(str(i), 1, [float(i % 7), float(i)]) for i in range(50)], "token string, n long, feat array<double>")
    f = f.mapInArrow(count, f.schema)
    index.write_entries([f], 0, str(tmp_path), 4)
    index.write_concordance([f], 0, str(tmp_path), 8)
    assert made.value == 50 and spark.read.parquet(f"{tmp_path}/concordance").count() == 16


def _summary_reads_lines(spark, tmp_path, name):
    """The query follows its SQL on order lines whose prices are changed, so it reads them."""
    import duckdb

    from lakegram.entry_queries import ORACLES, QUERIES

    con = duckdb.connect()
    con.execute(f"CREATE TABLE lineitem AS SELECT * REPLACE (CASE WHEN l_suppkey % 3 = 0 THEN l_extendedprice ELSE 2000 * l_quantity + 7000 END AS l_extendedprice) FROM '{SF}/lineitem.parquet'")
    con.execute(f"COPY lineitem TO '{tmp_path}/lineitem.parquet' (FORMAT parquet)")
    want = con.execute(ORACLES[name])
    cols = [d[0] for d in want.description]
    got = sorted(tuple(r) for r in QUERIES[name](spark, str(tmp_path)).select(*cols).collect())
    assert got == sorted(want.fetchall()) and {r[0] for r in got} == {"QUANTITY", "FLAG"}


def test_anytime_curve_reads_order_lines(spark, tmp_path):
    _summary_reads_lines(spark, tmp_path, "anytime_curve")


def test_completion_reads_order_lines(spark, tmp_path):
    _summary_reads_lines(spark, tmp_path, "completion")


def test_engaged_summary_reads_order_lines(spark, tmp_path):
    _summary_reads_lines(spark, tmp_path, "engaged_summary")


def test_runtime_summary_reads_order_lines(spark, tmp_path):
    _summary_reads_lines(spark, tmp_path, "runtime_summary")


def test_winloss_summary_reads_order_lines(spark, tmp_path):
    _summary_reads_lines(spark, tmp_path, "winloss_summary")
