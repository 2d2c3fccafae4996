"""The numeric core: factor identities, solver agreement, greedy against refits and exhaustive search."""

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from lakegram.functions import gso, score, solvers
from lakegram.plans import selection
from lakegram.workloads import _noise_pool


def data(n=200, k=6, seed=0, near=False):
    r = np.random.default_rng(seed)
    X = r.normal(size=(n, k))
    if near:
        X[:, -1] = X[:, 0] + 1e-3 * r.normal(size=n)
    X -= X.mean(0)
    y = X[:, :3] @ [2.0, -1.0, 0.5] + r.normal(size=n)
    return X, y - y.mean()


@settings(max_examples=30, deadline=None)
@given(st.integers(0, 10_000), st.booleans())
def test_basis_identities(seed, near):
    X, y = data(seed=seed, near=near)
    G, s = X.T @ X, X.T @ y
    b = gso.decompose(G, s)
    assert np.allclose(b.R.T @ b.R, G) and np.allclose(b.C.T @ G @ b.C, np.eye(6), atol=1e-5)
    beta = np.linalg.lstsq(X, y, rcond=None)[0]
    assert np.allclose(gso.coefficients(b)[:, 0], beta, rtol=1e-4, atol=1e-4)
    for k in range(1, 7):
        rss = lambda m: ((y - X[:, :m] @ np.linalg.lstsq(X[:, :m], y, rcond=None)[0]) ** 2).sum() if m else y @ y  # noqa: B023, E731
        assert b.d[k - 1, 0] ** 2 == pytest.approx(rss(k - 1) - rss(k), rel=1e-5, abs=1e-6)


def test_gain_is_the_fall_of_the_residual():
    X, y = data(k=5)
    G, s = X.T @ X, X.T @ y
    b = gso.decompose(G[:4, :4], s[:4])
    full = gso.decompose(G, s)
    assert score.rss_gain(b, G[:4, 4], G[4, 4], s[4]) == pytest.approx((full.d**2).sum() - (b.d**2).sum())


def test_span_is_refused_and_order_does_not_matter():
    X, y = data()
    X = np.column_stack([X, X[:, 0] + X[:, 1]])
    G, s = X.T @ X, X.T @ y
    with pytest.raises(np.linalg.LinAlgError):
        gso.decompose(G, s)
    p = [3, 1, 0, 2]
    a, b = gso.decompose(G[:4, :4], s[:4]), gso.decompose(G[np.ix_(p, p)], s[p])
    assert (a.d**2).sum() == pytest.approx((b.d**2).sum())


def test_tolerance_names_the_near_copy():
    X, _ = data(near=True)
    t = gso.tolerances(X.T @ X)
    assert t[-1] < 1e-4 and t[:-1].min() > 0.5
    assert selection.drop_collinear(X.T @ X, 1e-3) == [0, 1, 2, 3, 4]


def test_duplicates_keep_one():
    r = np.random.default_rng(0)
    x, z = r.normal(size=300), r.normal(size=300)
    X = np.column_stack([x, 2 * x + 1, x + 1e-6 * r.normal(size=300), z])
    X -= X.mean(0)
    keep = selection.drop_collinear(X.T @ X, 1e-6)
    assert len(keep) == 2 and 3 in keep


def test_drop_modes_agree():
    X, y = data()
    G, s = X.T @ X, X.T @ y
    b = gso.drop(G, s, 2)
    keep = [0, 1, 3, 4, 5]
    assert np.allclose(gso.drop(G, s, 2, "downdate"), np.linalg.inv(G[np.ix_(keep, keep)])) and np.allclose(gso.coefficients(b)[:, 0], np.linalg.solve(G[np.ix_(keep, keep)], s[keep]))


def test_solvers_agree():
    X, y = data()
    G, s = X.T @ X, X.T @ y
    want = np.linalg.solve(G, s)
    assert np.allclose(solvers.cholesky(G, s)[1], want) and np.allclose(solvers.cg(G, s), want) and np.allclose(solvers.cg(G, s, start=want), want)
    L, U, M = np.zeros((0, 0)), np.zeros((0, 0)), np.zeros((0, 0))
    Q, R = np.zeros((len(X), 0)), np.zeros((0, 0))
    for i in range(6):
        L = solvers.chol_append(L, G[:i, i], G[i, i])
        M, U = solvers.lu_append(M, U, G[:i, i], G[i, i])
        Q, R = solvers.qr_append(Q, R, X[:, i])
    assert np.allclose(L @ L.T, G) and np.allclose(M @ U, G) and np.allclose(solvers.solve_upper(R, Q.T @ y), want)


def test_fisher_gain_is_the_rise_of_separation():
    r = np.random.default_rng(1)
    X, c = r.normal(size=(300, 4)), r.integers(0, 3, 300)
    X[:, 1] += c
    X -= X.mean(0)
    n = np.bincount(c).astype(float)
    M = np.array([X[c == k].mean(0) for k in range(3)])
    W = score.within(X.T @ X, M, n)
    S = (M * np.sqrt(n)[:, None]).T
    b = gso.decompose(W[:3, :3], S[:3])
    rise = score.fisher_total(W, M, n) - score.fisher_total(W[:3, :3], M[:, :3], n)
    assert score.fisher_gain(b, W[:3, 3], W[3, 3], S[3]) == pytest.approx(rise)
    eta = score.eta_squared(n, n * M[:, 1], float(X[:, 1] @ X[:, 1]))
    assert score.fisher_total(W[1:2, 1:2], M[:, 1:2], n) == pytest.approx(eta / (1 - eta))
    lda = score.fit_lda(W, M, n)
    assert (score.predict_lda(lda, X) == c).mean() > 0.5


def test_ols_and_degrees():
    X, y = data()
    f = score.fit_ols(X.T @ X, X.T @ y, float(y @ y), len(y))
    assert f["rss"] == pytest.approx(((y - X @ f["beta"]) ** 2).sum())
    assert score.trace_df(X.T @ X, 0.0) == pytest.approx(7)
    assert score.gcv(10.0, 100, 100) == float("inf")


@pytest.mark.parametrize("solver", ["cholesky", "chol_append", "lu", "cg"])
def test_refits_pick_the_same(solver):
    a = selection.forward_select(_noise_pool(25), 6)
    b = selection.forward_refit(_noise_pool(25), 6, solver=solver)
    assert a.selected == b.selected and np.allclose([x[2] for x in a.rows], [x[2] for x in b.rows], rtol=1e-6)


def test_trace_falls_and_reuse_saves_blocks():
    full = selection.forward_select(_noise_pool(30), 8)
    losses = [1.0, *[r[2] for r in full.rows]]
    assert all(x > y for x, y in zip(losses, losses[1:])) and len(full.rows) <= 8
    none = selection.forward_refit(_noise_pool(30), 8, reuse="none")
    assert none.selected == full.selected and full.ops["cross"] <= 9 < none.ops["candidate"]


def test_greedy_is_optimal_on_orthogonal_columns_and_bounded_otherwise():
    r = np.random.default_rng(2)
    Q = np.linalg.qr(r.normal(size=(200, 8)) - 0)[0] * np.sqrt(200)
    y = Q[:, :4] @ [3, 2, 1, 0.5] + r.normal(size=200)
    pool = selection.PoolGram([f"c{i}" for i in range(8)], 200, float(y @ y), np.zeros((0, 0)), np.zeros((0, 1)), np.zeros((0, 8)), (Q**2).sum(0), (Q.T @ y)[:, None], G_cc=Q.T @ Q)
    assert set(selection.forward_select(pool, 3).selected) == set(selection.best_subset(pool, 3)[1])
    p = _noise_pool(10)
    assert selection.best_subset(p, 3)[0] <= selection.forward_select(p, 3).rows[-1][2] + 1e-12


def test_backward_keeps_the_signal():
    p = _noise_pool(20)
    t = selection.backward_eliminate(p, budget=6)
    assert len(t.picks) <= 6 and set(t.picks) <= set(range(20)) and len(set(t.picks) & set(range(12))) >= 5


def test_power_groups_find_curves():
    r = np.random.default_rng(5)
    z = r.normal(size=(2000, 3))
    y = z[:, 1] ** 3 + 0.1 * r.normal(size=2000)
    y = (y - y.mean()) / y.std()
    X = np.column_stack([z[:, i] ** p for i in range(3) for p in (1, 2, 3)])
    X = (X - X.mean(0)) / X.std(0)
    pool = selection.PoolGram([f"{c}^{p}" for c in "abc" for p in (1, 2, 3)], 2000, float(y @ y), np.zeros((0, 0)), np.zeros((0, 1)), np.zeros((0, 9)), (X**2).sum(0), (X.T @ y)[:, None], G_cc=X.T @ X,
                              groups=[[0, 1, 2], [3, 4, 5], [6, 7, 8]])
    t = selection.forward_select(pool, 1)
    assert t.selected == ["b^1"] and t.rows[0][2] < 0.05 and t.rows[0][4] == 4


def test_degree_is_ignored_for_classes():
    with pytest.warns(UserWarning):
        assert selection.guard_degree("classification", 3) == 1


def test_degenerate_pools():
    e = selection.PoolGram([], 5, 5.0, np.zeros((0, 0)), np.zeros((0, 1)), np.zeros((0, 0)), np.zeros(0), np.zeros((0, 1)), G_cc=np.zeros((0, 0)))
    assert selection.forward_select(e).rows == []
    tiny = _noise_pool(5, n=3)
    assert len(selection.forward_select(tiny, 5).rows) <= 2


def test_rotation_and_leaks():
    X, y = data()
    G, s = X.T @ X, X.T @ y
    b = gso.decompose(G, s)
    assert np.allclose(gso.rotate(b, s), b.d)
    x, base = X[:, 0] / X[:, 0].std(), X[:, 1] / X[:, 1].std()
    t = 2 * x - base
    t = t / t.std()
    C = np.column_stack([x, t, X[:, 3] / X[:, 3].std()])
    pool = selection.PoolGram(["partner", "leak", "clean"], 200, float(t @ t), np.array([[base @ base]]), np.array([[base @ t]]), (base @ C)[None, :], (C**2).sum(0), (C.T @ t)[:, None], G_cc=C.T @ C)
    assert selection.leaky(pool) == ["partner", "leak"]


def test_selections_that_need_the_whole_gram_say_so():
    import pytest

    from lakegram.plans import selection

    pool = selection.PoolGram(["a", "b"], 10, 1.0, np.zeros((0, 0)), np.zeros((0, 1)), np.zeros((0, 2)), np.ones(2), np.ones((2, 1)), "regression")
    for f in (selection.backward_eliminate, selection.forward_refit):
        with pytest.raises(ValueError, match="full_gram_limit"):
            f(pool, eps=1e-3)
