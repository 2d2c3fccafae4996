"""Scores of feature sets from second-order statistics: regression loss, class separation, and their gains."""

from __future__ import annotations

import numpy as np

from lakegram.functions.gso import Basis, coefficients, decompose, project


def gcv(rss: float, n: int, df: float) -> float:
    """Generalised cross-validation: mean residual over the squared share of free degrees."""
    return (rss / n) / (1 - df / n) ** 2 if n > df else float("inf")


def eps_auto(m: int, n: int) -> float:
    """What the best of ``m`` noise columns gains by chance on ``n`` rows."""
    return 2 * np.log(max(m, 2)) / max(n, 1)


def gain(basis: Basis, g: np.ndarray, gamma: float, s, ridge: float = 0.0) -> float:
    """Fall of the penalised residual (one target), or rise of the class separation (a target per class)."""
    a = project(basis, g)
    left = np.atleast_1d(s) - a @ basis.d
    return float(left @ left / (gamma * (1 + ridge) - a @ a))


rss_gain = fisher_gain = gain


def trace_df(G: np.ndarray, ridge: float) -> float:
    """Effective degrees of a ridge fit, intercept included."""
    penal = G + ridge * np.diag(np.diag(G))
    return 1 + float(np.trace(np.linalg.solve(penal, G)))


def fit_ols(G: np.ndarray, s: np.ndarray, yy: float, n: int, ridge: float = 0.0) -> dict:
    """Coefficients, residual sum, R² and RMSE of least squares on centred columns."""
    b = decompose(G, s, ridge)
    beta = coefficients(b)[:, 0]
    rss = float(yy - 2 * beta @ s + beta @ G @ beta)
    return {"beta": beta, "rss": rss, "r2": 1 - rss / yy if yy else 0.0, "rmse": float(np.sqrt(max(rss, 0) / n))}


def within(G: np.ndarray, means: np.ndarray, counts: np.ndarray) -> np.ndarray:
    """Pooled within-class scatter from total scatter of centred columns and class means (classes x columns)."""
    return G - (means * counts[:, None]).T @ means


def fisher_total(W: np.ndarray, means: np.ndarray, counts: np.ndarray) -> float:
    """tr(W⁻¹B): how far apart class means are against the spread within classes."""
    B = (means * counts[:, None]).T @ means
    return float(np.trace(np.linalg.solve(W, B)))


def fit_lda(W: np.ndarray, means: np.ndarray, counts: np.ndarray, ridge: float = 1e-6) -> dict:
    """Linear discriminants: score_c(x) = x·weights_c + offset_c; the largest wins."""
    n = counts.sum()
    cov = (W + ridge * np.diag(np.diag(W))) / max(1, n - len(counts))
    weights = np.linalg.solve(cov, means.T).T
    offsets = -0.5 * (weights * means).sum(1) + np.log(counts / n)
    return {"weights": weights, "offsets": offsets}


def predict_lda(model: dict, X: np.ndarray) -> np.ndarray:
    return (X @ model["weights"].T + model["offsets"]).argmax(1)


def eta_squared(counts: np.ndarray, sums: np.ndarray, squares: float) -> float:
    """Correlation ratio of one feature: between-class over total sum of squares."""
    n = counts.sum()
    total = squares - sums.sum() ** 2 / n
    between = (sums**2 / np.maximum(counts, 1)).sum() - sums.sum() ** 2 / n
    return float(between / total) if total > 0 else 0.0
