"""Solvers that the incremental basis is compared with: fresh and incremental factorisations, conjugate gradient, and
QR over the rows of a distributed matrix."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def solve_lower(L: np.ndarray, b: np.ndarray) -> np.ndarray:
    x = np.array(b, float)
    for i in range(len(L)):
        x[i] = (x[i] - L[i, :i] @ x[:i]) / L[i, i]
    return x


def solve_upper(U: np.ndarray, b: np.ndarray) -> np.ndarray:
    x = np.array(b, float)
    for i in range(len(U) - 1, -1, -1):
        x[i] = (x[i] - U[i, i + 1 :] @ x[i + 1 :]) / U[i, i]
    return x


def cholesky(G: np.ndarray, s: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(L, b) with LLᵀ = G and Gb = s, from scratch."""
    L = np.linalg.cholesky(G)
    return L, solve_upper(L.T, solve_lower(L, s))


def chol_append(L: np.ndarray, g: np.ndarray, gamma: float) -> np.ndarray:
    """The factor of G bordered by (g, gamma)."""
    row = solve_lower(L, g) if len(L) else np.zeros(0)
    out = np.zeros((len(L) + 1, len(L) + 1))
    out[:-1, :-1], out[-1, :-1], out[-1, -1] = L, row, np.sqrt(gamma - row @ row)
    return out


def lu_append(L: np.ndarray, U: np.ndarray, g: np.ndarray, gamma: float) -> tuple[np.ndarray, np.ndarray]:
    """The unit-lower and upper factors of G bordered by (g, gamma); no pivoting is needed for a scatter matrix."""
    k = len(L)
    col = solve_lower(L, g) if k else np.zeros(0)
    row = solve_lower(U.T, g) if k else np.zeros(0)
    L2, U2 = np.eye(k + 1), np.zeros((k + 1, k + 1))
    L2[:k, :k], L2[k, :k] = L, row
    U2[:k, :k], U2[:k, k], U2[k, k] = U, col, gamma - row @ col
    return L2, U2


def cg(G: np.ndarray, s: np.ndarray, tol: float = 1e-10, iters: int = 1000, start: np.ndarray | None = None) -> np.ndarray:
    """Conjugate gradient for Gb = s, optionally from an earlier solution."""
    b = np.zeros(len(s)) if start is None else np.array(start, float)
    r = s - G @ b
    p, rr = r.copy(), r @ r
    goal = tol * max(np.sqrt(s @ s), np.finfo(float).tiny)
    for _ in range(iters):
        if np.sqrt(rr) <= goal:
            break
        q = G @ p
        step = rr / (p @ q)
        b, r = b + step * p, r - step * q
        rr, old = r @ r, rr
        p = r + (rr / old) * p
    return b


def qr_rows(df: DataFrame, cols: list[str], target: str) -> tuple[np.ndarray, np.ndarray]:
    """(R, b): QR of the rows' matrix [cols | target], by blocks, then of the stacked block factors.

    Each task sends one triangle of (k + 1)² numbers; rows stay where they are. Nulls count as 0.
    """
    names = [*cols, target]

    def block(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        R = np.zeros((0, len(names)))
        for b in batches:
            x = np.column_stack([np.nan_to_num(c.cast(pa.float64()).to_numpy(zero_copy_only=False)) for c in b.columns])
            R = np.linalg.qr(np.vstack([R, x]), mode="r")
        yield pa.RecordBatch.from_arrays([pa.array(R.tolist(), pa.list_(pa.float64()))], ["row"])

    parts = df.select(*[F.col(c).cast("double").alias(c) for c in names]).mapInArrow(block, "row array<double>").toPandas()["row"]
    R = np.linalg.qr(np.array(parts.tolist()).reshape(-1, len(names)), mode="r")
    k = len(cols)
    return R[:k, :k], solve_upper(R[:k, :k], R[:k, k])


def qr_append(Q: np.ndarray, R: np.ndarray, x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The thin QR of [X x], re-orthogonalised once."""
    a = Q.T @ x
    rest = x - Q @ a
    fix = Q.T @ rest
    rest, a = rest - Q @ fix, a + fix
    rho = np.sqrt(rest @ rest)
    k = len(R)
    R2 = np.zeros((k + 1, k + 1))
    R2[:k, :k], R2[:k, k], R2[k, k] = R, a, rho
    return np.column_stack([Q, rest / rho]), R2
