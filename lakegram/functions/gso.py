"""Incremental orthogonalisation in Gram space.

A state stands for an ordered feature set X with scatter G = XᵀX: ``R`` is upper triangular with RᵀR = G, ``C`` its
inverse, and ``d`` = CᵀXᵀY the right-hand sides in the orthogonal basis, one column per target. No row of X is
needed: appending a column takes its scalar products with the others only.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np

#: Residual scatter below this share of a column's own scatter means the column lies in the span of the others.
SPAN = 1e-10


@dataclass(frozen=True)
class Basis:
    R: np.ndarray
    C: np.ndarray
    d: np.ndarray

    @property
    def size(self) -> int:
        return len(self.R)


def empty(targets: int = 1) -> Basis:
    return Basis(np.zeros((0, 0)), np.zeros((0, 0)), np.zeros((0, targets)))


def project(basis: Basis, g: np.ndarray) -> np.ndarray:
    """Coordinates in the basis of columns with scalar products ``g`` (k, or k x m)."""
    return basis.C.T @ g


def rotate(basis: Basis, S: np.ndarray) -> np.ndarray:
    """Right-hand sides in the orthogonal basis: CᵀS. Squared entries are the residual's falls, column by column."""
    return basis.C.T @ np.asarray(S, float).reshape(basis.size, -1)


def residual(basis: Basis, g: np.ndarray, gamma: float) -> float:
    """Squared length of what is left of a column after its projection."""
    a = project(basis, g)
    return float(gamma - a @ a)


def append(basis: Basis, g: np.ndarray, gamma: float, s: np.ndarray | float) -> Basis:
    """The basis with one more column: products ``g`` with the old ones, ``gamma`` with itself, ``s`` with the targets."""
    k = basis.size
    a = project(basis, np.asarray(g, float))
    left = float(gamma - a @ a)
    if left <= SPAN * max(gamma, np.finfo(float).tiny):
        raise np.linalg.LinAlgError("the column lies in the span of the basis")
    rho = np.sqrt(left)
    R, C = np.zeros((k + 1, k + 1)), np.zeros((k + 1, k + 1))
    R[:k, :k], R[:k, k], R[k, k] = basis.R, a, rho
    C[:k, :k], C[:k, k], C[k, k] = basis.C, -(basis.C @ a) / rho, 1 / rho
    last = (np.atleast_1d(np.asarray(s, float)) - a @ basis.d) / rho
    return Basis(R, C, np.vstack([basis.d, last]))


def decompose(G: np.ndarray, S: np.ndarray, ridge: float = 0.0) -> Basis:
    """The basis of a whole scatter matrix, column by column; ``ridge`` is a share of each column's own scatter."""
    S = np.asarray(S, float).reshape(len(G), -1)
    out = empty(S.shape[1])
    for i in range(len(G)):
        out = append(out, G[:i, i], G[i, i] * (1 + ridge), S[i])
    return out


def coefficients(basis: Basis) -> np.ndarray:
    """Solve R b = d: the model's coefficients, one column per target."""
    b = np.zeros_like(basis.d)
    for i in range(basis.size - 1, -1, -1):
        b[i] = (basis.d[i] - basis.R[i, i + 1 :] @ b[i + 1 :]) / basis.R[i, i]
    return b


def tolerances(G: np.ndarray) -> np.ndarray:
    """Per column, the share of its scatter that the columns before it leave: 1 - R²; near 0 means collinear."""
    R = np.zeros_like(G, dtype=float)
    out = np.ones(len(G))
    for i in range(len(G)):
        for j in range(i):
            R[j, i] = (G[j, i] - R[:j, j] @ R[:j, i]) / R[j, j] if R[j, j] > 0 else 0.0
        left = G[i, i] - R[:i, i] @ R[:i, i]
        out[i] = left / G[i, i] if G[i, i] > 0 else 0.0
        R[i, i] = np.sqrt(left) if left > SPAN * G[i, i] else 0.0
    return out


def drop(G: np.ndarray, S: np.ndarray, f: int, mode: str = "rebuild", ridge: float = 0.0) -> Basis | np.ndarray:
    """Without column ``f``: a new basis (``rebuild``), or the inverse scatter of the rest by one sweep back (``downdate``)."""
    keep = np.arange(len(G)) != f
    if mode == "rebuild":
        return decompose(G[np.ix_(keep, keep)], np.asarray(S).reshape(len(G), -1)[keep], ridge)
    inv = np.linalg.inv(G + ridge * np.diag(np.diag(G)))
    return inv[np.ix_(keep, keep)] - np.outer(inv[keep, f], inv[f, keep]) / inv[f, f]
