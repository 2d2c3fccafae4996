"""Greedy selection on second-order statistics; Spark is asked for scalar products only."""

from __future__ import annotations

import warnings
from collections.abc import Callable
from dataclasses import dataclass, field
from itertools import combinations

import numpy as np

from lakegram.functions import gso, solvers
from lakegram.functions.score import eps_auto, gcv


@dataclass
class PoolGram:
    """Standardised statistics of a pool: base columns of the query first, candidates after.

    ``S`` has a column per target: the centred target (regression, Gram = total scatter) or, per class, the root of the class
    size times the class mean (classification, Gram = within-class scatter). ``cross(i)`` gives the products of
    candidate i with all candidates when ``G_cc`` is not held. ``groups`` lists the columns that are judged together.
    ``fetch(cands, last_only)`` asks Spark anew for the Gram and targets of the base and ``cands``: of all of them, or the last one's row.
    ``release`` gives back what Spark holds for the pool.
    """

    names: list[str]
    n: int
    yy: float
    G_bb: np.ndarray
    S_b: np.ndarray
    G_bc: np.ndarray
    gamma: np.ndarray
    S_c: np.ndarray
    task: str = "regression"
    G_cc: np.ndarray | None = None
    cross: Callable[[int], np.ndarray] | None = None
    groups: list[list[int]] | None = None
    ops: dict = field(default_factory=lambda: {"query": 0, "cross": 0, "candidate": 0})
    fetch: Callable[[list[int], bool], tuple[np.ndarray, np.ndarray]] | None = None
    release: Callable[[], None] = lambda: None

    def products(self, i: int) -> np.ndarray:
        self.ops["cross"] += 1
        return self.G_cc[i] if self.G_cc is not None else self.cross(i)


@dataclass
class Trace:
    rows: list[tuple[int, str, float, float, float]]
    picks: list[int]
    ops: dict
    loss: float = float("nan")

    @property
    def selected(self) -> list[str]:
        return [r[1] for r in self.rows]


def _loss(pool: PoolGram, explained: float, df: float) -> float:
    return gcv(pool.yy - explained, pool.n, df) if pool.task == "regression" else -explained


def _tolerance(pool: PoolGram, eps: float | str) -> float:
    return eps_auto(len(pool.names), pool.n) if eps == "auto" else eps


def forward_select(pool: PoolGram, budget: int = 10, eps: float | str = 1e-3, ridge: float = 1e-6, count_terms: bool = False) -> Trace:
    """Commit the group with the lowest loss until the gain is below ``eps``, the pool is empty or the budget is spent.

    Projections of all candidates on the basis are carried along, so a commit needs one new vector of products and O(k) work
    per candidate. Ties go to the smaller name. Columns in the span of the chosen ones are retired.
    """
    eps = _tolerance(pool, eps)
    base = gso.decompose(pool.G_bb, pool.S_b, ridge) if len(pool.G_bb) else gso.empty(pool.S_c.shape[1])
    pool.ops["query"] += 1
    A = gso.project(base, pool.G_bc)
    own = pool.gamma * (1 + ridge)
    rho2, left = own - (A**2).sum(0), pool.S_c - A.T @ base.d
    explained, df = float((base.d**2).sum()), 1.0 + base.size
    loss = _loss(pool, explained, df)
    groups = pool.groups or [[i] for i in range(len(pool.names))]
    alive = sorted(range(len(groups)), key=lambda g: pool.names[groups[g][0]])
    rows, picks, terms = [], [], 0
    products: dict[int, np.ndarray] = {}

    def need(i: int) -> np.ndarray:
        if i not in products:
            products[i] = pool.products(i)
        return products[i]

    while alive and (terms if count_terms else len(rows)) < budget:
        best = None
        for g in alive:
            cols = [i for i in groups[g] if rho2[i] > gso.SPAN * own[i]]
            if not cols:
                continue
            if len(cols) == 1:
                up, rank = float(left[cols[0]] @ left[cols[0]]) / rho2[cols[0]], 1
            else:
                P = np.array([[need(i)[j] for j in cols] for i in cols]) - A[:, cols].T @ A[:, cols]
                P[np.diag_indices(len(cols))] = rho2[cols]
                w, v = np.linalg.eigh(P)
                ok = w > 1e-9 * w.max()
                proj = v[:, ok].T @ left[cols]
                up, rank = float((proj**2 / w[ok][:, None]).sum()), int(ok.sum())
            new = _loss(pool, explained + up, df + rank)
            if best is None or new < best[0] - 1e-15:
                best = (new, g, rank)
        if best is None or loss - best[0] < eps:
            break
        new, g, _ = best
        alive.remove(g)
        for i in groups[g]:
            if rho2[i] <= gso.SPAN * own[i]:
                continue
            rho = np.sqrt(rho2[i])
            step = (need(i) - A.T @ A[:, i]) / rho
            step[i] = rho
            target = left[i] / rho
            explained += float(target @ target)
            df += 1
            A = np.vstack([A, step])
            rho2 = rho2 - step**2
            left = left - step[:, None] * target
            picks.append(i)
            terms += 1
            rho2[i] = 0.0
        now = _loss(pool, explained, df)
        rows.append((len(rows) + 1, pool.names[groups[g][0]], now, loss - now, df))
        loss = now
    return Trace(rows, picks, dict(pool.ops), loss)


def whole(pool: PoolGram) -> np.ndarray:
    """The pool's Gram; an error where the pool was assembled without it, as only ``forward_select`` works pick by pick."""
    if pool.G_cc is None:
        raise ValueError(f"this selection needs the Gram of all {len(pool.names)} candidates: raise full_gram_limit, or prune more")
    return pool.G_cc


def forward_refit(pool: PoolGram, budget: int = 10, eps: float | str = 1e-3, ridge: float = 1e-6, solver: str = "cholesky", reuse: str = "none",
                  X: np.ndarray | None = None, y: np.ndarray | None = None) -> Trace:
    """The same greedy with a model refitted for every trial: the ablations of reuse and of incremental factors.

    Every trial takes its statistics by ``reuse``: none asks for the whole joint Gram, query for the candidate's block beside what is
    chosen, full reads the pool's Gram. A pool without ``fetch`` is read instead, and the blocks are only counted. ``solver`` is cholesky,
    chol_append, lu, cg or, on materialised rows ``X`` (base columns first) and ``y``, qr. Picks equal those of ``forward_select``.
    """
    eps = _tolerance(pool, eps)
    q = len(pool.G_bb)
    anew = pool.fetch is not None and reuse != "full"
    if anew:
        m = q + len(pool.names)
        G, S = np.zeros((m, m)), np.zeros((m, pool.S_c.shape[1]))
        G[:q, :q], S[:q] = pool.G_bb, pool.S_b
    else:
        G = np.block([[pool.G_bb, pool.G_bc], [pool.G_bc.T, whole(pool)]])
        S = np.vstack([pool.S_b, pool.S_c]) if q else pool.S_c

    def ask(cols: list[int]) -> None:
        """This trial's statistics into their places: all of them, or the last column's where the others were asked for before."""
        g, t = pool.fetch([c - q for c in cols if c >= q], reuse == "query")
        if reuse == "query":
            G[cols[-1], cols], G[cols, cols[-1]], S[cols[-1]] = g[-1], g[-1], t[-1]
        else:
            G[np.ix_(cols, cols)], S[cols] = g, t

    def explained(cols: list[int]) -> float:
        pool.ops["query"] += reuse == "none"
        pool.ops["candidate"] += 1
        if anew and cols[-1] >= q:
            ask(cols)
        sub, s = G[np.ix_(cols, cols)], S[cols]
        sub = sub + ridge * np.diag(np.diag(sub))
        if solver == "qr":
            beta = np.linalg.lstsq(X[:, cols], y, rcond=None)[0]
            return float(2 * beta @ s[:, 0] - beta @ G[np.ix_(cols, cols)] @ beta)
        if solver == "cg":
            return float(sum(s[:, j] @ solvers.cg(sub, s[:, j]) for j in range(s.shape[1])))
        if solver == "lu":
            L, U = np.zeros((0, 0)), np.zeros((0, 0))
            for i in range(len(cols)):
                L, U = solvers.lu_append(L, U, sub[:i, i], sub[i, i])
            return float(sum(s[:, j] @ solvers.solve_upper(U, solvers.solve_lower(L, s[:, j])) for j in range(s.shape[1])))
        if solver == "chol_append":
            L = np.zeros((0, 0))
            for i in range(len(cols)):
                L = solvers.chol_append(L, sub[:i, i], sub[i, i])
        else:
            L = np.linalg.cholesky(sub)
        return float((solvers.solve_lower(L, s) ** 2).sum())

    chosen, rows = list(range(q)), []
    loss = _loss(pool, explained(chosen) if q else 0.0, 1.0 + q)
    alive = sorted(range(len(pool.names)), key=lambda i: pool.names[i])
    while alive and len(rows) < budget:
        tried = []
        for i in alive:
            try:
                tried.append((_loss(pool, explained([*chosen, q + i]), 2.0 + len(chosen)), i))
            except np.linalg.LinAlgError:
                continue
        if not tried:
            break
        best, i = min(tried, key=lambda t: (round(t[0], 14), pool.names[t[1]]))
        if loss - best < eps:
            break
        chosen.append(q + i)
        alive.remove(i)
        rows.append((len(rows) + 1, pool.names[i], best, loss - best, 1.0 + len(chosen)))
        loss = best
    return Trace(rows, [c - q for c in chosen[q:]], dict(pool.ops), loss)


def drop_collinear(G: np.ndarray, tau: float) -> list[int]:
    """Columns to keep: one whose predecessors leave less than ``tau`` of its scatter is dropped, and the rest judged anew."""
    keep = list(range(len(G)))
    while True:
        t = gso.tolerances(G[np.ix_(keep, keep)])
        bad = [i for i, x in enumerate(t) if x < tau]
        if not bad:
            return keep
        keep.pop(min(bad, key=lambda i: t[i]))


def backward_eliminate(pool: PoolGram, eps: float | str = 1e-3, ridge: float = 1e-6, tau_col: float = 1e-4, budget: int | None = None) -> Trace:
    """From all columns: drop collinear candidates, then the least useful one while the loss rises by at most ``eps``.

    Base columns stay. After each removal the factor is rebuilt. With a ``budget``, removal goes on until it holds.
    """
    eps = _tolerance(pool, eps)
    q = len(pool.G_bb)
    G = np.block([[pool.G_bb, pool.G_bc], [pool.G_bc.T, whole(pool)]])
    S = np.vstack([pool.S_b, pool.S_c]) if q else pool.S_c
    keep = drop_collinear(G, tau_col)
    rows = []

    def state(cols: list[int]) -> tuple[float, np.ndarray]:
        b = gso.decompose(G[np.ix_(cols, cols)], S[cols], ridge)
        beta = gso.coefficients(b)
        fall = (beta**2).sum(1) / (b.C**2).sum(1)  # residual rise when a column goes: beta² over its inverse diagonal
        return float((b.d**2).sum()), fall

    explained, fall = state(keep)
    loss = _loss(pool, explained, 1.0 + len(keep))
    while len(keep) > q:
        at = min((i for i, c in enumerate(keep) if c >= q), key=lambda i: (fall[i], pool.names[keep[i] - q]))
        rest = keep[:at] + keep[at + 1 :]
        e2, f2 = state(rest) if rest else (0.0, np.zeros(0))
        new = _loss(pool, e2, 1.0 + len(rest))
        over = budget is not None and len(keep) - q > budget
        if new - loss > eps and not over:
            break
        rows.append((len(rows) + 1, pool.names[keep[at] - q], new, loss - new, 1.0 + len(rest)))
        keep, fall, loss = rest, f2, new
    return Trace(rows, [c - q for c in keep if c >= q], dict(pool.ops), loss)


def best_subset(pool: PoolGram, size: int, ridge: float = 1e-6) -> tuple[float, tuple[str, ...]]:
    """The least loss over all subsets of at most ``size`` candidates; for pools of a dozen."""
    if len(pool.names) > 16:
        raise ValueError("exhaustive search is for at most 16 candidates")
    best = (np.inf, ())
    q = len(pool.G_bb)
    G = np.block([[pool.G_bb, pool.G_bc], [pool.G_bc.T, whole(pool)]])
    S = np.vstack([pool.S_b, pool.S_c]) if q else pool.S_c
    for r in range(size + 1):
        for c in combinations(range(len(pool.names)), r):
            cols = [*range(q), *(q + i for i in c)]
            try:
                e = float((gso.decompose(G[np.ix_(cols, cols)], S[cols], ridge).d ** 2).sum()) if cols else 0.0
            except np.linalg.LinAlgError:
                continue
            loss = _loss(pool, e, 1.0 + len(cols))
            if loss < best[0] - 1e-15:
                best = (loss, tuple(pool.names[i] for i in c))
    return best


def leaky(pool: PoolGram, most_r: float = 0.99, most_r2: float = 0.999) -> list[str]:
    """Candidates that are the target in disguise: alone (|r|), or together with the base columns (R²)."""
    base = gso.decompose(pool.G_bb, pool.S_b) if len(pool.G_bb) else gso.empty(1)
    A = gso.project(base, pool.G_bc)
    rho2 = pool.gamma - (A**2).sum(0)
    left = pool.S_c[:, 0] - A.T @ base.d[:, 0]
    r = np.abs(pool.S_c[:, 0]) / np.sqrt(np.maximum(pool.gamma * pool.yy, 1e-300))
    r2 = ((base.d**2).sum() + np.where(rho2 > gso.SPAN * pool.gamma, left**2 / np.maximum(rho2, 1e-300), 0.0)) / pool.yy
    return [n for n, a, b in zip(pool.names, r, r2) if a > most_r or b > most_r2]


def guard_degree(task: str, degree: int) -> int:
    """Powers do nothing for linear discriminants of the same column, so classification uses degree 1."""
    if task == "classification" and degree > 1:
        warnings.warn("powers are ignored for classification", stacklevel=2)
        return 1
    return degree
