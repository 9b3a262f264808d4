"""Regressions from cross-products only: S = X'X and C = X'T of centred data, so no further pass over rows is needed."""

from __future__ import annotations

import numpy as np


class Singular(ValueError):
    """X'X can't be inverted."""


def ols(s: np.ndarray, c: np.ndarray) -> np.ndarray:
    condition = np.linalg.cond(s)
    if not np.isfinite(condition) or condition > 1e12:
        raise Singular(f"condition number {condition:.3g}")
    return np.linalg.solve(s, c)


def ridge(s: np.ndarray, c: np.ndarray, alpha: float) -> np.ndarray:
    return np.linalg.solve(s + alpha * np.eye(len(s)), c)


def lasso(s: np.ndarray, c: np.ndarray, alpha: float, sweeps: int = 200, tol: float = 1e-9) -> np.ndarray:
    """Coordinate descent on the cross-products: minimises half the squared error plus alpha times the absolute coefficients."""
    b = np.zeros_like(c)
    diagonal = np.diag(s)
    for _ in range(sweeps):
        moved = 0.0
        for j in np.flatnonzero(diagonal > 1e-12):
            pull = c[j] - s[j] @ b + diagonal[j] * b[j]
            new = np.sign(pull) * np.maximum(np.abs(pull) - alpha, 0) / diagonal[j]
            moved = max(moved, float(np.abs(new - b[j]).max()))
            b[j] = new
        if moved < tol:
            break
    return b


def pcr(s: np.ndarray, c: np.ndarray, components: int) -> np.ndarray:
    value, vector = np.linalg.eigh(s)
    keep = np.argsort(value)[::-1][:components]
    keep = keep[value[keep] > 1e-10 * value.max()]
    v = vector[:, keep]
    return v @ ((v.T @ c) / value[keep][:, None])


def pls(s: np.ndarray, c: np.ndarray, components: int) -> list[np.ndarray]:
    """Coefficients for 1, 2, ... components: each direction has the largest covariance with what is left of the responses, its score being uncorrelated
    with earlier scores."""
    rest = c.copy()
    directions, loadings, effects, out = [], [], [], []
    floor = 1e-10 * max(np.trace(s), 1e-300)
    for _ in range(components):
        u, sv, _ = np.linalg.svd(rest, full_matrices=False)
        if sv[0] < 1e-12 * max(1.0, float(np.abs(c).max())):
            break
        r = u[:, 0]
        for d, p in zip(directions, loadings, strict=True):
            r = r - d * float(p @ r)
        variance = float(r @ s @ r)
        if variance < floor:
            break
        p = s @ r / variance
        q = c.T @ r / variance
        rest = rest - np.outer(p, q) * variance
        directions.append(r)
        loadings.append(p)
        effects.append(q)
        out.append(np.stack(directions, 1) @ np.stack(effects))
    return out


def nipals(x: np.ndarray, t: np.ndarray, components: int) -> np.ndarray:
    """The row-wise algorithm, for tests: deflates centred x and t."""
    x, t = x.copy(), t.copy()
    ws, ps, qs = [], [], []
    for _ in range(components):
        w = np.linalg.svd(x.T @ t, full_matrices=False)[0][:, 0]
        z = x @ w
        p, q = x.T @ z / (z @ z), t.T @ z / (z @ z)
        x -= np.outer(z, p)
        t -= np.outer(z, q)
        ws.append(w)
        ps.append(p)
        qs.append(q)
    w, p, q = (np.stack(v, 1) for v in (ws, ps, qs))
    return w @ np.linalg.solve(p.T @ w, q.T)


class Cells:
    """A matrix by its cells that aren't zero."""

    def __init__(self, row: np.ndarray, column: np.ndarray, value: np.ndarray, shape: tuple[int, int]):
        self.row, self.column, self.value, self.shape = row, column, value, shape

    def dot(self, v: np.ndarray) -> np.ndarray:
        return np.bincount(self.row, self.value * v[self.column], self.shape[0])

    def dot_t(self, u: np.ndarray) -> np.ndarray:
        return np.bincount(self.column, self.value * u[self.row], self.shape[1])


def pls_missing(x: np.ndarray | Cells, y: np.ndarray, components: int, sweeps: int = 50) -> np.ndarray:
    """Tolerates missing responses: each inner regression uses the observed cells only. Returns fitted responses.

    x is neither centred nor deflated in place: both are subtracted from its products, so memory follows its cells.
    """
    if isinstance(x, np.ndarray):
        r, c = np.nonzero(x)
        x = Cells(r, c, x[r, c], x.shape)
    seen = ~np.isnan(y)
    mean = np.where(seen.any(0), np.nansum(y, 0) / np.maximum(1, seen.sum(0)), 0.0)
    left = np.where(seen, y - mean, 0.0)
    n = x.shape[0]
    fit = np.tile(mean, (n, 1))
    gone = [(np.ones(n), x.dot_t(np.ones(n)) / max(1, n))]
    dot = lambda v: x.dot(v) - sum(z * (p @ v) for z, p in gone)
    dot_t = lambda u: x.dot_t(u) - sum(p * (z @ u) for z, p in gone)
    for _ in range(components):
        u = left[:, int((left**2).sum(0).argmax())].copy()
        z = None
        for _ in range(sweeps):
            w = dot_t(u)
            norm = np.linalg.norm(w)
            if norm < 1e-12:
                return fit
            z = dot(w / norm)
            q = (left * z[:, None]).sum(0) / np.maximum((seen * z[:, None] ** 2).sum(0), 1e-12)
            new = (left * q).sum(1) / np.maximum((seen * q**2).sum(1), 1e-12)
            if np.linalg.norm(new - u) < 1e-9 * np.linalg.norm(new):
                break
            u = new
        fit += np.outer(z, q)
        left = np.where(seen, left - np.outer(z, q), 0.0)
        gone.append((z, dot_t(z) / (z @ z)))
    return fit
