"""Scores of one block by probabilistic components with missing cells, and one fold of the neighbour study. Everything here runs inside one task."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np

from . import regression


def components_of_block(y: np.ndarray, r: int, iters: int = 8, seed: int = 3, step: int = 512, of: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """(scores (items, r), loadings (periods, r)) of centred values with NaN for missing cells, of all items or those that `of` numbers; the EM's sums are
    taken `step` items at a time, and of the cells no copy is made.

    Scores are rotated to uncorrelated components with fixed signs, as embedding.ppca() does.
    """
    n, m = len(y) if of is None else len(of), y.shape[1]
    w, var = np.random.default_rng(seed).normal(0, 0.1, (m, r)), 1.0

    def cells(at: int) -> tuple[np.ndarray, np.ndarray]:
        own = y[at : at + step] if of is None else y[of[at : at + step]]
        mask = ~np.isnan(own)
        return np.where(mask, own, 0.0), mask.astype(float)

    def posterior(y0: np.ndarray, known: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        outer = (w[:, :, None] * w[:, None, :]).reshape(m, r * r)
        precision = (known @ outer).reshape(-1, r, r) + var * np.eye(r)
        inverse = np.linalg.inv(precision)
        return np.einsum("nij,nj->ni", inverse, y0 @ w), var * inverse

    spread = np.eye(r)
    for _ in range(iters):
        zz, yz, total, square, count = np.zeros((m, r * r)), np.zeros((m, r)), np.zeros((r, r)), 0.0, 0.0
        for at in range(0, n, step):
            y0, known = cells(at)
            z, c = posterior(y0, known)
            second = z[:, :, None] * z[:, None, :] + c
            zz += known.T @ second.reshape(-1, r * r)
            yz += y0.T @ z
            total += second.sum(0)
            square += (y0 * y0).sum()
            count += known.sum()
        zz = zz.reshape(m, r, r)
        w = np.linalg.solve(zz + 1e-9 * np.eye(r), yz[:, :, None])[:, :, 0]
        left = square - 2 * (w * yz).sum() + np.einsum("mi,mij,mj->", w, zz, w)
        var, spread = max(left / max(1.0, count), 1e-9), total / max(1, n)
    root = np.linalg.cholesky(spread + 1e-12 * np.eye(r))
    u, s, vt = np.linalg.svd(w @ root, full_matrices=False)
    sign = np.sign(u[np.abs(u).argmax(0), np.arange(len(s))])
    turn = (vt * sign[:, None]) @ np.linalg.inv(root) * s[:, None]
    z = np.empty((n, r))
    for at in range(0, n, step):
        z[at : at + step] = posterior(*cells(at))[0] @ turn.T
    return z, w @ np.linalg.pinv(turn)


def coefficients(kind: str, s: np.ndarray, c: np.ndarray, *, components: int = 5, alpha: float = 1.0) -> np.ndarray:
    if kind == "pls":
        path = regression.pls(s, c, components)
        return path[-1] if path else np.zeros_like(c)
    if kind == "pcr":
        return regression.pcr(s, c, components)
    if kind == "ridge":
        return regression.ridge(s, c, alpha)
    if kind == "lasso":
        return regression.lasso(s, c, alpha)
    return regression.ols(s, c)


class Features:
    """Rows of features by their cells that aren't zero; slices and numbers of rows give matrices."""

    def __init__(self, size: np.ndarray, column: np.ndarray, value: np.ndarray, tokens: int):
        self.first, self.column, self.value, self.shape = np.concatenate([[0], np.cumsum(size)]), column, value, (len(size), tokens)

    def __len__(self) -> int:
        return self.shape[0]

    def __getitem__(self, rows: slice | np.ndarray) -> np.ndarray:
        own = np.arange(len(self))[rows]
        size = self.first[own + 1] - self.first[own]
        at = np.repeat(self.first[own] - np.concatenate([[0], np.cumsum(size)[:-1]]), size) + np.arange(size.sum())
        out = np.zeros((len(own), self.shape[1]))
        out[np.repeat(np.arange(len(own)), size), self.column[at]] = self.value[at]
        return out


def _nearest(gap, own: np.ndarray, ids: np.ndarray, top: int, step: int = 64, across: int = 4096) -> np.ndarray:
    """(items of own, top): numbers in ids of the nearest ones, -1 where there are fewer. gap(rows, columns) measures slices of own and of ids."""
    out = np.full((len(own), top), -1)
    for at in range(0, len(own), step):
        rows = slice(at, min(at + step, len(own)))
        bound = np.full(rows.stop - at, np.finfo(float).max)
        r, j, d = np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0)
        for first in range(0, len(ids), across):
            columns = slice(first, min(first + across, len(ids)))
            new = np.where(ids[None, columns] == own[rows, None], np.inf, gap(rows, columns))
            if first == 0 and top < new.shape[1]:
                bound = np.minimum(bound, np.partition(new, top - 1, axis=1)[:, top - 1])
            found, c = np.nonzero(new <= bound[:, None] + 1e-9)  # distances are compared by nine digits
            r, j, d = np.concatenate([r, found]), np.concatenate([j, c + first]), np.concatenate([d, np.round(new[found, c], 9)])
            order = np.lexsort((ids[j], d, r))
            r, j, d = r[order], j[order], d[order]
            place = np.arange(len(r)) - np.searchsorted(r, r)
            r, j, d, place = (x[place < top] for x in (r, j, d, place))
            bound[r[place == top - 1]] = d[place == top - 1]
        out[at + r, place] = j
    return out


def nearest_of(gap, own: np.ndarray, ids: np.ndarray, top: int, step: int = 64) -> list[set[int]]:
    """The `top` nearest ids of each item of own, ties by id; the item's own id and infinite distances are none. gap(rows) measures the items of a slice
    of own against all ids, `step` of them at a time."""
    return [{int(ids[j]) for j in row if j >= 0} for row in _nearest(lambda rows, columns: gap(rows), own, ids, top, step, max(1, len(ids)))]


def fold_overlaps(ids: np.ndarray, y: np.ndarray, x: np.ndarray | Features, held: np.ndarray, similar, dims: tuple[int, ...], kinds: tuple[str, ...], top: int, min_overlap: int, step: int = 512) -> Iterator[tuple[str, int, np.ndarray]]:
    """neighbour_fold() method by method: (method, dims, overlaps of the held items). Distances are measured in pieces of bounded size; beside y and x
    the items' scores are all that grows with them."""
    at_held, rest = np.flatnonzero(held), np.flatnonzero(~held)

    def by_sales(rows: slice, columns: slice) -> np.ndarray:
        r, n = similar(y[at_held[rows]], y[columns])
        return np.where(n < min_overlap, np.inf, np.where(np.isnan(r), 1.0, 1 - r))

    truth = _nearest(by_sales, ids[held], ids, top)
    pieces = lambda rows: (rows[at : at + step] for at in range(0, len(rows), step))

    def shared(gap) -> np.ndarray:
        found = _nearest(gap, ids[held], ids, top)
        return np.concatenate([np.zeros(0, np.int64), *[((truth[at][:, :, None] == found[at][:, None]) & (truth[at][:, :, None] >= 0)).sum((1, 2)) for at in pieces(np.arange(len(found)))]])

    norm = np.concatenate([np.zeros(0), *[np.maximum(np.sqrt((x[at] ** 2).sum(1)), 1e-12) for at in pieces(np.arange(len(ids)))]])
    yield "text", 0, shared(lambda rows, columns: 1 - x[at_held[rows]] @ x[columns].T / norm[at_held[rows], None] / norm[None, columns])
    n, mx = len(rest), np.zeros(x.shape[1])
    s = np.zeros((x.shape[1], x.shape[1]))
    for at in pieces(rest):
        own = x[at]
        mx += own.sum(0) / max(1, n)
        s += own.T @ own
    s -= np.outer(n * mx, mx)
    for r_dims in dims:
        if not len(rest):
            break
        t, _ = components_of_block(y, r_dims, of=rest)
        my = t.mean(0)
        c = np.zeros((x.shape[1], t.shape[1]))
        for at in pieces(np.arange(n)):
            c += x[rest[at]].T @ (t[at] - my)  # these sum up to nothing, so that features need no centring
        scores = np.zeros((len(ids), t.shape[1]))
        scores[rest] = t
        del t
        for kind in kinds:
            b = coefficients(kind, s, c, components=min(8, x.shape[1]), alpha=0.02 if kind == "lasso" else 1.0)
            for at in pieces(at_held):
                scores[at] = (x[at] - mx) @ b + my
            squares = np.einsum("ij,ij->i", scores, scores)
            yield kind, r_dims, shared(lambda rows, columns: np.sqrt(np.maximum(squares[at_held[rows], None] + squares[None, columns] - 2 * scores[at_held[rows]] @ scores[columns].T, 0)))  # noqa: B023


def neighbour_fold(ids: np.ndarray, y: np.ndarray, x: np.ndarray | Features, held: np.ndarray, similar, dims: tuple[int, ...], kinds: tuple[str, ...], top: int, min_overlap: int) -> list[tuple[str, int, int, int]]:
    """(method, dims, item, overlap) for the held items: how many of the `top` nearest by sales are found by text, and by scores learned from the others.

    y: centred values (items, periods) with NaN; x: features (items, tokens); similar: correlation and common periods of rows of two matrices.
    """
    return [(method, r, i, k) for method, r, overlaps in fold_overlaps(ids, y, x, held, similar, dims, kinds, top, min_overlap) for i, k in zip(ids[held].tolist(), overlaps.tolist(), strict=True)]


def held_out_cells(y: np.ndarray, x: np.ndarray, fold: np.ndarray, dims: tuple[int, ...], components: int = 8) -> list[tuple[int, float]]:
    """(r, mean squared error of held items' observed cells): scores of r dimensions are learned and predicted from features, loadings give the cells back."""
    out = []
    for r in dims:
        total, cells = 0.0, 0
        for f in np.unique(fold):
            held, rest = fold == f, fold != f
            if not rest.any():
                continue
            t, w = components_of_block(y[rest], r)
            mx, my = x[rest].mean(0), t.mean(0)
            xc = x[rest] - mx
            b = coefficients("pls", xc.T @ xc, xc.T @ (t - my), components=min(components, x.shape[1]))
            gap = y[held] - ((x[held] - mx) @ b + my) @ w.T
            total += float(np.nansum(gap * gap))
            cells += int((~np.isnan(gap)).sum())
        out.append((r, total / max(1, cells)))
    return out
