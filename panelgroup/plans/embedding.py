"""Low-dimensional scores of items: LSI, PCA, and PPCA by EM where cells are missing.

Only period-by-period or token-by-token moments reach the driver; rows stay where they are.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators.features import gram

VECTOR_SCHEMA = "item_id long, t array<double>"
MOST_TOKENS = 5000
#: Items whose scores are computed at once.
ROWS = 2048


def symmetric_from(rows: list, names: list) -> np.ndarray:
    at = {x: i for i, x in enumerate(names)}
    out = np.zeros((len(names), len(names)))
    for a, b, s in rows:
        out[at[a], at[b]] = out[at[b], at[a]] = s
    return out


def top_eigen(s: np.ndarray, r: int) -> tuple[np.ndarray, np.ndarray]:
    """Largest r eigenpairs; each vector's largest entry is positive."""
    value, vector = np.linalg.eigh(s)
    order = np.argsort(value)[::-1][:r]
    vector = vector[:, order]
    sign = np.sign(vector[np.abs(vector).argmax(0), np.arange(vector.shape[1])])
    return value[order], vector * np.where(sign == 0, 1, sign)


def project(long: DataFrame, key: str, loading: dict, value: str = "value") -> DataFrame:
    """Scores: rows of a long table times a small loading table (broadcast), summed per item."""
    r = len(next(iter(loading.values())))
    table = long.sparkSession.createDataFrame([(k, [float(x) for x in v]) for k, v in loading.items()], f"{key} {dict(long.dtypes)[key]}, w array<double>")
    rows = long.join(F.broadcast(table), key)
    return rows.groupBy("item_id").agg(*[F.sum(F.col(value) * F.col("w")[d]).alias(f"c{d}") for d in range(r)]).select("item_id", F.array(*[f"c{d}" for d in range(r)]).alias("t"))


def bounded_gram(features: DataFrame) -> tuple[list, np.ndarray]:
    """Token Gram matrix on the driver, after a check that the vocabulary is small enough; hash features first where it isn't."""
    tokens = [r["token"] for r in features.select("token").distinct().orderBy("token").limit(MOST_TOKENS + 1).collect()]
    if len(tokens) > MOST_TOKENS:
        raise ValueError(f"over {MOST_TOKENS} tokens: use hashed features")
    return tokens, symmetric_from([tuple(r) for r in gram(features).collect()], tokens)


def lsi(features: DataFrame, r: int) -> DataFrame:
    """(item_id, t): truncated decomposition of the item-by-token matrix."""
    tokens, s = bounded_gram(features)
    _, v = top_eigen(s, r)
    return project(features, "token", dict(zip(tokens, v, strict=True)), "weight")


def sales_gram(series: DataFrame) -> DataFrame:
    """(a, b, s): sums of products of two periods' values over items, a <= b."""
    return gram(series.select("item_id", F.col("period").alias("token"), F.col("value").alias("weight")))


def pca(series: DataFrame, r: int) -> tuple[DataFrame, dict]:
    """Scores and loadings per period, from the period Gram matrix of (already centred) complete series."""
    rows = [tuple(x) for x in sales_gram(series).collect()]  # periods^2 / 2
    periods = sorted({x for a, b, _ in rows for x in (a, b)})
    _, v = top_eigen(symmetric_from(rows, periods), r)
    loading = dict(zip(periods, v, strict=True))
    return project(series, "period", loading), loading


def pca_deflate(y: np.ndarray, r: int) -> np.ndarray:
    """The sequential definition, on a small complete matrix: each direction has the largest variance left."""
    y, out = y.copy(), []
    for _ in range(r):
        _, v = top_eigen(y.T @ y, 1)
        t = y @ v[:, 0]
        out.append(t)
        y = y - np.outer(t, v[:, 0])
    return np.stack(out, 1)


def packed(series: DataFrame) -> DataFrame:
    """One row per item: its observed periods and values (a series has at most as many cells as the calendar)."""
    return series.groupBy("item_id").agg(F.sort_array(F.collect_list(F.struct("period", "value"))).alias("cells")).select("item_id", F.col("cells.period").alias("periods"), F.col("cells.value").alias("values"))


def _posterior(w: np.ndarray, mu: np.ndarray, var: float, y: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Means and covariances of the scores of the rows of y, in which NaN is a missing cell."""
    r = w.shape[1]
    products = (w[:, :, None] * w[:, None, :]).reshape(len(w), r * r)
    inverse = np.linalg.inv((~np.isnan(y) @ products).reshape(-1, r, r) + var * np.eye(r))
    return np.einsum("nij,nj->ni", inverse, np.nan_to_num(y - mu) @ w), var * inverse


def _cells(frame: pd.DataFrame, periods: np.ndarray) -> Iterator[np.ndarray]:
    """The packed rows as matrices of items x periods with NaN, of at most ROWS rows."""
    for low in range(0, len(frame), ROWS):
        own, values = frame.periods.to_numpy()[low : low + ROWS], frame["values"].to_numpy()[low : low + ROWS]
        y = np.full((len(own), len(periods)), np.nan)
        y[np.repeat(np.arange(len(own)), [len(p) for p in own]), np.searchsorted(periods, np.concatenate(own))] = np.concatenate(values)
        yield y


def gram_error(series: DataFrame, scores: DataFrame) -> DataFrame:
    """One row, error: share of the series' Gram matrix over items, in the Frobenius norm, that the scores' Gram matrix misses.

    Items never meet: |Y Y'|, <Y Y', T T'> and |T T'| are the norms of the period and score cross-products Y'Y, Y'T and T'T. series: complete, centred.
    """
    t = scores.select("item_id", F.posexplode("t").alias("dim", "x"))
    y = series.select("item_id", "period", "value")
    yy = y.alias("a").join(y.alias("b"), F.col("a.item_id") == F.col("b.item_id")).groupBy("a.period", F.col("b.period").alias("other")).agg(F.sum(F.col("a.value") * F.col("b.value")).alias("s"))
    yt = y.join(t, "item_id").groupBy("period", "dim").agg(F.sum(F.col("value") * F.col("x")).alias("s"))
    tt = t.alias("a").join(t.alias("b"), F.col("a.item_id") == F.col("b.item_id")).groupBy("a.dim", F.col("b.dim").alias("other")).agg(F.sum(F.col("a.x") * F.col("b.x")).alias("s"))
    norm = lambda rows, name: rows.agg(F.sum(F.col("s") * F.col("s")).alias(name))
    both = norm(yy, "a").crossJoin(F.broadcast(norm(yt, "b"))).crossJoin(F.broadcast(norm(tt, "c")))
    return both.select(F.try_divide(F.sqrt(F.greatest(F.col("a") - 2 * F.col("b") + F.col("c"), F.lit(0.0))), F.sqrt("a")).alias("error"))


def ppca(series: DataFrame, r: int, *, iters: int = 30, tol: float = 1e-4, seed: int = 3, period_mean: bool = False) -> tuple[DataFrame, dict]:
    """(item_id, t) scores and the model {periods, w, mu, var}. Each EM pass is one narrow stage over cached item rows that returns, per partition,
    moments of size periods x (r+1)(r+2); no data are shuffled. Scores are rotated to uncorrelated components with fixed signs."""
    spark = series.sparkSession
    rows = packed(series).persist()
    periods = [x[0] for x in rows.select(F.explode("periods").alias("period")).distinct().orderBy("period").collect()]  # fills the cache
    where = np.array(periods, np.int64)
    m = len(periods)
    rng = np.random.default_rng(seed)
    w, mu, var = rng.normal(0, 0.1, (m, r)), np.zeros(m), 1.0
    first = True
    for _ in range(iters):
        shared = spark.sparkContext.broadcast((w, mu, var, where))  # periods x r

        def expect(frames: Iterator[pd.DataFrame], shared=shared) -> Iterator[pd.DataFrame]:
            w, mu, var, where = shared.value
            m, r = w.shape
            zz, yz, yy, n, zd = np.zeros((m, r + 1, r + 1)), np.zeros((m, r + 1)), np.zeros(m), np.zeros(m), np.zeros((r, r))
            items = 0
            for frame in frames:
                for y in _cells(frame, where):
                    z, c = _posterior(w, mu, var, y)
                    e = np.concatenate((z, np.ones((len(z), 1))), 1)
                    second = e[:, :, None] * e[:, None, :]
                    second[:, :r, :r] += c
                    seen, known = (~np.isnan(y)).astype(float), np.nan_to_num(y)
                    zz += (seen.T @ second.reshape(len(y), -1)).reshape(m, r + 1, r + 1)
                    yz += known.T @ e
                    yy += (known * known).sum(0)
                    n += seen.sum(0)
                    zd += second[:, :r, :r].sum(0)
                    items += len(y)
            if items:
                cells = np.concatenate((zz.ravel(), yz.ravel(), yy, n, zd.ravel(), [items]))
                yield pd.DataFrame({"at": np.arange(len(cells), dtype=np.int32), "x": cells})

        # moments are added up by Spark, cell by cell; the driver reads one row for each cell of the sums
        parts = rows.mapInPandas(expect, "at int, x double").groupBy("at").agg(F.sum("x").alias("x")).toPandas()
        if not len(parts):
            break
        total = np.zeros(len(parts))
        total[parts["at"].to_numpy()] = parts["x"].to_numpy()
        cut = np.cumsum([m * (r + 1) ** 2, m * (r + 1), m, m, r * r])
        zz, yz, yy, n, zd, items = np.split(total, cut)
        zz, yz = zz.reshape(m, r + 1, r + 1), yz.reshape(m, r + 1)
        new_w, new_mu, left = np.zeros_like(w), np.zeros(m), 0.0
        for t in range(m):
            if period_mean:
                b = np.linalg.solve(zz[t] + 1e-9 * np.eye(r + 1), yz[t])
            else:
                b = np.append(np.linalg.solve(zz[t, :r, :r] + 1e-9 * np.eye(r), yz[t, :r]), 0.0)
            new_w[t], new_mu[t] = b[:r], b[r]
            left += yy[t] - 2 * b @ yz[t] + b @ zz[t] @ b
        new_var = max(left / max(1.0, n.sum()), 1e-9)
        done = not first and abs(new_var - var) < tol * var
        w, mu, var, first = new_w, new_mu, new_var, False
        spread = zd.reshape(r, r) / max(1.0, items[0])
        if done:
            break
    # orthogonal loadings
    root = np.linalg.cholesky(spread + 1e-12 * np.eye(r)) if not first else np.eye(r)
    u, s, vt = np.linalg.svd(w @ root, full_matrices=False)
    sign = np.sign(u[np.abs(u).argmax(0), np.arange(r)])
    turn = (vt * sign[:, None]) @ np.linalg.inv(root)
    model = {"periods": periods, "w": w, "mu": mu, "var": var, "turn": turn * s[:, None] if r else turn}
    shared = spark.sparkContext.broadcast((w, mu, var, where, model["turn"]))

    def score(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        w, mu, var, where, turn = shared.value
        for frame in frames:
            t = [x for y in _cells(frame, where) for x in (_posterior(w, mu, var, y)[0] @ turn.T).tolist()]
            yield pd.DataFrame({"item_id": frame.item_id, "t": t})

    return rows.mapInPandas(score, VECTOR_SCHEMA), model
