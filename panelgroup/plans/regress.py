"""Scores regressed on features: cross-products of all folds in one pass, models on the driver, predictions by a broadcast join."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import regression
from ..functions.factors import coefficients
from ..sources.scratch import checkpointed
from .embedding import MOST_TOKENS, project, symmetric_from


def folds(items: DataFrame, n: int = 10) -> DataFrame:
    """(item_id, fold) from the id's md5 number."""
    return items.select("item_id", (F.conv(F.substring(F.md5(F.col("item_id").cast("string")), 1, 8), 16, 10).cast("long") % n).cast("int").alias("fold"))


def crossproducts(features: DataFrame, scores: DataFrame, fold: DataFrame | None = None) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Per fold: (fold, a, b, s) token products, (fold, token, dim, s) token-score products, (fold, kind, name, s) sums and counts. Train sets are total less fold."""
    fold = fold if fold is not None else scores.select("item_id", F.lit(0).alias("fold"))
    cells = features.groupBy("item_id").agg(F.collect_list(F.struct("token", "weight")).alias("cells"))
    # a row per item, read three times below: an item's cells meet in its row instead of in joins of rows per token
    rows = checkpointed(scores.select("item_id", "t").join(fold, "item_id").join(cells, "item_id", "left"))
    x, y = rows.select("fold", "cells", "t", F.explode("cells").alias("a")), rows.select("fold", F.posexplode("t").alias("dim", "y"))
    pairs = x.select("fold", "a", F.explode(F.filter("cells", lambda c: c["token"] >= F.col("a.token"))).alias("b"))
    xtx = pairs.groupBy("fold", F.col("a.token").alias("a"), F.col("b.token").alias("b")).agg(F.sum(F.col("a.weight") * F.col("b.weight")).alias("s"))
    xty = x.select("fold", "a", F.posexplode("t").alias("dim", "y")).groupBy("fold", F.col("a.token").alias("token"), "dim").agg(F.sum(F.col("a.weight") * F.col("y")).alias("s"))
    sums = x.groupBy("fold", F.lit("x").alias("kind"), F.col("a.token").alias("name")).agg(F.sum("a.weight").alias("s"))
    sums = sums.unionByName(y.groupBy("fold", F.lit("y").alias("kind"), F.col("dim").cast("string").alias("name")).agg(F.sum("y").alias("s")))
    return xtx, xty, sums.unionByName(rows.groupBy("fold", F.lit("n").alias("kind"), F.lit("").alias("name")).agg(F.count(F.lit(1)).cast("double").alias("s")))


class Moments:
    """Fold moments on the driver: tokens^2 x folds numbers, tokens bounded."""

    def __init__(self, xtx: DataFrame, xty: DataFrame, sums: DataFrame):
        rows = sums.collect()
        self.tokens = sorted({r["name"] for r in rows if r["kind"] == "x"})
        if len(self.tokens) > MOST_TOKENS:
            raise ValueError(f"over {MOST_TOKENS} tokens: use hashed features")
        dims = len({r["name"] for r in rows if r["kind"] == "y"})
        self.folds = sorted({r["fold"] for r in rows})
        at = {t: i for i, t in enumerate(self.tokens)}
        size = len(self.tokens)
        self.s = {f: np.zeros((size, size)) for f in self.folds}
        self.c = {f: np.zeros((size, dims)) for f in self.folds}
        self.x = {f: np.zeros(size) for f in self.folds}
        self.y = {f: np.zeros(dims) for f in self.folds}
        self.n = {f: 0.0 for f in self.folds}
        # by columns: a Row object for each of tokens^2 x folds products takes ten times the memory
        for batch in xtx.toArrow().to_batches(max_chunksize=1 << 16):
            fold, value = batch["fold"].to_numpy(zero_copy_only=False), batch["s"].to_numpy(zero_copy_only=False)
            i, j = (np.array([at[t] for t in batch[c].to_pylist()], np.int64) for c in ("a", "b"))
            for f in np.unique(fold):
                own = fold == f
                self.s[f][i[own], j[own]] = self.s[f][j[own], i[own]] = value[own]
        for r in xty.collect():
            self.c[r["fold"]][at[r["token"]], r["dim"]] = r["s"]
        for r in rows:
            if r["kind"] == "x":
                self.x[r["fold"]][at[r["name"]]] = r["s"]
            elif r["kind"] == "y":
                self.y[r["fold"]][int(r["name"])] = r["s"]
            else:
                self.n[r["fold"]] = r["s"]

    def train(self, left_out: int | None = None) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """Centred S and C, means of x and y, over all folds but one."""
        used = [f for f in self.folds if f != left_out]
        n = sum(self.n[f] for f in used)
        mx, my = sum(self.x[f] for f in used) / n, sum(self.y[f] for f in used) / n
        return sum(self.s[f] for f in used) - n * np.outer(mx, mx), sum(self.c[f] for f in used) - n * np.outer(mx, my), mx, my


def fit(kind: str, moments: Moments, left_out: int | None = None, **options) -> tuple[dict, np.ndarray]:
    """(coefficients per token, intercept)."""
    s, c, mx, my = moments.train(left_out)
    b = coefficients(kind, s, c, **options)
    return dict(zip(moments.tokens, b, strict=True)), my - mx @ b


def predict(features: DataFrame, coefficient: dict, intercept: np.ndarray) -> DataFrame:
    """(item_id, t): unseen tokens count nothing."""
    out = project(features, "token", coefficient, "weight")
    return out.select("item_id", F.zip_with("t", F.array(*[F.lit(float(x)) for x in intercept]), lambda a, b: a + b).alias("t"))


def token_weights(coefficient: dict) -> dict[str, float]:
    """How much a token moves an item in score space."""
    return {t: float(np.linalg.norm(b)) for t, b in coefficient.items()}


def component_curve(moments: Moments, most: int, kinds: tuple[str, ...] = ("pls", "pcr")) -> list[tuple[str, int, float]]:
    """(kind, components, squared error per score over the held-out folds), from moments alone: error = tr(T'T) terms of the fold."""
    out = []
    for kind in kinds:
        total = np.zeros(most)
        for f in moments.folds:
            s, c, mx, my = moments.train(f)
            path = regression.pls(s, c, most) if kind == "pls" else [regression.pcr(s, c, k) for k in range(1, most + 1)]
            n, x, y = moments.n[f], moments.x[f], moments.y[f]
            for k in range(most):
                b = path[min(k, len(path) - 1)] if path else np.zeros_like(c)
                a = my - mx @ b
                # sum |y - a - b'x|^2 without the constant sum |y|^2
                total[k] += np.trace(b.T @ moments.s[f] @ b) - 2 * np.trace(b.T @ moments.c[f]) + n * a @ a - 2 * a @ y + 2 * a @ (b.T @ x)
        out += [(kind, k + 1, float(total[k])) for k in range(most)]
    return out


def best_components(curve: list[tuple[str, int, float]], kind: str) -> int:
    return min((e, k) for name, k, e in curve if name == kind)[1]


def choose_components(moments: Moments, most: int, kinds: tuple[str, ...] = ("pls", "pcr")) -> list[tuple[str, int, float, bool]]:
    """(kind, components, error, chosen): the number of components with the least held-out error of each kind."""
    curve = component_curve(moments, most, kinds)
    best = {kind: best_components(curve, kind) for kind in kinds}
    return [(kind, k, e, best[kind] == k) for kind, k, e in curve]


def symmetric_tokens(rows: list, tokens: list) -> np.ndarray:
    return symmetric_from(rows, tokens)
