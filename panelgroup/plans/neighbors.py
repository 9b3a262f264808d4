"""Neighbour search, exact and by locality-sensitive hashing, placement of new items, and the missing-tolerant regression of one block."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

def nearest(scores: DataFrame, k: int, *, tile: int = 8192, buckets: tuple[float, int, int] | None = None) -> DataFrame:
    """(item_id, rank, other_id, d): the k nearest of every item among all others, ties by id; the exact search, tile by tile.

    Items are dealt into tiles by hash; each pair of tiles is one group, which finds candidates by a matrix product and measures those again from the
    differences, so equal vectors are at distance zero. Only the k best of each side leave a group. With buckets (width, tables, seed), pairs count
    only if one of the random projections puts both into one bucket.
    """
    rows = scores.select("item_id", F.col("t").cast("array<double>").alias("t")).where("t is not null")
    tiles = max(1, -(-rows.count() // tile))
    own = F.pmod(F.xxhash64("item_id"), F.lit(tiles)).cast("int")
    pair = F.transform(F.sequence(F.lit(0), F.lit(tiles - 1)), lambda t: F.struct(F.least("tile", t).alias("a"), F.greatest("tile", t).alias("b")))
    dealt = rows.withColumn("tile", own).select("item_id", "t", "tile", F.explode(pair).alias("pair")).select("pair.*", "tile", "item_id", "t")

    def run(key: tuple, group: pd.DataFrame) -> pd.DataFrame:
        a, b = key
        side = [group[group.tile == t] for t in ((a,) if a == b else (a, b))]
        sides = [(s.item_id.to_numpy(), np.stack(s.t.to_numpy())) for s in side if len(s)]
        found = []
        if len(sides) == len(side):
            found = [best_of(*sides[0], *sides[-1], k, buckets)] + ([best_of(*sides[1], *sides[0], k, buckets)] if a != b else [])
        return pd.concat(found) if found else pd.DataFrame({"item_id": np.zeros(0, np.int64), "other_id": np.zeros(0, np.int64), "d": np.zeros(0)})

    best = dealt.groupBy("a", "b").applyInPandas(run, "item_id long, other_id long, d double")
    w = Window.partitionBy("item_id").orderBy(F.round("d", 9), "other_id")
    return best.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k).select("item_id", "rank", "other_id", "d")


def best_of(ids: np.ndarray, x: np.ndarray, others: np.ndarray, y: np.ndarray, k: int, buckets: tuple[float, int, int] | None = None, most: int = 1 << 21) -> pd.DataFrame:
    """(item_id, other_id, d): for each row of x its k nearest rows of y by (distance rounded to nine digits, id); `most` bounds the cells held at once."""
    xx, yy = (x * x).sum(1), (y * y).sum(1)
    hx, hy = (bucket_numbers(z, *buckets) for z in (x, y)) if buckets else (None, None)
    out = []
    step = max(1, most // len(y))
    for at in range(0, len(x), step):
        i = slice(at, at + step)
        d2 = xx[i, None] + yy[None] - 2 * x[i] @ y.T
        d2[ids[i, None] == others[None]] = np.inf
        if buckets:
            shared = np.zeros(d2.shape, bool)
            for t in range(hx.shape[1]):
                shared |= hx[i, None, t] == hy[None, :, t]
            d2[~shared] = np.inf
        bound = np.partition(d2, min(k, len(y)) - 1, axis=1)[:, min(k, len(y)) - 1]
        bound = np.maximum(bound, 0)
        slack = 1e-8 * np.sqrt(np.where(np.isfinite(bound), bound, 0.0)) + 1e-12 * (1 + xx[i] + yy.max())
        r, c = np.nonzero((d2 <= (bound + slack)[:, None]) & np.isfinite(d2))
        d = np.empty(len(r))
        for start in range(0, len(r), 1 << 16):
            part = slice(start, start + (1 << 16))
            d[part] = np.sqrt(((x[at + r[part]] - y[c[part]]) ** 2).sum(1))
        order = np.lexsort((others[c], np.round(d, 9), r))
        r, c, d = r[order], c[order], d[order]
        place = np.arange(len(r)) - np.searchsorted(r, r)
        keep = place < k
        out.append(pd.DataFrame({"item_id": ids[at + r[keep]], "other_id": others[c[keep]], "d": d[keep]}))
    return pd.concat(out)


def bucket_numbers(x: np.ndarray, width: float, tables: int, seed: int) -> np.ndarray:
    """(rows, tables): bucket of each row's projection on each of the random unit vectors."""
    axes = np.random.default_rng(seed).normal(size=(x.shape[1], tables))
    return np.floor(x @ (axes / np.linalg.norm(axes, axis=0)) / width).astype(np.int32)


def lsh_neighbors(scores: DataFrame, k: int, *, width: float = 1.5, tables: int = 12, seed: int = 5) -> DataFrame:
    """(item_id, rank, other_id, d) among items that share a bucket in one of the tables. Buckets as wide as the space leave all pairs, so pairs are
    met in tiles and not joined by bucket, which would make each pair once per table."""
    return nearest(scores, k, buckets=(width, tables, seed))


def recall(found: DataFrame, exact: DataFrame) -> DataFrame:
    """Share of the exact neighbours that were found."""
    hit = exact.select("item_id", "other_id").join(found.select("item_id", "other_id"), ["item_id", "other_id"], "left_semi").agg(F.count(F.lit(1)).alias("hit"))
    return exact.agg(F.count(F.lit(1)).alias("n")).crossJoin(hit).select((F.col("hit") / F.col("n")).alias("recall"), "n")


def place_new_items(new: DataFrame, known: DataFrame, membership: DataFrame) -> DataFrame:
    """(item_id, group_id): each new item goes to the group with the nearest mean score vector; group means (groups x dims) are broadcast."""
    long = known.select("item_id", F.posexplode("t").alias("dim", "x")).join(membership, "item_id")
    centre = long.groupBy("group_id", "dim").agg(F.avg("x").alias("c")).groupBy("group_id").agg(F.sort_array(F.collect_list(F.struct("dim", "c"))).alias("cs")).select("group_id", F.col("cs.c").alias("c"))
    d2 = F.aggregate(F.zip_with("t", "c", lambda x, y: (x - y) * (x - y)), F.lit(0.0), lambda s, x: s + x)
    return new.crossJoin(F.broadcast(centre)).groupBy("item_id").agg(F.min_by("group_id", F.struct(F.round(d2, 9), "group_id")).alias("group_id"))


class _Rows:
    """A batch of items for pls_missing_block(): cells of sales and of features by item, and what a fit so far says of them."""

    def __init__(self, own: pd.DataFrame, mean: np.ndarray, done: list[tuple]):
        self.n = len(own)
        flat = lambda c, kind: np.concatenate([np.zeros(0, kind), *own[c]]).astype(kind)
        self.row, self.period = np.repeat(np.arange(self.n), own.periods.str.len()), flat("periods", np.int64)
        self.at, self.token, self.weight = np.repeat(np.arange(self.n), own.tokens.str.len()), flat("tokens", np.int64), flat("weights", float)
        self.left, self.gone = flat("values", float) - mean[self.period], [np.ones(self.n)]
        for direction, shares, q in done:
            z = self.score(direction, shares)
            self.left -= z[self.row] * q[self.period]
            self.gone.append(z)

    def score(self, w: np.ndarray, shares: np.ndarray) -> np.ndarray:
        return np.bincount(self.at, self.weight * w[self.token], self.n) - sum(s * z for s, z in zip(shares, self.gone, strict=False))

    def answer(self, q: np.ndarray) -> np.ndarray:
        """Each item's regression of what is left on q, over its own cells."""
        return np.bincount(self.row, self.left * q[self.period], self.n) / np.maximum(np.bincount(self.row, q[self.period] ** 2, self.n), 1e-12)

    def products(self, u: np.ndarray, tokens: int) -> list[np.ndarray]:
        return [np.bincount(self.token, self.weight * u[self.at], tokens), np.array([z @ u for z in self.gone])]


def pls_missing_block(series: DataFrame, features: DataFrame, components: int = 3, sweeps: int = 50) -> DataFrame:
    """(item_id, period, fitted): sales regressed on features in spite of missing cells, as functions.regression.pls_missing() does.

    Items stay dealt out: an item's scores follow from its features and from vectors of tokens and of periods, which are all that the driver holds;
    a sweep is two passes over the items, each of which returns such vectors, a row per task.
    """
    from ..sources.scratch import checkpointed
    from .embedding import MOST_TOKENS

    series = series.where("value is not null and not isnan(value)")
    periods = [r["period"] for r in series.select("period").distinct().orderBy("period").collect()]
    used = features.join(series.select("item_id").distinct(), "item_id", "left_semi")
    tokens = [r["token"] for r in used.select("token").distinct().orderBy("token").limit(MOST_TOKENS + 1).collect()]
    if len(tokens) > MOST_TOKENS:
        raise ValueError(f"over {MOST_TOKENS} tokens: use hashed features")
    spark = series.sparkSession
    number = F.broadcast(spark.createDataFrame([(x, i) for i, x in enumerate(tokens)], "token string, number int"))
    place = F.broadcast(spark.createDataFrame([(x, i) for i, x in enumerate(periods)], "period int, place int"))
    x = used.join(number, "token").groupBy("item_id").agg(F.collect_list(F.struct("number", "weight")).alias("x"))
    y = series.join(place, "period").groupBy("item_id").agg(F.collect_list(F.struct("place", "value")).alias("y"))
    none = lambda c, kind: F.coalesce(c, F.array().cast(f"array<{kind}>"))
    rows = checkpointed(y.join(x, "item_id", "left").select("item_id", F.col("y.place").alias("periods"), F.col("y.value").alias("values"), none(F.col("x.number"), "int").alias("tokens"), none(F.col("x.weight"), "double").alias("weights")))
    m, k = len(periods), len(tokens)
    mean, done = np.zeros(m), []

    def summed(measure) -> list[np.ndarray]:
        """What measure() gives for batches of items, added up."""
        state = (mean, list(done))

        def run(batches):
            total = None
            for own in batches:
                if len(own):
                    part = [np.asarray(v, float) for v in measure(_Rows(own, *state))]
                    total = part if total is None else [a + b for a, b in zip(total, part, strict=True)]
            if total is not None:
                yield pd.DataFrame({"sums": [[v.ravel() for v in total]]})

        parts = rows.mapInPandas(run, "sums array<array<double>>").collect()  # a row per task: tokens and periods
        return [np.sum([np.array(r["sums"][i]) for r in parts], 0) for i in range(len(parts[0]["sums"]))] if parts else []

    start = summed(lambda b: [np.bincount(b.period, b.left, m), np.bincount(b.period, minlength=m), b.products(np.ones(b.n), k)[0], [b.n]])
    if start:
        mean = start[0] / np.maximum(1, start[1])
        loads = [start[2] / start[3][0]]
        for _ in range(components):
            spread = summed(lambda b: [np.bincount(b.period, b.left**2, m)])[0]
            first, q, before = int(spread.argmax()), None, None
            w = shares = None
            for sweep in range(sweeps + 1):

                def answers(b, q=q, before=before, first=first, sweep=sweep):
                    column = lambda: np.bincount(b.row, b.left * (b.period == first), b.n)
                    u = column() if q is None else b.answer(q)
                    old = column() if before is None else b.answer(before)
                    return [*b.products(u, k), [((u - old) ** 2).sum(), (u * u).sum()]]

                xu, zu, (moved, size) = summed(answers)
                if sweep == sweeps or (sweep and np.sqrt(moved) < 1e-9 * np.sqrt(size)):
                    break
                new = xu - sum(p * s for p, s in zip(loads, zu, strict=True))
                norm = np.linalg.norm(new)
                if norm < 1e-12:
                    w = None
                    break
                w = new / norm
                shares = np.array([p @ w for p in loads])

                def effects(b, w=w, shares=shares):
                    z = b.score(w, shares)[b.row]
                    return [np.bincount(b.period, b.left * z, m), np.bincount(b.period, z * z, m)]

                above, below = summed(effects)
                before, q = q, above / np.maximum(below, 1e-12)
            if w is None:
                break

            def loading(b, w=w, shares=shares):
                z = b.score(w, shares)
                return [*b.products(z, k), [z @ z]]

            xz, zz, own = summed(loading)
            loads.append((xz - sum(p * s for p, s in zip(loads, zz, strict=True))) / own[0])
            done.append((w, shares, q))
    fitted, found = mean, list(done)

    def fit(batches):
        for own in batches:
            if not len(own):
                continue
            b = _Rows(own, fitted, found)
            value = np.tile(fitted, (b.n, 1)) + sum(np.outer(z, q) for z, (_, _, q) in zip(b.gone[1:], found, strict=True))
            yield pd.DataFrame({"item_id": np.repeat(own.item_id.to_numpy(), m), "period": np.tile(np.array(periods, np.int32), b.n), "fitted": value.ravel()})

    return rows.mapInPandas(fit, "item_id long, period int, fitted double")
