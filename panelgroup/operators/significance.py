"""Significance of correlations: t-test by a broadcast table of critical values, permutation test for short overlaps."""

from __future__ import annotations

import hashlib
import itertools

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.student import critical_r
from .similarity import common_periods


def critical_table(alpha: float, longest: int) -> list[tuple[int, float]]:
    return [(s, round(critical_r(alpha, s), 9)) for s in range(3, longest + 1)]


def t_statistic(sim: DataFrame) -> DataFrame:
    """r sqrt((s-2)/(1-r^2)); null for |r| = 1 or s <= 2."""
    r = F.col("r")
    return sim.withColumn("t", F.when((F.col("overlap") > 2) & (F.round(F.abs(r), 12) < 1), r * F.sqrt((F.col("overlap") - 2) / (F.lit(1.0) - r * r))))


def t_test(sim: DataFrame, alpha: float = 0.1, longest: int = 512) -> DataFrame:
    """sig: 1 in the upper alpha tail, -1 in the lower, 0 between. One broadcast join of a row per overlap; longer overlaps use the last row's bound."""
    table = sim.sparkSession.createDataFrame(critical_table(alpha, longest), "s long, r_crit double")
    joined = sim.withColumn("s", F.least(F.col("overlap"), F.lit(longest))).join(F.broadcast(table), "s", "left")
    return joined.select("p", "q", "r", "overlap", F.when(F.col("r") >= F.col("r_crit"), 1).when(F.col("r") <= -F.col("r_crit"), -1).otherwise(0).alias("sig"))


def permutation(series: DataFrame, sim: DataFrame, alpha: float = 0.1, draws: int = 200, seed: int = 7, short: int = 12, block: str | None = None) -> DataFrame:
    """(p, q, overlap, p_upper, sig) of pairs with under `short` common periods; up to six all orders are enumerated. Seeds come from the pair."""
    pairs = sim.where(F.col("overlap") < short).select("p", "q")
    rows = common_periods(series, block).join(pairs, ["p", "q"])

    def run(key: tuple, own: pd.DataFrame) -> pd.DataFrame:
        x, y = own.sort_values("period")[["x", "y"]].to_numpy().T
        up, down = tails(x, y, draws, f"{seed}:{key[0]}:{key[1]}")
        return pd.DataFrame({"p": [key[0]], "q": [key[1]], "overlap": [len(x)], "p_upper": [up], "sig": [1 if up <= alpha else -1 if down <= alpha else 0]})

    return rows.groupBy("p", "q").applyInPandas(run, "p long, q long, overlap long, p_upper double, sig int")


def permutation_tiles(series: DataFrame, alpha: float = 0.1, draws: int = 200, seed: int = 7, short: int = 12, least: int = 3, tile: int = 128) -> DataFrame:
    """permutation() of all pairs with `least` to under `short` common periods, without a row per pair and period: a pair of item tiles is one group."""
    packed = series.groupBy("item_id").agg(F.sort_array(F.collect_list(F.struct("period", "value"))).alias("c")).select("item_id", F.col("c.period").alias("periods"), F.col("c.value").alias("values"))
    tiles = max(1, -(-packed.count() // tile))
    pair = F.transform(F.sequence(F.lit(0), F.lit(tiles - 1)), lambda t: F.struct(F.least("tile", t).alias("a"), F.greatest("tile", t).alias("b")))
    dealt = packed.withColumn("tile", F.pmod(F.xxhash64("item_id"), F.lit(tiles)).cast("int")).withColumn("pair", F.explode(pair)).select("pair.*", "tile", "item_id", "periods", "values")

    def run(key: tuple, group: pd.DataFrame) -> pd.DataFrame:
        at = np.unique(np.concatenate(group.periods.to_numpy()))
        dense = np.full((len(group), len(at)), np.nan)
        for row, periods, values in zip(dense, group.periods, group["values"], strict=True):
            row[np.searchsorted(at, periods)] = values
        ids, side = group.item_id.to_numpy(), group.tile.to_numpy()
        seen = ~np.isnan(dense)
        n = seen.astype(np.int64) @ seen.T
        apart = side[:, None] != side[None] if key[0] != key[1] else np.ones(n.shape, bool)
        out = []
        for i, j in zip(*np.nonzero((n >= least) & (n < short) & apart & (ids[:, None] < ids[None])), strict=True):
            both = seen[i] & seen[j]
            up, down = tails(dense[i, both], dense[j, both], draws, f"{seed}:{ids[i]}:{ids[j]}")
            out.append((ids[i], ids[j], n[i, j], up, 1 if up <= alpha else -1 if down <= alpha else 0))
        return pd.DataFrame(out, columns=["p", "q", "overlap", "p_upper", "sig"])

    return dealt.groupBy("a", "b").applyInPandas(run, "p long, q long, overlap long, p_upper double, sig int")


def tails(x: np.ndarray, y: np.ndarray, draws: int, seed: str) -> tuple[float, float]:
    if np.ptp(x) == 0 or np.ptp(y) == 0:
        return 1.0, 1.0
    zx, zy = x - x.mean(), y - y.mean()
    if len(x) <= 6:
        values = np.array([zx @ zy[list(o)] for o in itertools.permutations(range(len(x)))])
        return float((values >= zx @ zy - 1e-12).mean()), float((values <= zx @ zy + 1e-12).mean())
    rng = np.random.default_rng(int(hashlib.md5(seed.encode()).hexdigest()[:12], 16))
    values = np.array([zx @ rng.permutation(zy) for _ in range(draws)])
    return float((1 + (values >= zx @ zy - 1e-12).sum()) / (1 + draws)), float((1 + (values <= zx @ zy + 1e-12).sum()) / (1 + draws))
