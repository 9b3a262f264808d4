"""Forecasts per group: a seasonal index in SQL, a pooled vector autoregression and a dynamic linear model in grouped tasks."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..operators import similarity as si
from ..sources.scratch import checkpointed

FORECAST = "group_id long, item_id long, step int, yhat double"


def holdout(series: DataFrame, h: int) -> tuple[DataFrame, DataFrame, int]:
    """(train, actual (item_id, step, y), first held-out period): the last h periods of the calendar are held out."""
    last = series.agg(F.max("period")).first()[0]
    cut = (last if last is not None else 0) - h + 1
    return series.where(F.col("period") < cut), series.where(F.col("period") >= cut).select("item_id", (F.col("period") - cut + 1).cast("int").alias("step"), F.col("value").alias("y")), cut


def seasonal_index(train: DataFrame, membership: DataFrame, start: int, h: int, *, cycle: int = 12, last: int = 6) -> DataFrame:
    """(group_id, item_id, step, yhat): recent level of the item, without season, times the group's index of the slot, at least zero."""
    rows = membership.join(train, "item_id")
    mean = F.avg("value").over(Window.partitionBy("group_id", "item_id"))
    ratio = rows.withColumn("m", mean).withColumn("slot", F.col("period") % cycle)
    index = ratio.where("m > 0").groupBy("group_id", "slot").agg(F.avg(F.col("value") / F.col("m")).alias("idx"))
    recent = Window.partitionBy("group_id", "item_id").orderBy(F.desc("period"))
    level = ratio.join(index, ["group_id", "slot"], "left").withColumn("r", F.row_number().over(recent)).where(F.col("r") <= last)
    level = level.groupBy("group_id", "item_id").agg(F.avg(F.col("value") / F.when(F.col("idx") > 0.05, F.col("idx")).otherwise(1.0)).alias("level"))
    steps = level.sparkSession.range(1, h + 1).select(F.col("id").cast("int").alias("step"), ((F.lit(start) + F.col("id") - 1) % cycle).cast("int").alias("slot"))
    return level.crossJoin(F.broadcast(steps)).join(index, ["group_id", "slot"], "left").select("group_id", "item_id", "step", F.greatest(F.lit(0.0), F.col("level") * F.coalesce("idx", F.lit(1.0))).alias("yhat"))


def per_item(train: DataFrame, start: int, h: int, **options) -> DataFrame:
    """Each item by itself: what grouping replaces."""
    return seasonal_index(train, train.select("item_id", F.col("item_id").alias("group_id")).distinct(), start, h, **options)


def combine(forecast: DataFrame) -> DataFrame:
    """(item_id, step, yhat): mean over the groups of an item."""
    return forecast.groupBy("item_id", "step").agg(F.avg("yhat").alias("yhat"))


def modelled_items(membership: DataFrame, train: DataFrame, min_size: int, min_obs: int) -> DataFrame:
    """Memberships of groups with enough items and observations; the others can't be modelled and are dropped."""
    size = membership.join(train.groupBy("item_id").agg(F.count(F.lit(1)).alias("o")), "item_id", "left").groupBy("group_id").agg(F.count(F.lit(1)).alias("n"), F.sum(F.coalesce("o", F.lit(0))).alias("obs"))
    return membership.join(size.where((F.col("n") >= min_size) & (F.col("obs") >= min_obs)).select("group_id"), "group_id", "left_semi").select("item_id", "group_id")


def _panel(rows: pd.DataFrame, start: int, cycle: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """items, values (items, periods up to start) with NaN, item means, index per slot."""
    items = np.unique(rows.item_id)
    low = int(rows.period.min())
    y = np.full((len(items), start - low), np.nan)
    y[np.searchsorted(items, rows.item_id), rows.period - low] = rows.value
    mean = np.nanmean(y, 1)
    slot = (np.arange(low, start)) % cycle
    with np.errstate(invalid="ignore", divide="ignore"):
        ratio = y / np.where(mean > 0, mean, np.nan)[:, None]
    index = np.array([np.nanmean(ratio[:, slot == s]) if np.isfinite(ratio[:, slot == s]).any() else 1.0 for s in range(cycle)])
    return items, y, mean, index


def var1(rows: pd.DataFrame, start: int, h: int, cycle: int = 12, alpha: float = 10.0) -> tuple[np.ndarray, np.ndarray]:
    """Ridge regression of the group's vector of deviations from the seasonal mean on the one before; missing cells deviate by nothing.

    The matrix of items x items is never made: T X' (X X' + c I)^-1 = T (X' X + c I)^-1 X', of which the inverse has the periods' size.
    """
    items, y, mean, index = _panel(rows, start, cycle)
    low = start - y.shape[1]
    e = y
    e -= mean[:, None] * index[(np.arange(low, start)) % cycle][None]
    e[np.isnan(e)] = 0.0
    x, t = e[:, :-1], e[:, 1:]
    inner = x.T @ x
    inverse = np.linalg.inv(inner + alpha * max(1.0, np.trace(inner) / max(1, len(x))) * np.eye(len(inner))) if len(inner) else inner
    now, out = e[:, -1], []
    for s in range(h):
        now = t @ (inverse @ (x.T @ now))
        out.append(np.maximum(0.0, mean * index[(start + s) % cycle] + now))
    return items, np.stack(out, 1)


def dlm(rows: pd.DataFrame, start: int, h: int, cycle: int = 12) -> tuple[np.ndarray, np.ndarray]:
    """Each item a random-walk level times the group's season; the Kalman update skips missing cells; the ratio of variances is the likeliest of a small grid."""
    items, y, mean, index = _panel(rows, start, cycle)
    low = start - y.shape[1]
    season = np.maximum(0.05, index)[(np.arange(low, start)) % cycle]
    z = y / season[None]
    scale = np.maximum(np.nanvar(z, axis=1), 1e-6)
    best = None
    for q in (0.001, 0.01, 0.05, 0.2):
        level, p, fit = mean.copy(), scale.copy(), 0.0
        for t in range(z.shape[1]):
            p = p + q * scale
            seen = ~np.isnan(z[:, t])
            f = p + scale
            err = np.where(seen, z[:, t] - level, 0.0)
            fit -= float((np.log(f[seen]) + err[seen] ** 2 / f[seen]).sum()) / 2
            gain = np.where(seen, p / f, 0.0)
            level, p = level + gain * err, p * (1 - gain)
        if best is None or fit > best[0]:
            best = (fit, level)
    return items, np.stack([np.maximum(0.0, best[1] * max(0.05, index[(start + s) % cycle])) for s in range(h)], 1)


def grouped(train: DataFrame, membership: DataFrame, start: int, h: int, model: str = "var") -> DataFrame:
    """One task per group (groups have at most `high` items)."""
    fit = {"var": var1, "dlm": dlm}[model]

    def run(key: tuple, rows: pd.DataFrame) -> pd.DataFrame:
        items, yhat = fit(rows, start, h)
        n = len(items)
        return pd.DataFrame({"group_id": np.repeat(int(key[0]), n * h), "item_id": np.repeat(items, h), "step": np.tile(np.arange(1, h + 1), n), "yhat": yhat.ravel()})

    return membership.join(train, "item_id").select(F.col("group_id").cast("long").alias("group_id"), "item_id", "period", "value").groupBy("group_id").applyInPandas(run, FORECAST)


def _group_chunks(train: DataFrame, membership: DataFrame) -> DataFrame:
    """(group_id, head, periods, cells): the series of some thousand items of one group in a row, in the shared folder."""
    rows = membership.join(train, "item_id").select(F.col("group_id").cast("long").alias("group_id"), "item_id", "period", "value")
    items = si.packed(rows, "group_id")
    parts = F.broadcast(items.groupBy("block").agg(F.ceil(F.count(F.lit(1)) / si.TILE).cast("int").alias("tiles")))  # a row per group
    dealt = items.join(parts, "block").withColumn("tile", F.pmod(F.xxhash64("item_id"), F.col("tiles")).cast("int")).repartition(si.TASKS, "block", "tile").sortWithinPartitions("block", "tile")
    return checkpointed(dealt.mapInArrow(si._chunks, si.CHUNK).select(F.col("block").cast("long").alias("group_id"), "head", "periods", "cells"))


def _chunk_panel(row: dict, start: int, cycle: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, int]:
    """Items of a chunk, values (items, periods from the first one to start) with NaN, item means, first period."""
    own = si.unpacked(row["head"], row["periods"], row["cells"])
    low = row["low"] if "low" in row else min(int(p[0]) for p in own.periods)
    y = si._dense(own, np.arange(low, start))
    return own.item_id.to_numpy(), y, np.nanmean(y, 1), low


def _each(make, schema: str):
    """make(row) -> columns, for rows in Arrow batches."""
    kinds = {"long": pa.int64(), "int": pa.int32(), "double": pa.float64(), "array<double>": pa.list_(pa.float64())}
    names, types = zip(*[c.split() for c in schema.split(", ")], strict=True)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i in range(batch.num_rows):
                out = make({c: batch[c][i].as_py() for c in batch.schema.names})
                yield pa.RecordBatch.from_arrays([pa.array(x, kinds[t]) for x, t in zip(out, types, strict=True)], names=names)

    return run


def var_passes(train: DataFrame, membership: DataFrame, start: int, h: int, cycle: int = 12, alpha: float = 10.0) -> DataFrame:
    """var1() of every group, of any size: an index and a matrix of periods x periods are summed up over chunks of a group's items, the regression is solved
    from them, and each chunk is forecast by itself. FORECAST"""
    chunks = _group_chunks(train, membership)

    def ratios(row: dict) -> tuple:
        _, y, mean, low = _chunk_panel(row, start, cycle)
        with np.errstate(invalid="ignore", divide="ignore"):
            ratio = y / np.where(mean > 0, mean, np.nan)[:, None]
        slot, seen = np.arange(low, start) % cycle, ~np.isnan(ratio)
        total, count = (np.bincount(slot, x, cycle) for x in (np.nansum(ratio, 0), seen.sum(0)))
        return [row["group_id"]], [low], [len(y)], [total.tolist()], [count.tolist()]

    schema = "group_id long, low int, n long, total array<double>, count array<double>"
    slots = chunks.mapInArrow(_each(ratios, schema), schema).groupBy("group_id").agg(F.min("low").alias("low"), F.sum("n").alias("n"), *[F.sum(F.col(c)[s]).alias(f"{c}{s}") for c in ("total", "count") for s in range(cycle)])
    index = F.array(*[F.when(F.col(f"count{s}") > 0, F.col(f"total{s}") / F.col(f"count{s}")).otherwise(1.0) for s in range(cycle)])
    groups = checkpointed(slots.select("group_id", "low", "n", index.alias("index")))  # a row per group

    def deviations(row: dict) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        items, y, mean, low = _chunk_panel(row, start, cycle)
        return items, mean, np.nan_to_num(y - mean[:, None] * np.array(row["index"])[np.arange(low, start) % cycle][None])

    def gram(row: dict) -> tuple:
        e = deviations(row)[2]
        return [row["group_id"]], [(e.T @ e).ravel().tolist()]

    def solve(own: pd.DataFrame) -> pd.DataFrame:
        total = np.sum(own.gram.to_list(), 0)
        m = int(round(len(total) ** 0.5))
        e = total.reshape(m, m)
        inner, cross, after, out = e[:-1, :-1], e[:-1, 1:], e[:-1, -1], []
        inverse = np.linalg.inv(inner + alpha * max(1.0, np.trace(inner) / max(1, own.n.iloc[0])) * np.eye(m - 1)) if m > 1 else inner
        for _ in range(h):
            out.append(inverse @ after)
            after = cross @ out[-1]
        return pd.DataFrame({"group_id": own.group_id.iloc[:1], "low": own.low.iloc[:1], "index": own["index"].iloc[:1], "steps": [np.concatenate(out)]})

    def forecast(row: dict) -> tuple:
        items, mean, e = deviations(row)
        now = e[:, 1:] @ np.array(row["steps"]).reshape(h, -1).T
        yhat = np.maximum(0.0, mean[:, None] * np.array(row["index"])[(start + np.arange(h)) % cycle][None] + now)
        n = len(items)
        return np.repeat(row["group_id"], n * h), np.repeat(items, h), np.tile(np.arange(1, h + 1, dtype=np.int32), n), yhat.ravel()

    grams = chunks.join(F.broadcast(groups), "group_id").mapInArrow(_each(gram, "group_id long, gram array<double>"), "group_id long, gram array<double>")
    solved = grams.join(F.broadcast(groups), "group_id").groupBy("group_id").applyInPandas(solve, "group_id long, low int, index array<double>, steps array<double>")
    return chunks.join(F.broadcast(solved), "group_id").mapInArrow(_each(forecast, FORECAST), FORECAST)


def run(train: DataFrame, membership: DataFrame, start: int, h: int, model: str = "seasonal") -> DataFrame:
    """(item_id, step, yhat) by the named model, means over an item's groups."""
    if model == "var":
        return combine(var_passes(train, membership, start, h))
    return combine(seasonal_index(train, membership, start, h) if model == "seasonal" else grouped(train, membership, start, h, model))
