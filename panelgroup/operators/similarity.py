"""Similarities and distances between series, pairwise on common periods; pairs p < q of one block only.

The declarative form is an equi self-join on (block, period) with a triangular residual. For large blocks, pair_blocks computes the same sums as
masked matrix products, tile by tile, in Arrow batches: items move compressed, once per tile row instead of once per pair and period. What sums pairs up
(group_sums, group_costs, shift_sums) does so inside a pair of tiles, so that no pair is a row of a shuffle.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..sources.scratch import checkpointed
from .series import mid_ranks


def correlation(x: str, y: str) -> F.Column:
    """Pearson's r as an aggregate; null where a side is constant (the built-in one divides by zero there)."""
    return F.try_divide(F.covar_pop(x, y), F.stddev_pop(x) * F.stddev_pop(y))


def _blocked(series: DataFrame, block: str | None) -> DataFrame:
    return series.select(*([F.col(block).alias("block")] if block else [F.lit(0).alias("block")]), "item_id", "period", "value")


def common_periods(series: DataFrame, block: str | None = None) -> DataFrame:
    """(p, q, period, x, y) for p < q."""
    s = _blocked(series, block)
    a, b = s.alias("a"), s.alias("b")
    return a.join(b, (F.col("a.block") == F.col("b.block")) & (F.col("a.period") == F.col("b.period")) & (F.col("a.item_id") < F.col("b.item_id"))).select(F.col("a.item_id").alias("p"), F.col("b.item_id").alias("q"), F.col("a.period").alias("period"), F.col("a.value").alias("x"), F.col("b.value").alias("y"))


def pearson(series: DataFrame, block: str | None = None, min_overlap: int = 3) -> DataFrame:
    """(p, q, r, overlap); r is null where a series is constant on the common periods."""
    return common_periods(series, block).groupBy("p", "q").agg(correlation("x", "y").alias("r"), F.count(F.lit(1)).alias("overlap"), F.min("x").alias("x0"), F.max("x").alias("x1"), F.min("y").alias("y0"), F.max("y").alias("y1")).where(F.col("overlap") >= min_overlap).select("p", "q", F.when((F.col("x0") < F.col("x1")) & (F.col("y0") < F.col("y1")), F.col("r")).alias("r"), "overlap")


def spearman(series: DataFrame, block: str | None = None, min_overlap: int = 3, scope: str = "series") -> DataFrame:
    """Pearson of ranks: over each whole series (scope 'series'), or over the pair's common periods ('pair')."""
    if scope == "series":
        return pearson(ranked(series, block), block, min_overlap)
    rows = common_periods(series, block)
    pair = ["p", "q"]
    rank = lambda c: F.rank().over(Window.partitionBy(*pair).orderBy(c)) + (F.count(F.lit(1)).over(Window.partitionBy(*pair, c)) - 1) / 2
    ranks = rows.select(*pair, rank("x").alias("x"), rank("y").alias("y"))
    return ranks.groupBy(*pair).agg(correlation("x", "y").alias("r"), F.count(F.lit(1)).alias("overlap"), F.max("x").alias("x1"), F.min("x").alias("x0"), F.max("y").alias("y1"), F.min("y").alias("y0")).where(F.col("overlap") >= min_overlap).select("p", "q", F.when((F.col("x0") < F.col("x1")) & (F.col("y0") < F.col("y1")), F.col("r")).alias("r"), "overlap")


#: Items of a tile, and of the strips in which a pair of tiles is measured: a strip's matrices have 8 MB each.
TILE, STRIP = 4096, 256
#: Pairs of tiles are dealt over so many tasks at least; small blocks are cut into up to FEW tiles, so that their work is dealt too.
TASKS, FEW = 200, 8


def packed(series: DataFrame, block: str | None = None) -> DataFrame:
    """(block, item_id, periods, values): a row per item, written to the shared folder, so that passes over the items don't build the series again; a
    packed series stays as it is."""
    if "periods" in series.columns:
        return series
    keys = [F.col(block).cast("string").alias("block")] if block else []
    cells = series.groupBy(*keys, "item_id").agg(F.sort_array(F.collect_list(F.struct("period", "value"))).alias("cells"))
    return checkpointed(cells.select(F.col("block") if block else F.lit("0").alias("block"), "item_id", F.col("cells.period").alias("periods"), F.col("cells.value").alias("values")))


def _squeezed(x: np.ndarray) -> bytes:
    """The numbers' first bytes, then their second ones and so on, compressed: small whole numbers and repeated calendars take little."""
    return pa.compress(np.ascontiguousarray(x.view(np.uint8).reshape(-1, x.itemsize).T), codec="zstd", asbytes=True)


def restored(data: bytes, n: int, kind: type) -> np.ndarray:
    size = np.dtype(kind).itemsize
    flat = np.frombuffer(pa.decompress(data, n * size, codec="zstd"), np.uint8)
    return np.ascontiguousarray(flat.reshape(size, n).T).view(kind).reshape(n)


CHUNK = "block string, tile int, tiles int, head binary, periods binary, cells binary"


def _chunks(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The items of each batch and tile as one row (CHUNK)."""
    for batch in batches:
        for (block, tile), own in batch.to_pandas().groupby(["block", "tile"], sort=False):
            periods, cells = np.concatenate(own.periods.to_numpy()).astype(np.int32), np.concatenate(own["values"].to_numpy()).astype(np.float64)
            head = pa.table(batch.filter(pa.array(np.isin(np.arange(batch.num_rows), own.index)))).drop_columns(["block", "tile", "tiles", "periods", "values"]).append_column("n", pa.array(own.periods.map(len), pa.int32()))
            sink = pa.BufferOutputStream()
            with pa.ipc.new_stream(sink, head.schema, options=pa.ipc.IpcWriteOptions(compression="zstd")) as out:
                out.write_table(head)
            one = {"block": block, "tile": tile, "tiles": own.tiles.iloc[0], "head": sink.getvalue().to_pybytes(), "periods": _squeezed(periods), "cells": _squeezed(cells)}
            yield pa.RecordBatch.from_pylist([one], CHUNK_SCHEMA)


CHUNK_SCHEMA = pa.schema([("block", pa.string()), ("tile", pa.int32()), ("tiles", pa.int32()), ("head", pa.binary()), ("periods", pa.binary()), ("cells", pa.binary())])


def unpacked(head: bytes, periods: bytes, cells: bytes) -> pd.DataFrame:
    """The items of a chunk: their columns, periods and values."""
    rows = pa.ipc.open_stream(head).read_all().to_pandas()
    ends = np.cumsum(rows.pop("n").to_numpy())
    total = int(ends[-1])
    for name, own in (("periods", restored(periods, total, np.int32)), ("values", restored(cells, total, np.float64))):
        rows[name] = pd.Series(np.split(own, ends[:-1]), dtype=object)
    return rows


def compressed(rows: DataFrame) -> DataFrame:
    """Rows (block, item_id, periods, values, ...) as chunks of one block (CHUNK)."""
    return rows.withColumn("tile", F.lit(0)).withColumn("tiles", F.lit(1)).mapInArrow(_chunks, CHUNK)


def _tiled(series: DataFrame, tile: int, block: str | None, extra: DataFrame | None = None) -> DataFrame:
    """The series, with the further columns of extra (item_id, ...), as chunks of items of one tile."""
    items = packed(series, block)
    tiles = items.groupBy("block").agg(F.greatest(F.ceil(F.count(F.lit(1)) / tile), F.least(F.lit(FEW), F.ceil(F.count(F.lit(1)) / STRIP))).cast("int").alias("tiles"))
    rows = items.join(extra, "item_id", "left") if extra is not None else items
    return rows.join(F.broadcast(tiles), "block").withColumn("tile", F.pmod(F.xxhash64("item_id"), F.col("tiles")).cast("int")).mapInArrow(_chunks, CHUNK)  # a row per block


def _tile_pairs(series: DataFrame, tile: int, block: str | None, extra: DataFrame | None = None) -> DataFrame:
    """(block, a, b, tile, head, periods, cells): each chunk with every tile of its block, for the pairs of tiles a <= b."""
    pairs = F.transform(F.sequence(F.lit(0), F.col("tiles") - 1), lambda t: F.struct(F.least("tile", t).alias("a"), F.greatest("tile", t).alias("b")))
    dealt = _tiled(series, tile, block, extra).select("block", F.explode(pairs).alias("pair"), "tile", "head", "periods", "cells")
    return dealt.select("block", "pair.*", "tile", "head", "periods", "cells").repartition(TASKS, "block", "a", "b")


def _tile_rows(chunks: pd.DataFrame) -> pd.DataFrame:
    """(a, b, tile, item_id, periods, values, ...): the items of one pair of tiles."""
    own = [unpacked(c.head, c.periods, c.cells).assign(block=c.block, a=c.a, b=c.b, tile=c.tile) for c in chunks.itertuples(index=False)]
    return pd.concat(own, ignore_index=True)


def _tile_correlation(rows: pd.DataFrame, kind: str) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Items of tile a and of tile b, their correlations and common periods (rows of one pair of tiles)."""
    a, b = rows.a.iloc[0], rows.b.iloc[0]
    side = {t: rows[rows.tile == t].sort_values("item_id") for t in {a, b}}
    periods = np.unique(np.concatenate(rows.periods.to_numpy()))
    dense = {t: rank_rows(_dense(own, periods)) if kind == "spearman" else _dense(own, periods) for t, own in side.items()}
    r, n = masked_correlation(dense[a], dense[b])
    return side[a].item_id.to_numpy(), side[b].item_id.to_numpy(), r, n


#: Items that lack the same periods, of which a side of a pair of tiles has so many, are a class: its pairs with a class need no masks.
CLASS = 64


class _Side:
    """The items of one tile, classes first: rows, their matrix for each version, and where classes (first, end, which cells are there) and the rest are."""

    def __init__(self, own: pd.DataFrame, periods: np.ndarray, versions: Callable | None):
        own = own.sort_values("item_id").reset_index(drop=True)
        dense = _dense(own, periods)
        made = [dense] if versions is None else versions(own.item_id.to_numpy(), periods, dense)
        seen = np.concatenate([~np.isnan(v) for v in made], 1)
        _, first, kind, size = np.unique(np.packbits(seen, 1), axis=0, return_index=True, return_inverse=True, return_counts=True)
        kind, size = kind.reshape(-1), np.where(size < CLASS, 0, size)
        order = np.lexsort((kind, -size[kind]))
        self.rows, self.made, self.segments, at = own.iloc[order].reset_index(drop=True), [v[order] for v in made], [], 0
        for k in np.lexsort((np.arange(len(size)), -size)):
            if size[k]:
                self.segments.append((at, at + size[k], np.split(seen[first[k]], len(made))))
                at += size[k]
        if at < len(own):
            self.segments.append((at, len(own), None))


def _sides(rows: pd.DataFrame, versions: Callable | None = None) -> tuple[_Side, _Side]:
    periods = np.unique(np.concatenate(rows.periods.to_numpy()))
    side = {t: _Side(rows[rows.tile == t], periods, versions) for t in {rows.a.iloc[0], rows.b.iloc[0]}}
    return side[rows.a.iloc[0]], side[rows.b.iloc[0]]


def _unit(x: np.ndarray) -> np.ndarray:
    """Complete rows less their mean, of length one; NaN where a row is constant."""
    z = x - x.mean(1)[:, None]
    with np.errstate(invalid="ignore", divide="ignore"):
        return np.where((x.max(1) > x.min(1))[:, None], z / np.sqrt((z * z).sum(1))[:, None], np.nan)


def _strips(x: _Side, y: _Side, p: tuple, q: tuple) -> Iterator[tuple]:
    """tile_strips() of two segments."""
    (begin, stop, left), (first, last, right) = p, q
    both = left is not None and right is not None
    if both:
        cells = [u & v for u, v in zip(left, right, strict=True)]
        if not cells[0].any():
            return
        units = [(_unit(u[begin:stop, c]), _unit(v[first:last, c])) if c.any() else None for u, v, c in zip(x.made, y.made, cells, strict=True)]
    for at in range(begin, stop, STRIP):
        end = min(stop, at + STRIP)
        low = max(first, at) if x is y else first
        if both:
            n = np.broadcast_to(float(cells[0].sum()), (end - at, last - low))
            r = [np.clip(u[0][at - begin : end - begin] @ u[1][low - first :].T, -1, 1) if u else np.full(n.shape, np.nan) for u in units]
        else:
            found = [masked_correlation(u[at:end], v[low:last]) for u, v in zip(x.made, y.made, strict=True)]
            n, r = found[0][1], [f[0] for f in found]
        new = np.arange(low, last)[None] > np.arange(at, end)[:, None] if x is y else np.ones(n.shape, bool)
        yield x.rows.iloc[at:end], y.rows.iloc[low:last], new, n, *r


def _segment_pairs(x: _Side, y: _Side) -> Iterator[tuple[tuple, tuple]]:
    for i, p in enumerate(x.segments):
        for q in y.segments[i if x is y else 0 :]:
            yield p, q


def tile_strips(rows: pd.DataFrame, versions: Callable | None = None) -> Iterator[tuple]:
    """(x, y, new, n, *r) for strips of a pair of tiles: rows of either side, which cells are pairs not met before, common periods, and a matrix of
    correlations for each of versions(items, periods, values). Each unordered pair is new in one cell of one strip."""
    x, y = _sides(rows, versions)
    for p, q in _segment_pairs(x, y):
        yield from _strips(x, y, p, q)


def by_tile_pairs(series: DataFrame, reduce: Callable[[pd.DataFrame], Iterator[dict]], schema: str, *, tile: int = TILE, block: str | None = None, extra: DataFrame | None = None) -> DataFrame:
    """The rows that reduce() yields, as dicts of columns, for the items of each pair of tiles."""
    names = [c.split()[0] for c in schema.split(", ")]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows = pa.Table.from_batches(list(batches)).to_pandas()
        for out in reduce(_tile_rows(rows)):
            yield pa.RecordBatch.from_arrays([pa.array(out[c], from_pandas=True) for c in names], names=names)

    return _tile_pairs(series, tile, block, extra).groupBy("block", "a", "b").applyInArrow(run, schema)


def pair_blocks(series: DataFrame, tile: int = TILE, min_overlap: int = 3, kind: str = "pearson", block: str | None = None) -> DataFrame:
    """Pearson, or Spearman with series-wide ranks, by tiles of a block's items: every pair of tiles is one task with masked matrix products. (p, q, r, overlap)"""

    def reduce(rows: pd.DataFrame) -> Iterator[dict]:
        for x, y, new, n, r in tile_strips(rows, (lambda items, periods, y: [rank_rows(y)]) if kind == "spearman" else None):
            i, j = np.nonzero(new & (n >= min_overlap))
            p, q = x.item_id.to_numpy()[i], y.item_id.to_numpy()[j]
            yield {"p": np.minimum(p, q), "q": np.maximum(p, q), "r": r[i, j], "overlap": n[i, j].astype(np.int64)}

    return by_tile_pairs(series, reduce, "p long, q long, r double, overlap long", tile=tile, block=block)


def _one_hot(groups: pd.Series, names: np.ndarray) -> np.ndarray:
    """(items, names): how often each item is in each of the groups."""
    own = [np.zeros(0, np.int64) if g is None else np.asarray(g) for g in groups]
    out = np.zeros((len(own), len(names)))
    if len(own):
        np.add.at(out, (np.repeat(np.arange(len(own)), [len(g) for g in own]), np.searchsorted(names, np.concatenate(own))), 1.0)
    return out


def _group_names(rows: pd.DataFrame) -> np.ndarray:
    return np.unique(np.concatenate([np.zeros(0, np.int64), *[g for g in rows.groups if g is not None]]))


def _groups(membership: DataFrame) -> DataFrame:
    return membership.groupBy("item_id").agg(F.collect_list(F.col("group_id").cast("long")).alias("groups"))  # the groups of one item


def _summands(r: np.ndarray, n: np.ndarray, new: np.ndarray, kind: str, min_overlap: int) -> tuple[np.ndarray, np.ndarray]:
    """(value, counts) of the cells: 1 - r, or r itself ('similarity', of which undefined ones don't count)."""
    known = new & (n >= min_overlap)
    if kind == "similarity":
        known &= ~np.isnan(r)
        return np.where(known, r, 0.0), known
    return np.where(known, np.where(np.isnan(r), 1.0, 1.0 - r), 0.0), known


def _group_totals(rows: pd.DataFrame, names: np.ndarray, kind: str, min_overlap: int) -> list[tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]]:
    """For either side of a pair of tiles, which is one side if they are the same: items, in which groups they are, and their summed distances to, and
    numbers of pairs with, the other side's members of each group.

    Of two classes no pair is made: an item's correlations with a group sum up to the product of its unit vector with the sum of the group's.
    """
    x, y = _sides(rows)
    sides = [x] if x is y else [x, y]
    hot = [_one_hot(s.rows.groups, names) for s in sides]
    total, pairs = ([np.zeros((len(s.rows), len(names))) for s in sides] for _ in range(2))

    def classes(i: int, j: int, p: tuple, q: tuple) -> None:
        """Items of segment p of side i against the members of segment q of side j."""
        (begin, stop, left), (first, last, right) = p, q
        cells = left[0] & right[0]
        if cells.sum() < max(1, min_overlap):
            return
        own, other = _unit(sides[i].made[0][begin:stop, cells]), _unit(sides[j].made[0][first:last, cells])
        fine, fine_other = ~np.isnan(own[:, 0]), ~np.isnan(other[:, 0])
        own, other = np.where(fine[:, None], own, 0.0), np.where(fine_other[:, None], other, 0.0)
        h = hot[j][first:last]
        r = own @ (other.T @ h)
        count = fine[:, None] * (fine_other @ h) if kind == "similarity" else np.tile(h.sum(0), (stop - begin, 1))
        if x is y and p is q:  # an item makes no pair with itself
            r -= fine[:, None] * h
            count = count - (fine[:, None] * h if kind == "similarity" else h)
        total[i][begin:stop] += r if kind == "similarity" else count - r
        pairs[i][begin:stop] += count

    for p, q in _segment_pairs(x, y):
        if p[2] is not None and q[2] is not None:
            classes(0, len(sides) - 1, p, q)
            if x is not y or p is not q:
                classes(len(sides) - 1, 0, q, p)
            continue
        for u, v, new, n, r in _strips(x, y, p, q):
            d, known = _summands(r, n, new, kind, min_overlap)
            for k, own, l, other, values, counts in ((0, u.index, -1, v.index, d, known), (-1, v.index, 0, u.index, d.T, known.T)):
                h = hot[l][other[0] : other[-1] + 1]
                total[k][own[0] : own[-1] + 1] += values @ h
                pairs[k][own[0] : own[-1] + 1] += counts.astype(float) @ h
    return [(s.rows.item_id.to_numpy(), *found) for s, *found in zip(sides, hot, total, pairs, strict=True)]


def group_sums(series: DataFrame, membership: DataFrame, *, kind: str = "distance", min_overlap: int = 3, tile: int = TILE) -> DataFrame:
    """(item_id, group_id, total): summed distance of each item of the series to each group's members that it shares periods with."""

    def reduce(rows: pd.DataFrame) -> Iterator[dict]:
        names = _group_names(rows)
        for items, _, total, pairs in _group_totals(rows, names, kind, min_overlap):
            i, c = np.nonzero(pairs > 0.5)
            yield {"item_id": items[i], "group_id": names[c], "total": total[i, c]}

    schema = dict(membership.dtypes)["group_id"]
    parts = by_tile_pairs(series, reduce, "item_id long, group_id long, total double", tile=tile, extra=_groups(membership))
    return parts.groupBy("item_id", F.col("group_id").cast(schema).alias("group_id")).agg(F.sum("total").alias("total"))


def group_costs(series: DataFrame, membership: DataFrame, *, kind: str = "distance", min_overlap: int = 3, tile: int = TILE) -> DataFrame:
    """(group_id, cost): distances summed over the ordered pairs of each group's members, a row for every group that has such a pair."""

    def reduce(rows: pd.DataFrame) -> Iterator[dict]:
        names = _group_names(rows)
        sides = _group_totals(rows, names, kind, min_overlap)  # both orders of a pair: in one side, or one in each
        cost, pairs = (sum((s[1] * s[k]).sum(0) for s in sides) for k in (2, 3))
        c = np.flatnonzero(pairs > 0.5)
        yield {"group_id": names[c], "cost": cost[c]}

    schema = dict(membership.dtypes)["group_id"]
    parts = by_tile_pairs(series, reduce, "group_id long, cost double", tile=tile, extra=_groups(membership))
    return parts.groupBy(F.col("group_id").cast(schema).alias("group_id")).agg(F.sum("cost").alias("cost"))


def shift_sums(series: DataFrame, change: Callable[[np.ndarray, np.ndarray, np.ndarray], np.ndarray], min_overlap: int = 2) -> DataFrame:
    """(kind, shift): mean absolute difference that change(items, periods, values) of the series makes to the correlations, by values ('pearson') and by
    series-wide ranks ('spearman'); all four in one pass over the pairs."""

    def versions(items: np.ndarray, periods: np.ndarray, y: np.ndarray) -> list[np.ndarray]:
        new = change(items, periods, y)
        return [y, new, rank_rows(y), rank_rows(new)]

    def reduce(rows: pd.DataFrame) -> Iterator[dict]:
        total, count = np.zeros(2), np.zeros(2)
        for _, _, new, n, *r in tile_strips(rows, versions):
            for k in range(2):
                gap = np.abs(r[2 * k + 1] - r[2 * k])
                use = new & (n >= min_overlap) & ~np.isnan(gap)
                total[k] += gap[use].sum()
                count[k] += use.sum()
        yield {"kind": ["pearson", "spearman"], "total": total, "pairs": count}

    parts = by_tile_pairs(series, reduce, "kind string, total double, pairs double")
    kinds = series.sparkSession.createDataFrame([("pearson",), ("spearman",)], "kind string")
    return kinds.join(parts.groupBy("kind").agg(F.try_divide(F.sum("total"), F.sum("pairs")).alias("shift")), "kind", "left")


def class_means(series: DataFrame, classes: DataFrame, column: str, *, block: str | None = None, min_overlap: int = 3) -> DataFrame:
    """(same, mean_r, pairs): mean correlation of the pairs of items of one class and of different ones; classes (item_id, long) by `column`."""

    def reduce(rows: pd.DataFrame) -> Iterator[dict]:
        total, known, pairs = np.zeros(2), np.zeros(2, np.int64), np.zeros(2, np.int64)
        for x, y, new, n, r in tile_strips(rows):
            same = x[column].to_numpy()[:, None] == y[column].to_numpy()[None]
            use = new & (n >= min_overlap)
            for k, own in enumerate((use & ~same, use & same)):
                here = own & ~np.isnan(r)
                total[k] += r[here].sum()
                known[k] += here.sum()
                pairs[k] += own.sum()
        k = np.flatnonzero(pairs)
        yield {"same": k == 1, "total": total[k], "known": known[k], "pairs": pairs[k]}

    parts = by_tile_pairs(series, reduce, "same boolean, total double, known long, pairs long", block=block, extra=classes)
    return parts.groupBy("same").agg(F.try_divide(F.sum("total"), F.sum("known")).alias("mean_r"), F.sum("pairs").alias("pairs"))


def rank_rows(y: np.ndarray) -> np.ndarray:
    """Each row's mid ranks; NaN stays."""
    order = np.argsort(y, axis=1, kind="stable")
    v = np.take_along_axis(y, order, 1)
    at = np.broadcast_to(np.arange(y.shape[1]), y.shape)
    first = np.ones(y.shape, bool)
    first[:, 1:] = v[:, 1:] != v[:, :-1]
    last = np.ones(y.shape, bool)
    last[:, :-1] = first[:, 1:]
    low = np.maximum.accumulate(np.where(first, at, 0), 1)
    high = np.minimum.accumulate(np.where(last, at, y.shape[1])[:, ::-1], 1)[:, ::-1]
    out = np.empty(y.shape)
    np.put_along_axis(out, order, (low + high) / 2 + 1, 1)
    return np.where(np.isnan(y), np.nan, out)


def to_few(series: DataFrame, few: DataFrame, min_overlap: int = 3) -> DataFrame:
    """(item_id, group_id, d): 1 - correlation of every item with the one item of each row of few (group_id, medoid), itself left out; the series of
    these, groups x periods, go with every chunk of items."""
    items = packed(series)
    own = F.broadcast(few.join(items, F.col("medoid") == F.col("item_id")).agg(F.collect_list(F.struct(F.col("group_id").cast("long").alias("group_id"), "medoid", "periods", "values")).alias("few")))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i in range(batch.num_rows):
                there = pd.DataFrame(batch["few"][i].as_py(), columns=["group_id", "medoid", "periods", "values"])
                if not len(there):
                    continue
                rows = unpacked(*(batch[c][i].as_py() for c in ("head", "periods", "cells")))
                calendar = np.unique(np.concatenate([*rows.periods, *there.periods]))
                ids = rows.item_id.to_numpy()
                r, n = masked_correlation(_dense(rows, calendar), _dense(there, calendar))
                p, c = np.nonzero((n >= min_overlap) & (ids[:, None] != there.medoid.to_numpy()[None]))
                yield pa.RecordBatch.from_arrays([pa.array(ids[p]), pa.array(there.group_id.to_numpy()[c]), pa.array(1.0 - np.nan_to_num(r[p, c]))], names=["item_id", "group_id", "d"])

    found = _tiled(items, TILE, None).select("head", "periods", "cells").crossJoin(own).mapInArrow(run, "item_id long, group_id long, d double")
    return found.select("item_id", F.col("group_id").cast(few.schema["group_id"].dataType).alias("group_id"), "d")


def distance_tiles(series: DataFrame, block: str, tile: int = 512, min_overlap: int = 3, kind: str = "spearman") -> DataFrame:
    """(block, p, q, d): 1 - correlation of the items p with the items q of a pair of tiles as packed 32-bit floats, NaN where the overlap is too small."""
    left = _tile_pairs(series, tile, block)

    def run(rows: pd.DataFrame) -> pd.DataFrame:
        p, q, r, n = _tile_correlation(_tile_rows(rows), kind)
        return pd.DataFrame({"block": [rows.block.iloc[0]], "p": [p], "q": [q], "d": [np.where(n >= min_overlap, 1 - r, np.nan).astype(np.float32).tobytes()]})

    return left.groupBy("block", "a", "b").applyInPandas(run, "block string, p array<long>, q array<long>, d binary")


def ranked(series: DataFrame, block: str | None = None) -> DataFrame:
    """Series-wide mid ranks, with the block's column kept."""
    found = mid_ranks(series)
    return found if block is None else found.join(series.select("item_id", block).distinct(), "item_id")


def _dense(rows: pd.DataFrame, periods: np.ndarray) -> np.ndarray:
    out = np.full((len(rows), len(periods)), np.nan)
    if len(rows):
        at = np.repeat(np.arange(len(rows)), [len(p) for p in rows.periods])
        out[at, np.searchsorted(periods, np.concatenate(rows.periods.to_numpy()))] = np.concatenate(rows["values"].to_numpy())
    return out


def masked_correlation(x: np.ndarray, y: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Correlation of each row of x with each row of y on cells that both have, and how many these are."""
    mx, my = ~np.isnan(x), ~np.isnan(y)
    x0, y0 = np.where(mx, x, 0.0), np.where(my, y, 0.0)
    # shifting by the row mean keeps the sums of squares small
    x0 = np.where(mx, x0 - (x0.sum(1) / np.maximum(1, mx.sum(1)))[:, None], 0.0)
    y0 = np.where(my, y0 - (y0.sum(1) / np.maximum(1, my.sum(1)))[:, None], 0.0)
    fx, fy = mx.astype(float), my.astype(float)
    if x.size and y.size and mx.all() and my.all():  # no gaps: one product
        with np.errstate(invalid="ignore", divide="ignore"):
            ux, uy = (np.where((u.max(1) > u.min(1))[:, None], z / np.sqrt((z * z).sum(1))[:, None], np.nan) for u, z in ((x, x0), (y, y0)))
        return np.clip(ux @ uy.T, -1, 1), np.full((len(x), len(y)), float(x.shape[1]))
    n = fx @ fy.T
    sx, sy, sxx, syy = x0 @ fy.T, fx @ y0.T, (x0 * x0) @ fy.T, fx @ (y0 * y0).T
    with np.errstate(invalid="ignore", divide="ignore"):
        cov = x0 @ y0.T - sx * sy / n
        vx, vy = sxx - sx * sx / n, syy - sy * sy / n
        tiny = 1e-12 * np.maximum(1.0, np.maximum(sxx, syy))
        r = np.where((vx > tiny) & (vy > tiny), cov / np.sqrt(vx * vy), np.nan)
    return np.clip(r, -1, 1), n


def minkowski(series: DataFrame, p: int = 1, block: str | None = None) -> DataFrame:
    """Mean absolute difference (p=1) or root mean square difference (p=2) per common period."""
    gap = F.col("x") - F.col("y")
    value = F.avg(F.abs(gap)) if p == 1 else F.sqrt(F.avg(gap * gap))
    return common_periods(series, block).groupBy("p", "q").agg(value.alias("d"), F.count(F.lit(1)).alias("overlap"))


def to_distance(sim: DataFrame, kind: str = "one_minus", min_overlap: int = 3, na_distance: float = 1.0) -> DataFrame:
    """(p, q, d). kind: one_minus 1-r, chord sqrt(2(1-r)), binary 0 for significantly positive pairs (column sig) and 1 else."""
    return with_distance(sim, kind, "d", min_overlap, na_distance).select("p", "q", "d")


def with_distance(sim: DataFrame, kind: str = "one_minus", name: str = "d", min_overlap: int = 3, na_distance: float = 1.0) -> DataFrame:
    """sim with a further column of to_distance()."""
    if kind == "binary":
        return sim.withColumn(name, F.when(F.col("sig") == 1, 0.0).otherwise(1.0))
    gap = F.lit(1.0) - F.col("r")
    value = gap if kind == "one_minus" else F.sqrt(F.greatest(F.lit(2.0) * gap, F.lit(0.0)))
    return sim.withColumn(name, F.when(F.col("r").isNull() | (F.col("overlap") < min_overlap), F.lit(na_distance)).otherwise(value))


def rounded(column: str, digits: int) -> F.Column:
    """F.round() of distances, 0 to 2, from their binary value as DuckDB does: that one makes a decimal number of each value, for a third of a pair's time."""
    unit = F.lit(10.0**digits)
    return F.floor(F.col(column) * unit + F.lit(0.5)) / unit


def symmetric(distance: DataFrame) -> DataFrame:
    """Both orders of each pair, from one pass over the pairs."""
    p, q, d = F.col("p"), F.col("q"), F.col("d")
    return distance.select(F.inline(F.array(F.struct(p.alias("p"), q.alias("q"), d.alias("d")), F.struct(q.alias("p"), p.alias("q"), d.alias("d")))))


def euclid(scores: DataFrame, item: str = "item_id", vector: str = "t", block: str | None = None, tile: int = 1024) -> DataFrame:
    """(p, q, d) between vectors of one block, by tiles of items: every pair of tiles is one task, so no block is one key of a join."""
    s = scores.select(F.col(item).alias("item_id"), F.col(vector).cast("array<double>").alias("v"), (F.col(block).cast("string") if block else F.lit("")).alias("block"))
    tiles = s.groupBy("block").agg(F.ceil(F.count(F.lit(1)) / tile).cast("int").alias("tiles"))
    rows = s.join(tiles, "block").withColumn("tile", F.pmod(F.xxhash64("item_id"), F.col("tiles")).cast("int"))
    pairs = F.transform(F.sequence(F.lit(0), F.col("tiles") - 1), lambda t: F.struct(F.least("tile", t).alias("a"), F.greatest("tile", t).alias("b")))
    dealt = rows.select("block", "item_id", "v", "tile", F.explode(pairs).alias("pair")).select("block", "pair.*", "tile", "item_id", "v")

    def run(rows: pd.DataFrame) -> pd.DataFrame:
        a, b = (rows[rows.tile == t.iloc[0]] for t in (rows.a, rows.b))
        p, q, out = a.item_id.to_numpy(), b.item_id.to_numpy(), []
        if len(p) and len(q):
            x, y = np.stack(a.v.to_numpy()), np.stack(b.v.to_numpy())
            for i in range(len(p)):
                j = np.flatnonzero(q > p[i]) if rows.a.iloc[0] == rows.b.iloc[0] else np.arange(len(q))
                out.append(pd.DataFrame({"p": np.minimum(p[i], q[j]), "q": np.maximum(p[i], q[j]), "d": np.sqrt(((y[j] - x[i]) ** 2).sum(1))}))
        return pd.concat(out) if out else pd.DataFrame({"p": np.zeros(0, np.int64), "q": np.zeros(0, np.int64), "d": np.zeros(0)})

    return dealt.groupBy("block", "a", "b").applyInPandas(run, "p long, q long, d double")


def descriptor_distance(descriptors: DataFrame, columns: tuple[str, ...] = ("mean", "deviation", "trend", "lag_corr")) -> DataFrame:
    """(p, q, d): L2 distance of standardised descriptors; a null or constant one counts nothing. The alternative that loses the shape of a series."""
    ends = descriptors.agg(*[f(c).alias(f"{n}_{c}") for c in columns for n, f in (("m", F.avg), ("s", F.stddev_pop))])
    score = lambda c: F.coalesce(F.try_divide(F.col(c) - F.col(f"m_{c}"), F.col(f"s_{c}")), F.lit(0.0))
    return euclid(descriptors.crossJoin(F.broadcast(ends)).select("item_id", F.array(*[score(c) for c in columns]).alias("t")))


def top_k(distance: DataFrame, k: int = 20) -> DataFrame:
    """(item_id, rank, other_id, d): the k nearest, ties by id. The window filter becomes a group limit before the shuffle."""
    w = Window.partitionBy("p").orderBy(F.round("d", 9), "q")
    return symmetric(distance).withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k).select(F.col("p").alias("item_id"), "rank", F.col("q").alias("other_id"), "d")


def overlap(a: DataFrame, b: DataFrame) -> DataFrame:
    """Per item of b, how many of its neighbours a also names."""
    both = a.select("item_id", "other_id").join(b.select("item_id", "other_id"), ["item_id", "other_id"]).groupBy("item_id").agg(F.count(F.lit(1)).alias("c"))
    return b.select("item_id").distinct().join(both, "item_id", "left").select("item_id", F.coalesce("c", F.lit(0)).alias("overlap"))


def mean_and_error(values: DataFrame, column: str) -> DataFrame:
    return values.agg(F.avg(column).alias("mean"), (F.stddev_samp(column) / F.sqrt(F.count(column))).alias("standard_error"), F.count(column).alias("n"))
