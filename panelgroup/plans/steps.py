"""One step of each grouping method as a DataFrame plan, over state rows of arbitrary number.

The batched engine chains these; the single steps are also what SQL can check.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..operators.objective import item_slots
from ..operators.similarity import by_tile_pairs, group_sums, packed, symmetric, tile_strips


def farthest_first(distance: DataFrame, k: int, first: int) -> DataFrame:
    """(ord, item_id): k rounds; a round broadcasts one item's id and keeps each item's distance to the nearest medoid so far."""
    both = symmetric(distance)
    spark = distance.sparkSession
    chosen = [first]
    near = both.where(F.col("p") == first).select(F.col("q").alias("item_id"), F.col("d").alias("near"))
    while len(chosen) < k:
        row = near.where(~F.col("item_id").isin(chosen)).agg(F.max_by("item_id", F.struct(F.round("near", 9), -F.col("item_id"))).alias("m")).first()
        if row["m"] is None:
            break
        chosen.append(row["m"])
        own = both.where(F.col("p") == row["m"]).select(F.col("q").alias("item_id"), F.col("d"))
        near = near.join(own, "item_id", "left").select("item_id", F.least("near", F.coalesce("d", F.lit(0.0))).alias("near"))
    return spark.createDataFrame(list(enumerate(chosen)), "ord int, item_id long")


def bids(distance: DataFrame, medoids: DataFrame, room: int) -> DataFrame:
    """One round of deferred acceptance: every free item bids for its nearest medoid, which keeps its closest bids up to its room. (item_id, group_id, d)"""
    near = symmetric(distance).join(F.broadcast(medoids.select(F.col("item_id").alias("q"), "group_id")), "q").join(medoids.select(F.col("item_id").alias("p")), "p", "left_anti")
    bid = near.groupBy(F.col("p").alias("item_id")).agg(F.min(F.struct(F.round("d", 9).alias("d"), "group_id")).alias("b")).select("item_id", "b.group_id", "b.d")
    w = Window.partitionBy("group_id").orderBy("d", "item_id")
    return bid.withColumn("place", F.row_number().over(w)).where(F.col("place") <= room).select("item_id", "group_id", "d")


def weights(sums: DataFrame, membership: DataFrame, series: DataFrame, low: int, high: int, need: int, cycle: int = 12) -> DataFrame:
    """(item_id, old_group, new_group, wt): gain of each item's best move under the size and quality rules; zero where none is allowed. sums as of
    similarity.group_sums()."""
    sizes = membership.groupBy("group_id").agg(F.count(F.lit(1)).alias("n"))
    own = sums.join(membership.select("item_id", F.col("group_id").alias("old_group")), "item_id")
    # one pass over the sums: the best other group, and the own one
    other, here = F.col("group_id") != F.col("old_group"), F.col("group_id") == F.col("old_group")
    best = own.groupBy("item_id", "old_group").agg(F.min(F.when(other, F.struct(F.round("total", 9).alias("t"), "group_id"))).alias("b"), F.max(F.when(here, F.col("total"))).alias("t_old")).where("b is not null and t_old is not null")
    rows = best.select("item_id", "old_group", F.col("b.group_id").alias("new_group"), (F.col("t_old") - F.col("b.t")).alias("gain"))
    rows = rows.join(sizes.select(F.col("group_id").alias("old_group"), F.col("n").alias("n_old")), "old_group").join(sizes.select(F.col("group_id").alias("new_group"), F.col("n").alias("n_new")), "new_group")
    ok = (F.col("n_old") > low) & (F.col("n_new") < high) & (F.col("gain") > 0)
    if need > 0:
        own_counts = item_slots(series, cycle)  # a row per item
        totals = membership.join(own_counts, "item_id").groupBy(F.col("group_id").alias("old_group")).agg(F.array(*[F.sum(F.col("counts")[s]) for s in range(cycle)]).alias("totals"))
        left = F.zip_with("totals", F.coalesce("counts", F.array_repeat(F.lit(0), cycle)), lambda t, c: t - c)
        after = membership.join(own_counts, "item_id", "left").withColumnRenamed("group_id", "old_group").join(totals, "old_group").select("item_id", "old_group", F.when(F.array_min("totals") > 0, F.array_min(left)).otherwise(0).alias("f_after"))
        rows = rows.join(after, ["item_id", "old_group"], "left")
        ok = ok & (F.coalesce("f_after", F.lit(0)) >= need)
    return rows.select("item_id", "old_group", "new_group", F.when(ok, F.round("gain", 9)).otherwise(0.0).alias("wt"))


def unit(seed: str, *columns: str) -> F.Column:
    """Repeatable number in (0, 1) from md5."""
    return (F.conv(F.substring(F.md5(F.concat_ws(":", F.lit(seed), *[F.col(c).cast("string") for c in columns])), 1, 8), 16, 10).cast("double") + 0.5) / 4294967296.0


def draw(weight: DataFrame, seed: str) -> DataFrame:
    """One item with chance proportional to its weight: the winner of a race of exponential times."""
    race = weight.where("wt > 0").withColumn("time", -F.log(unit(seed, "item_id")) / F.col("wt"))
    return race.agg(F.min_by(F.struct("item_id", "old_group", "new_group", "wt"), F.struct("time", "item_id")).alias("w")).where("w is not null").select("w.*")


def apply_moves(membership: DataFrame, moves: DataFrame) -> DataFrame:
    """Membership after moves (a handful of rows, broadcast)."""
    m = F.broadcast(moves.select("item_id", F.col("old_group").alias("group_id"), "new_group"))
    return membership.join(m, ["item_id", "group_id"], "left").select("item_id", F.coalesce("new_group", "group_id").alias("group_id"))


def best_prefix(gains: DataFrame) -> DataFrame:
    """gains (step, gain) -> (steps, total): the prefix with the largest positive sum; zero steps if none is positive."""
    w = Window.orderBy("step").rowsBetween(Window.unboundedPreceding, 0)
    sums = gains.withColumn("total", F.round(F.sum("gain").over(w), 9))
    return sums.agg(F.max_by("step", F.struct("total", -F.col("step"))).alias("s"), F.max("total").alias("t")).select(F.when(F.col("t") > 0, F.col("s")).otherwise(0).alias("steps"), F.when(F.col("t") > 0, F.col("t")).otherwise(0.0).alias("total"))


def assign_to_medoids(near: DataFrame, medoids: DataFrame) -> DataFrame:
    """(item_id, group_id): nearest medoid (group_id, medoid), ties by group; near (item_id, group_id, d) as of similarity.to_few()."""
    rows = near.select("item_id", "group_id", "d").unionByName(medoids.select(F.col("medoid").alias("item_id"), "group_id", F.lit(0.0).alias("d")))
    return rows.groupBy("item_id").agg(F.min_by("group_id", F.struct(F.round("d", 9), "group_id")).alias("group_id"))


def centroid_step(scores: DataFrame, membership: DataFrame, item: str = "item_id", vector: str = "t") -> DataFrame:
    """(item_id, group_id, d2): nearest centroid after averaging each group; centroids (groups x dims) are broadcast."""
    v = F.col(vector).cast("array<double>")
    long = scores.select(F.col(item).alias("item_id"), F.posexplode(v).alias("dim", "x"))
    centre = long.join(membership, "item_id").groupBy("group_id", "dim").agg(F.avg("x").alias("c"))
    packed = centre.groupBy("group_id").agg(F.sort_array(F.collect_list(F.struct("dim", "c"))).alias("cs")).select("group_id", F.col("cs.c").alias("c"))
    d2 = F.aggregate(F.zip_with("v", "c", lambda x, y: (x - y) * (x - y)), F.lit(0.0), lambda s, x: s + x)
    rows = scores.select(F.col(item).alias("item_id"), v.alias("v")).crossJoin(F.broadcast(packed)).select("item_id", "group_id", d2.alias("d2"))
    return rows.groupBy("item_id").agg(F.min(F.struct(F.round("d2", 9).alias("d2"), "group_id")).alias("b")).select("item_id", "b.group_id", "b.d2")


def pam_swaps(distance: DataFrame, medoids: DataFrame, shards: int = 16) -> DataFrame:
    """(group_id, candidate, cost): within-group cost after replacing one medoid by one other item, all swaps of one block; a missing distance makes
    no neighbour and costs nothing. Candidates are dealt over `shards` tasks, each of which holds the block's distances."""
    chosen = [(r["group_id"], r["medoid"]) for r in medoids.orderBy("group_id").collect()]  # groups
    dealt = distance.select("p", "q", "d").withColumn("shard", F.explode(F.sequence(F.lit(0), F.lit(shards - 1))))

    def run(key: tuple, rows: pd.DataFrame) -> pd.DataFrame:
        p, q, gap = rows.p.to_numpy(), rows.q.to_numpy(), rows.d.to_numpy()
        items = np.unique(np.concatenate((p, q)))
        d = np.full((len(items), len(items)), np.nan)
        i, j = np.searchsorted(items, p), np.searchsorted(items, q)
        d[i, j] = d[j, i] = gap
        known = (~np.isnan(d)).astype(float)
        total = np.nan_to_num(d)
        near = np.round(d, 9)
        np.fill_diagonal(near, 0.0)
        near = np.where(np.isnan(near), np.inf, near)
        to = {m: near[:, np.searchsorted(items, m)] if m in items else np.full(len(items), np.inf) for _, m in chosen}
        out = []
        for c in np.flatnonzero(~np.isin(items, [m for _, m in chosen]))[key[0] :: shards]:
            for g, _ in chosen:
                columns = np.stack([near[:, c] if h == g else to[m] for h, m in chosen], 1)
                own = np.zeros(columns.shape)
                own[np.arange(len(items)), columns.argmin(1)] = np.isfinite(columns.min(1))
                if (own * (known @ own)).sum():
                    out.append((g, items[c], (own * (total @ own)).sum()))
        return pd.DataFrame(out, columns=["group_id", "candidate", "cost"])

    return dealt.groupBy("shard").applyInPandas(run, "group_id int, candidate long, cost double")


def swap_gains(series: DataFrame, halves: DataFrame) -> DataFrame:
    """(a, b, gain): decrease of the within cost if a (side 0) and b (side 1) change places, for pairs that share periods. Two passes over the pairs of
    tiles: each item's sums, which then go with it, and the pairs."""
    series = packed(series)
    sums = group_sums(series, halves).withColumnRenamed("group_id", "other").join(halves, "item_id")
    each = sums.groupBy("item_id", F.col("group_id").alias("side")).agg(F.sum(F.when(F.col("other") == F.col("group_id"), F.col("total")).otherwise(-F.col("total"))).alias("g"))

    def reduce(rows: pd.DataFrame) -> Iterator[dict]:
        for x, y, new, n, r in tile_strips(rows):
            left, right = x.side.to_numpy(float), y.side.to_numpy(float)
            i, j = np.nonzero(new & (n >= 3) & (left[:, None] + right[None] == 1))
            p, q = x.item_id.to_numpy()[i], y.item_id.to_numpy()[j]
            d = 1 - np.nan_to_num(r[i, j])
            first = left[i] == 0
            yield {"a": np.where(first, p, q), "b": np.where(first, q, p), "gain": 2.0 * (x.g.to_numpy(float)[i] + y.g.to_numpy(float)[j] + 2.0 * d)}

    return by_tile_pairs(series, reduce, "a long, b long, gain double", extra=each)


def kernel_step(affinity: DataFrame, membership: DataFrame, shift: float = 0.0) -> DataFrame:
    """(item_id, group_id): one step of weighted kernel k-means for the normalised cut; affinity (p, q, a) holds p < q, and each item is 1 to itself."""
    from ..sources.scratch import checkpointed

    items = membership.select("item_id")
    own = items.select(F.col("item_id").alias("p"), F.col("item_id").alias("q"), F.lit(1.0).alias("d"))
    both = symmetric(affinity.select("p", "q", F.col("a").alias("d"))).unionByName(own)
    # items x groups, read three times below
    to = checkpointed(both.join(membership.select(F.col("item_id").alias("q"), "group_id"), "q").groupBy("p", "group_id").agg(F.sum("d").alias("to")))
    degree = to.groupBy("p").agg(F.sum("to").alias("w"))
    size = membership.join(degree, F.col("item_id") == F.col("p")).groupBy("group_id").agg(F.sum("w").alias("size"))
    inner = to.join(membership.select(F.col("item_id").alias("p"), "group_id"), ["p", "group_id"]).groupBy("group_id").agg(F.sum("to").alias("inner"))
    groups = size.join(inner, "group_id")
    rows = items.select(F.col("item_id").alias("p")).crossJoin(F.broadcast(groups)).join(to, ["p", "group_id"], "left").join(degree, "p").join(membership.select(F.col("item_id").alias("p"), F.col("group_id").alias("own")), "p")
    here = F.when(F.col("own") == F.col("group_id"), F.lit(shift)).otherwise(0.0)
    dist = F.lit(-2.0) * (here + F.coalesce("to", F.lit(0.0)) / F.col("w")) / F.col("size") + (F.lit(shift) * F.col("size") + F.col("inner")) / (F.col("size") * F.col("size"))
    return rows.withColumn("dist", dist).groupBy(F.col("p").alias("item_id")).agg(F.min_by("group_id", F.struct(F.round("dist", 9), "group_id")).alias("group_id"))


def split_oversize(membership: DataFrame, high: int) -> DataFrame:
    """Groups of over `high` items are cut into equal runs by id: (item_id, group_id, part)."""
    w = Window.partitionBy("group_id")
    n = F.count(F.lit(1)).over(w)
    place = F.row_number().over(w.orderBy("item_id")) - 1
    return membership.select("item_id", "group_id", F.floor(place * F.ceil(n / high) / n).cast("int").alias("part"))


def random_groups(items: DataFrame, k: int, seed: str = "1") -> DataFrame:
    """md5 order cut into k even parts. The global rank comes from per-bucket counts, so no task sorts all items."""
    h = F.md5(F.concat_ws(":", F.lit(seed), F.col("item_id").cast("string")))
    rows = items.select("item_id", h.alias("h"), F.substring(h, 1, 3).alias("bucket"))
    counts = rows.groupBy("bucket").agg(F.count(F.lit(1)).alias("n"))
    before = counts.select("bucket", F.coalesce(F.sum("n").over(Window.orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("before"), F.sum("n").over(Window.partitionBy()).alias("total"))  # 4096 rows at most
    place = F.row_number().over(Window.partitionBy("bucket").orderBy("h", "item_id")) - 1 + F.col("before")
    return rows.join(F.broadcast(before), "bucket").select("item_id", F.floor(place * k / F.col("total")).cast("int").alias("group_id"))
