"""The grouping objective and what constrains it: dissimilarity inside groups, sizes, cover, data quality."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import similarity as si


def within(membership: DataFrame, distance: DataFrame) -> DataFrame:
    """(group_id, cost): distances summed over ordered pairs of a group's members (distance holds p < q)."""
    a, b = membership.alias("a"), membership.alias("b")
    pairs = a.join(b, (F.col("a.group_id") == F.col("b.group_id")) & (F.col("a.item_id") < F.col("b.item_id"))).select(F.col("a.group_id").alias("group_id"), F.col("a.item_id").alias("p"), F.col("b.item_id").alias("q"))
    sums = pairs.join(distance, ["p", "q"]).groupBy("group_id").agg((F.sum("d") * 2).alias("cost"))
    return membership.select("group_id").distinct().join(sums, "group_id", "left").select("group_id", F.coalesce("cost", F.lit(0.0)).alias("cost"))


def within_series(membership: DataFrame, series: DataFrame, kind: str = "distance") -> DataFrame:
    """within() of 1 - correlation of series, or of the correlation ('similarity'), summed in pairs of tiles."""
    return membership.select("group_id").distinct().join(si.group_costs(series, membership, kind=kind), "group_id", "left").select("group_id", F.coalesce("cost", F.lit(0.0)).alias("cost"))


def grouping_cost(membership: DataFrame, series: DataFrame, lam: float = 0.0) -> DataFrame:
    """One row: within-group cost, charge for memberships beyond one per item, total."""
    extra = membership.agg((F.count(F.lit(1)) - F.countDistinct("item_id")).alias("extra"))
    return within_series(membership, series).agg(F.sum("cost").alias("within")).crossJoin(F.broadcast(extra)).select("within", (F.col("extra") * F.lit(lam)).alias("overlap_charge"), (F.col("within") + F.col("extra") * F.lit(lam)).alias("total"))


def cost_from_moments(scores: DataFrame, membership: DataFrame, item: str = "item_id", vector: str = "t") -> DataFrame:
    """Within cost for squared Euclidean distance from each group's size, sum and sum of squares: linear in items."""
    long = scores.select(F.col(item).alias("item_id"), F.posexplode(F.col(vector).cast("array<double>")).alias("dim", "x"))
    per = long.join(membership, "item_id").groupBy("group_id", "dim").agg(F.count(F.lit(1)).alias("n"), F.sum("x").alias("s"), F.sum(F.col("x") * F.col("x")).alias("q"))
    return per.groupBy("group_id").agg(F.sum(F.lit(2.0) * (F.col("n") * F.col("q") - F.col("s") * F.col("s"))).alias("cost"))


def feasibility(membership: DataFrame, items: DataFrame, low: int, high: int) -> DataFrame:
    """(problem, id): groups outside the size bounds, items in no group, memberships that repeat."""
    sizes = membership.groupBy("group_id").agg(F.count(F.lit(1)).alias("n"))
    small = sizes.where(F.col("n") < low).select(F.lit("small").alias("problem"), F.col("group_id").cast("long").alias("id"))
    big = sizes.where(F.col("n") > high).select(F.lit("big").alias("problem"), F.col("group_id").cast("long").alias("id"))
    none = items.select("item_id").join(membership, "item_id", "left_anti").select(F.lit("uncovered").alias("problem"), F.col("item_id").alias("id"))
    again = membership.groupBy("item_id", "group_id").count().where("count > 1").select(F.lit("repeated").alias("problem"), F.col("item_id").alias("id"))
    return small.unionByName(big).unionByName(none).unionByName(again)


def quality(series: DataFrame, membership: DataFrame, cycle: int = 12, kind: str = "min_count") -> DataFrame:
    """(group_id, f). min_count: least number of observations in a slot of the cycle; periods: distinct periods; cells: item-periods."""
    rows = membership.join(series.select("item_id", "period"), "item_id")
    groups = membership.select("group_id").distinct()
    if kind == "periods":
        f = rows.groupBy("group_id").agg(F.countDistinct("period").alias("f"))
    elif kind == "cells":
        f = rows.groupBy("group_id").agg(F.count(F.lit(1)).alias("f"))
    else:
        f = rows.groupBy("group_id", (F.col("period") % cycle).alias("slot")).agg(F.count(F.lit(1)).alias("n")).groupBy("group_id").agg(F.when(F.count(F.lit(1)) == cycle, F.min("n")).otherwise(0).alias("f"))
    return groups.join(f, "group_id", "left").select("group_id", F.coalesce("f", F.lit(0)).cast("long").alias("f"))


def slot_counts(series: DataFrame, membership: DataFrame, cycle: int = 12) -> DataFrame:
    """(group_id, counts): observations per slot as an array, which a move changes by adding or subtracting an item's own array."""
    rows = membership.join(series.select("item_id", "period"), "item_id")
    counts = rows.groupBy("group_id").agg(*[F.count(F.when(F.col("period") % cycle == s, 1)).alias(f"s{s}") for s in range(cycle)])
    return counts.select("group_id", F.array(*[f"s{s}" for s in range(cycle)]).alias("counts"))


def item_slots(series: DataFrame, cycle: int = 12) -> DataFrame:
    """(item_id, counts): each item's observations per slot of the cycle, from a packed series or a long one."""
    in_slot = lambda s: F.size(F.filter("periods", lambda p: F.pmod(p, F.lit(cycle)) == s))
    return si.packed(series).select("item_id", F.array(*[in_slot(s) for s in range(cycle)]).alias("counts"))


def quality_after(series: DataFrame, membership: DataFrame, moves: DataFrame, cycle: int = 12) -> DataFrame:
    """(group_id, f_before, f_after): quality of each group before and after moves (item_id, old_group, new_group), from count arrays only."""
    own = slot_counts(series, moves.select("item_id", F.col("item_id").alias("group_id")), cycle).select(F.col("group_id").alias("item_id"), "counts")
    signed = moves.join(own, "item_id").select(F.inline(F.array(F.struct(F.col("old_group").alias("group_id"), F.transform("counts", lambda x: -x).alias("delta")), F.struct(F.col("new_group").alias("group_id"), F.col("counts").alias("delta")))))
    total = signed.groupBy("group_id").agg(*[F.sum(F.col("delta")[s]).alias(f"d{s}") for s in range(cycle)]).select("group_id", F.array(*[f"d{s}" for s in range(cycle)]).alias("delta"))
    now = slot_counts(series, membership, cycle).join(total, "group_id", "left").select("group_id", "counts", F.coalesce("delta", F.transform("counts", lambda x: x * 0)).alias("delta"))
    return now.select("group_id", F.array_min("counts").alias("f_before"), F.array_min(F.zip_with("counts", "delta", lambda a, b: a + b)).alias("f_after"))


def useful_data(series: DataFrame, membership: DataFrame, approximate: bool = False) -> DataFrame:
    """One row: log of the (group, period) cells that hold data."""
    rows = membership.join(series.select("item_id", "period"), "item_id")
    count = F.approx_count_distinct(F.struct("group_id", "period"), 0.02) if approximate else F.countDistinct("group_id", "period")
    return rows.agg(count.alias("cells")).select("cells", F.when(F.col("cells") > 1, F.log(F.col("cells").cast("double"))).alias("g"))


def choose_k(trials: list[tuple[int, DataFrame]], series: DataFrame) -> DataFrame:
    """(k, cost, g, ratio, best): the number of groups with the least cost per useful data; one pass over the pairs for all trials."""
    out, member = None, None
    for i, (k, membership) in enumerate(trials):
        row = useful_data(series, membership).select(F.lit(i).alias("trial"), F.lit(k).alias("k"), "g")
        own = membership.select("item_id", (F.col("group_id").cast("long") + F.lit(i << 40)).alias("group_id"))
        out, member = (row, own) if out is None else (out.unionByName(row), member.unionByName(own))
    cost = si.group_costs(series, member).groupBy(F.shiftright("group_id", 40).cast("int").alias("trial")).agg(F.sum("cost").alias("cost"))
    table = out.join(F.broadcast(cost), "trial", "left").select("k", F.coalesce("cost", F.lit(0.0)).alias("cost"), "g")  # a row per trial
    table = table.withColumn("ratio", F.when(F.col("g") > 0, F.col("cost") / F.col("g")))
    best = F.min_by("k", "ratio").over(Window.partitionBy())
    return table.select("k", "cost", "g", "ratio", (F.col("k") == best).alias("best"))


def similarity_total(membership: DataFrame, series: DataFrame) -> DataFrame:
    """The contrast case: similarity summed inside groups, which rewards few big groups."""
    return within_series(membership, series, "similarity").agg(F.sum("cost").alias("total"))


def size_profile(membership: DataFrame) -> DataFrame:
    sizes = membership.groupBy("group_id").agg(F.count(F.lit(1)).alias("n"))
    return sizes.agg(F.count(F.lit(1)).alias("groups"), F.min("n").alias("smallest"), F.max("n").alias("largest"), F.avg("n").alias("mean"), F.stddev_pop("n").alias("deviation"))


def medoids(sums: DataFrame, membership: DataFrame) -> DataFrame:
    """(group_id, medoid): the member with the least summed distance to its group, ties by id; sums as of similarity.group_sums()."""
    alone = membership.join(sums, ["item_id", "group_id"], "left").select("group_id", "item_id", F.coalesce("total", F.lit(0.0)).alias("total"))
    return alone.groupBy("group_id").agg(F.min_by("item_id", F.struct(F.round("total", 9), "item_id")).alias("medoid"))


def medoid_cost(near: DataFrame, membership: DataFrame) -> DataFrame:
    """Summed distance of the items to their groups' medoids; near (item_id, group_id, d) as of similarity.to_few()."""
    return membership.join(near, ["item_id", "group_id"]).agg(F.sum("d").alias("cost"))


def log_search_space(n: int, k: int) -> tuple[float, float]:
    """Natural logs of the numbers of partitions (k^n / k!) and of covers ((2^n - 1)^k)."""
    return n * math.log(k) - math.lgamma(k + 1), k * (n * math.log(2) + math.log1p(-(2.0**-n)) if n < 1000 else n * math.log(2))
