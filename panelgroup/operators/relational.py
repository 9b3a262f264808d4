"""Companions that the methods' users need and Spark lacks as single operators."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def asof(left: DataFrame, right: DataFrame, by: str, on: str, value: str) -> DataFrame:
    """left with the last `value` of right at or before `on`, per key. One shuffle: both sides are stacked, and a window carries the last value forward."""
    a = left.withColumn("_side", F.lit(1)).withColumn("_v", F.lit(None).cast(right.schema[value].dataType))
    b = right.select(by, on, F.col(value).alias("_v")).withColumn("_side", F.lit(0))
    w = Window.partitionBy(by).orderBy(on, "_side").rowsBetween(Window.unboundedPreceding, 0)
    return a.unionByName(b, allowMissingColumns=True).withColumn("asof_value", F.last("_v", ignorenulls=True).over(w)).where("_side = 1").drop("_side", "_v")


def range_join(points: DataFrame, ranges: DataFrame, point: str, low: str, high: str, width: float) -> DataFrame:
    """Points in [low, high): an equi-join on bins of the given width, then the exact test; no nested loop."""
    p = points.withColumn("_bin", F.floor(F.col(point) / width))
    r = ranges.withColumn("_bin", F.explode(F.sequence(F.floor(F.col(low) / width), F.floor(F.col(high) / width))))
    return p.join(r, "_bin").where((F.col(point) >= F.col(low)) & (F.col(point) < F.col(high))).drop("_bin")


def salted_sum(df: DataFrame, key: str, value: str, salts: int = 16) -> DataFrame:
    """Two-level sum for keys with very many rows that a map-side combine doesn't shrink."""
    part = df.withColumn("_salt", F.pmod(F.xxhash64(F.col(value), F.rand(7)), F.lit(salts))).groupBy(key, "_salt").agg(F.sum(value).alias("s"))
    return part.groupBy(key).agg(F.sum("s").alias("total"))


def array_dot(a: str, b: str) -> F.Column:
    return F.aggregate(F.zip_with(a, b, lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x)
