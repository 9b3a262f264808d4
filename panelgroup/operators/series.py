"""Item-by-period series in long form: an absent row is a missing value."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..sources.tables import period_of


def build_series(df: DataFrame, item: str, ts: str, value: str, grain: str = "week", agg: str = "sum") -> DataFrame:
    """(item_id, period, value): one shuffle with map-side sums; only three columns are scanned."""
    how = {"sum": F.sum, "avg": F.avg, "count": F.count}[agg]
    return df.where(F.col(item).isNotNull() & F.col(ts).isNotNull()).groupBy(F.col(item).alias("item_id"), period_of(ts, grain).alias("period")).agg(how(value).cast("double").alias("value")).where("value is not null")


def densify(series: DataFrame, calendar: DataFrame) -> DataFrame:
    """Every item with every period of the calendar (a broadcast of a few hundred rows); missing values are null."""
    items = series.select("item_id").distinct()
    return items.crossJoin(F.broadcast(calendar.select("period"))).join(series, ["item_id", "period"], "left")


def calendar(series: DataFrame) -> DataFrame:
    ends = series.agg(F.min("period").alias("a"), F.max("period").alias("b"))
    return ends.where("a is not null").select(F.explode(F.sequence("a", "b")).alias("period"))


def fill_in_life(series: DataFrame, mode: str = "zero") -> DataFrame:
    """Zero between an item's first and last sale, or leave it missing (mode 'na')."""
    if mode == "na":
        return series
    life = series.groupBy("item_id").agg(F.min("period").alias("a"), F.max("period").alias("b")).select("item_id", F.explode(F.sequence("a", "b")).alias("period"))
    return life.join(series, ["item_id", "period"], "left").select("item_id", "period", F.coalesce("value", F.lit(0.0)).alias("value"))


def history(series: DataFrame) -> DataFrame:
    return series.groupBy("item_id").agg(F.count(F.lit(1)).alias("n_obs"), (F.max("period") - F.min("period") + 1).alias("span"))


def split_by_history(series: DataFrame, items: DataFrame, min_obs: int) -> DataFrame:
    """items with has_history: whether at least min_obs periods were observed (none for a new item)."""
    return items.select("item_id").join(history(series), "item_id", "left").select("item_id", F.coalesce("n_obs", F.lit(0)).cast("long").alias("n_obs"), (F.coalesce("n_obs", F.lit(0)) >= min_obs).alias("has_history"))


def consistent_sellers(series: DataFrame, min_obs: int, min_span: int) -> DataFrame:
    return history(series).where((F.col("n_obs") >= min_obs) & (F.col("span") >= min_span)).select("item_id", F.col("n_obs").cast("long").alias("n_obs"), F.col("span").cast("long").alias("span"))


def center(series: DataFrame, scale: bool = False) -> DataFrame:
    """Values less their item's mean; with scale, divided by the norm of what is left."""
    w = Window.partitionBy("item_id")
    out = series.withColumn("value", F.col("value") - F.avg("value").over(w))
    if scale:
        norm = F.sqrt(F.sum(F.col("value") * F.col("value")).over(w))
        out = out.withColumn("norm", norm).where("norm > 0").select("item_id", "period", (F.col("value") / F.col("norm")).alias("value"))
    return out.select("item_id", "period", "value")


def mid_ranks(series: DataFrame) -> DataFrame:
    """Each value's rank within its item, ties sharing their mean rank."""
    ordered = Window.partitionBy("item_id").orderBy("value")
    ties = Window.partitionBy("item_id", "value")
    return series.select("item_id", "period", (F.rank().over(ordered) + (F.count(F.lit(1)).over(ties) - 1) / 2).cast("double").alias("value"))


def descriptors(series: DataFrame) -> DataFrame:
    """A few numbers that sum up a series: mean, deviation, trend and lag-1 correlation."""
    w = Window.partitionBy("item_id").orderBy("period")
    lagged = series.withColumn("before", F.lag("value").over(w))
    return lagged.groupBy("item_id").agg(F.count(F.lit(1)).alias("n_obs"), F.avg("value").alias("mean"), F.stddev_pop("value").alias("deviation"), F.try_divide(F.covar_pop("value", F.col("period").cast("double")), F.var_pop(F.col("period").cast("double"))).alias("trend"), F.try_divide(F.covar_pop("value", "before"), F.stddev_pop(F.when(F.col("before").isNotNull(), F.col("value"))) * F.stddev_pop("before")).alias("lag_corr"))
