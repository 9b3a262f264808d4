"""Forecast errors: forecast (item_id, step, yhat) against actual (item_id, step, y)."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def _cells(forecast: DataFrame, actual: DataFrame) -> DataFrame:
    return actual.where("y is not null").join(forecast, ["item_id", "step"], "left")


def aggregate_error(forecast: DataFrame, actual: DataFrame) -> DataFrame:
    """Summed absolute error over summed actuals; null without sales. missing: observed cells without a forecast, which the error leaves out."""
    rows = _cells(forecast, actual)
    known = rows.where("yhat is not null")
    sums = known.agg(F.sum(F.abs(F.col("yhat") - F.col("y"))).alias("e"), F.sum("y").alias("t"), F.count(F.lit(1)).alias("cells"))
    return sums.crossJoin(F.broadcast(rows.agg(F.count(F.when(F.col("yhat").isNull(), 1)).alias("missing")))).select(F.when(F.col("t") != 0, F.col("e") / F.col("t")).alias("error"), "cells", "missing")


def item_error(forecast: DataFrame, actual: DataFrame) -> DataFrame:
    rows = _cells(forecast, actual).where("yhat is not null").groupBy("item_id").agg(F.sum(F.abs(F.col("yhat") - F.col("y"))).alias("e"), F.sum("y").alias("t"))
    return rows.select("item_id", F.when(F.col("t") != 0, F.col("e") / F.col("t")).alias("error"))


def error_summary(errors: DataFrame) -> DataFrame:
    return errors.where("error is not null").agg(F.avg("error").alias("mean"), F.median("error").alias("median"), F.count(F.lit(1)).alias("items"), F.avg(F.when(F.col("error") >= 1, 1.0).otherwise(0.0)).alias("share_large"))


def error_histogram(errors: DataFrame, per_decade: int = 4) -> DataFrame:
    """(bin, items): logarithmic bins; zero errors are bin null."""
    return errors.where("error is not null").groupBy(F.when(F.col("error") > 0, F.floor(F.log10("error") * per_decade + 1e-9).cast("long")).alias("bin")).agg(F.count(F.lit(1)).alias("items"))


def good_bad(errors: DataFrame, cut: float = 1.0) -> DataFrame:
    return errors.where("error is not null").groupBy((F.col("error") < cut).alias("good")).agg(F.count(F.lit(1)).alias("items"), F.avg("error").alias("mean_error"))


def relative_gain(first: DataFrame, second: DataFrame) -> DataFrame:
    """(e1 - e2) / e1 of two one-row error tables."""
    return first.select(F.col("error").alias("e1")).crossJoin(second.select(F.col("error").alias("e2"))).select("e1", "e2", F.when(F.col("e1") != 0, (F.col("e1") - F.col("e2")) / F.col("e1")).alias("gain"))
