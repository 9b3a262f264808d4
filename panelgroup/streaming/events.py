"""Series and group quality kept up to date from a stream of events. Every aggregation also runs on a table, which is its batch twin."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..sources.tables import COLUMNS


def as_events(df: DataFrame) -> DataFrame:
    """Event time as TIMESTAMP: watermarks refuse the zone-free type that the files hold."""
    return df.withColumn("ts", F.col("ts").cast("timestamp"))


def read_events(spark: SparkSession, path: str, files_per_trigger: int = 4) -> DataFrame:
    return as_events(spark.readStream.schema(COLUMNS["events"]).option("maxFilesPerTrigger", files_per_trigger).parquet(path))


def _late(events: DataFrame, late: str | None) -> DataFrame:
    return events.withWatermark("ts", late) if events.isStreaming and late else events


def tumbling(events: DataFrame, width: str, late: str | None = "1 day") -> DataFrame:
    return _late(events, late).groupBy("event_type", F.window("ts", width).alias("w")).agg(F.count(F.lit(1)).alias("n"), F.sum("value").alias("total")).select("event_type", F.col("w.start").alias("start"), "n", "total")


def sliding(events: DataFrame, width: str, step: str, late: str | None = "1 day") -> DataFrame:
    return _late(events, late).groupBy("event_type", F.window("ts", width, step).alias("w")).agg(F.count(F.lit(1)).alias("n")).select("event_type", F.col("w.start").alias("start"), F.col("w.end").alias("end"), "n")


def sessions(events: DataFrame, gap: str, late: str | None = "1 day") -> DataFrame:
    return _late(events, late).groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.count(F.lit(1)).alias("n"), F.sum("value").alias("total")).select("user_id", F.col("w.start").alias("start"), F.col("w.end").alias("end"), "n", "total")


def deduplicated(events: DataFrame, late: str = "1 day") -> DataFrame:
    """Each event once, however often it is delivered within the watermark."""
    return _late(events, late).dropDuplicatesWithinWatermark(["event_id"]) if events.isStreaming else events.dropDuplicates(["event_id"])


def daily_series(events: DataFrame, late: str | None = "1 day") -> DataFrame:
    """(item_id, day, value) rows of user series as days close."""
    return _late(events, late).groupBy(F.col("user_id").alias("item_id"), F.window("ts", "1 day").alias("w")).agg(F.sum("value").alias("value")).select("item_id", F.to_date("w.start").alias("day"), "value")


def with_groups(events: DataFrame, membership: DataFrame) -> DataFrame:
    """Stream-static join: which groups an event feeds; unknown items get a null group and wait for placement."""
    return events.join(membership.select(F.col("item_id").alias("user_id"), "group_id"), "user_id", "left")


def forecast_errors(forecast: DataFrame, actual: DataFrame, late: str = "1 day", within: str = "2 days") -> DataFrame:
    """(item_id, ts, yhat, y, error): forecasts (item_id, fts, yhat) meet actuals (item_id, ts, y) that follow within the interval."""
    f, a = _late(forecast.withColumnRenamed("fts", "f_time").withColumnRenamed("item_id", "f_item"), None), _late(actual, late)
    f = f.withWatermark("f_time", late) if f.isStreaming else f
    return f.join(a, F.expr(f"f_item = item_id AND ts >= f_time AND ts <= f_time + interval {within}")).select("item_id", "ts", "yhat", "y", F.abs(F.col("yhat") - F.col("y")).alias("error"))


QUALITY_OUT = "group_id long, f long, n long"
QUALITY_STATE = "counts array<long>"


def running_quality(grouped: DataFrame, slots: int = 24) -> DataFrame:
    """(group_id, f, n) after each trigger: least count over the hours of the day per group, kept as one count vector per group in the state store."""

    def update(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        counts = list(state.get[0]) if state.exists else [0] * slots
        for frame in frames:
            for s, n in frame.slot.value_counts().items():
                counts[int(s)] += int(n)
        state.update((counts,))
        yield pd.DataFrame({"group_id": [key[0]], "f": [min(counts)], "n": [sum(counts)]})

    rows = grouped.where("group_id is not null").select(F.col("group_id").cast("long").alias("group_id"), (F.hour("ts") % slots).alias("slot"))
    return rows.groupBy("group_id").applyInPandasWithState(update, QUALITY_OUT, QUALITY_STATE, "update", GroupStateTimeout.NoTimeout)


ERROR_OUT = "item_id long, cells long, error double"
ERROR_STATE = "cells long, missed double, total double"


def running_errors(cells: DataFrame) -> DataFrame:
    """(item_id, cells, error) after each trigger from rows (item_id, yhat, y): summed absolute error over summed actuals, three numbers of state an item."""

    def update(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        n, missed, total = state.get if state.exists else (0, 0.0, 0.0)
        for frame in frames:
            known = frame.dropna()
            n, missed, total = n + len(known), missed + float((known.yhat - known.y).abs().sum()), total + float(known.y.sum())
        state.update((n, missed, total))
        yield pd.DataFrame({"item_id": [key[0]], "cells": [n], "error": [missed / total if total else None]})

    return cells.where("item_id is not null").select("item_id", F.col("yhat").cast("double").alias("yhat"), F.col("y").cast("double").alias("y")).groupBy("item_id").applyInPandasWithState(update, ERROR_OUT, ERROR_STATE, "update", GroupStateTimeout.NoTimeout)


def first_seen(events: DataFrame, known: DataFrame, late: str = "30 days") -> DataFrame:
    """The queue of new items: the first event of each user without a group, (item_id, ts); a user counts once within the watermark."""
    new = events.join(known.select(F.col("item_id").alias("user_id")).distinct(), "user_id", "left_anti")
    new = _late(new, late).select(F.col("user_id").alias("item_id"), "ts")
    return new.dropDuplicatesWithinWatermark(["item_id"]) if new.isStreaming else new.groupBy("item_id").agg(F.min("ts").alias("ts"))


def observed(events: DataFrame, name: str) -> DataFrame:
    """events, with the number of rows and the latest event time of each trigger in the query's progress under `name`."""
    return events.observe(name, F.count(F.lit(1)).alias("rows"), F.max("ts").alias("latest"))


def dropped_late(query) -> int:
    """Rows that a finished query left out because they came after the watermark."""
    return sum(int(s.numRowsDroppedByWatermark) for p in query.recentProgress for s in p.stateOperators)


def run_available(df: DataFrame, name: str, mode: str, checkpoint: str):
    """Process everything there is, once, into a memory table; the finished query tells its progress."""
    query = df.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    query.awaitTermination()
    return query
