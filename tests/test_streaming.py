"""Streams replayed from files end where their batch twins do."""

import pytest
from pyspark.sql import functions as F

from panelgroup.sources.tables import read_table
from panelgroup.streaming import events as ev


@pytest.fixture(scope="module")
def replay(spark, sf, tmp_path_factory):
    path = str(tmp_path_factory.mktemp("replay") / "events")
    read_table(spark, sf, "events").repartition(4).write.parquet(path)
    return path


def rows(df):
    return sorted(map(tuple, df.collect()), key=str)


def test_tumbling_equals_its_batch_twin(spark, sf, replay, tmp_path):
    ev.run_available(ev.tumbling(ev.read_events(spark, replay), "1 day", None), "tumbling", "complete", str(tmp_path / "c"))
    twin = ev.tumbling(ev.as_events(read_table(spark, sf, "events")), "1 day")
    pick = lambda df: df.select("event_type", "start", "n", F.round("total", 3))
    assert rows(pick(spark.table("tumbling"))) == rows(pick(twin))


def test_duplicates_are_dropped(spark, sf, replay, tmp_path):
    twice = ev.read_events(spark, replay)
    ev.run_available(ev.deduplicated(twice.unionByName(twice), "4000 days"), "once", "append", str(tmp_path / "c"))
    assert spark.table("once").count() == read_table(spark, sf, "events").count()


def test_running_quality(spark, sf, replay, tmp_path):
    groups = read_table(spark, sf, "events").select(F.col("user_id").alias("item_id"), (F.col("user_id") % 2).alias("group_id")).distinct()
    ev.run_available(ev.running_quality(ev.with_groups(ev.read_events(spark, replay, 1), groups)), "quality", "update", str(tmp_path / "c"))
    last = {r["group_id"]: r["n"] for r in spark.table("quality").groupBy("group_id").agg(F.max("n").alias("n")).collect()}
    assert sum(last.values()) == read_table(spark, sf, "events").count()


def test_sessions_and_sliding_windows(spark, sf):
    e = ev.as_events(read_table(spark, sf, "events"))
    assert ev.sessions(e, "2 hours").agg(F.sum("n")).first()[0] == e.count()
    assert ev.sliding(e, "2 hours", "1 hour").agg(F.sum("n")).first()[0] == 2 * e.count()


def test_forecast_errors(spark):
    f = spark.createDataFrame([(1, "2020-01-01", 5.0), (2, "2020-01-01", 1.0)], "item_id long, t string, yhat double").select("item_id", F.to_timestamp("t").alias("fts"), "yhat")
    a = spark.createDataFrame([(1, "2020-01-02", 7.0), (2, "2020-02-01", 1.0)], "item_id long, t string, y double").select("item_id", F.to_timestamp("t").alias("ts"), "y")
    assert [(r["item_id"], r["error"]) for r in ev.forecast_errors(f, a).collect()] == [(1, 2.0)]
