"""Engines and studies against brute force, and the directions that are expected on the planted view."""

import numpy as np
import pandas as pd
import pytest
from pyspark.sql import functions as F

from panelgroup.functions import factors
from panelgroup.functions import grouping as g
from panelgroup.functions import udfs
from panelgroup.functions.student import t_below
from panelgroup.operators import similarity as si
from panelgroup.plans import embedding as em
from panelgroup.plans import grouping as gr
from panelgroup.plans import workloads as wl
from panelgroup.queries import QUERIES
from panelgroup.sources.files import read_files, read_partitions
from panelgroup.sources.sinks import write_partitioned
from panelgroup.streaming import events as ev


def points(n, dims=3, seed=1):
    x = np.random.default_rng(seed).normal(size=(n, dims))
    return x, np.sqrt(((x[:, None] - x[None]) ** 2).sum(-1))


def test_pam_measures_every_swap():
    _, d = points(24)
    medoids = [0, 1, 2]
    found, label, trace = g.pam(d, medoids)
    best = min((g.cost(d, g.one_hot(d[:, [*medoids[:s], x, *medoids[s + 1 :]]].argmin(1), 3)), s, x) for s in range(3) for x in range(24) if x not in medoids)
    assert trace[1] == pytest.approx(best[0]) and all(b < a for a, b in zip(trace, trace[1:], strict=False))
    assert trace[-1] == pytest.approx(g.cost(d, g.one_hot(label, 3))) and g.pam(d, [5])[2][0] == pytest.approx(d.sum())


def test_far_apart_rows_have_no_size_limit():
    x = np.random.default_rng(2).normal(size=(4000, 2))
    label = g.farthest_label(x, 6)
    near, seed, seeds = np.full(len(x), np.inf), 0, []
    for _ in range(6):
        seeds.append(seed)
        near = np.minimum(near, ((x - x[seed]) ** 2).sum(1))
        seed = int(near.argmax())
    assert (label == ((x[:, None] - x[seeds][None]) ** 2).sum(-1).argmin(1)).all() and seeds != list(range(6))


def test_twin_makes_whole_passes():
    """A prefix that only pays off after a long run of losses counts."""
    _, d = points(160, 2, 5)
    spec = g.GroupingSpec(k=4, low=1, high=160)
    start = g.random_groups(160, spec)
    done = g.best_prefix(d, start, np.zeros((160, 12), np.int64), spec)
    assert g.cost(d, done.member) == pytest.approx(done.trace[-1]) and done.trace[-1] < done.trace[0]


def test_32_bit_distances_give_the_same_cost():
    _, d = points(200)
    m = g.random_groups(200, g.GroupingSpec(k=7))
    assert g.cost(d.astype(np.float32), m) == pytest.approx(g.cost(d, m), rel=1e-6)
    assert g.product(np.zeros((0, 0), np.float32), np.zeros((0, 3))).shape == (0, 3)


def test_pair_moves_go_on_where_single_moves_end():
    _, d = points(40, 2, 9)
    none = np.zeros((40, 12), np.int64)
    spec = g.GroupingSpec(k=4, low=10, high=10, audit=True)  # all groups are full: no single move is allowed
    start = g.random_groups(40, spec)
    assert g.relocate(d, start, none, spec).moves == 0
    done = g.relocate(d, start, none, g.with_options(spec, pair_moves=True))
    assert done.moves and g.cost(d, done.member) < g.cost(d, start) and done.trace[-1] == pytest.approx(g.cost(d, done.member))
    assert (done.member.sum(0) == 10).all() and (done.member.sum(1) == 1).all() and all(b <= a + 1e-9 for a, b in zip(done.trace, done.trace[1:], strict=False))


def test_overlap_stands_in_the_trace():
    _, d = points(30, 2, 4)
    start = g.random_groups(30, g.GroupingSpec(k=3))
    start[:6, 2] = True
    spec = g.GroupingSpec(k=3, low=2, lam=0.5, allow_drop=True)
    done = g.relocate(d, start, np.zeros((30, 12), np.int64), spec)
    charge = lambda m: 0.5 * (m.sum() - 30)
    assert done.trace[0] == pytest.approx(g.cost(d, start) + charge(start))
    assert done.trace[-1] == pytest.approx(g.cost(d, done.member) + charge(done.member))


def tiled(spark, series):
    return si.distance_tiles(series, "block", tile=5, min_overlap=3, kind="pearson")


def test_tiles_are_the_pairs(spark):
    rng = np.random.default_rng(3)
    rows = [(b, i + 100 * n, t, float(rng.integers(1, 50))) for n, b in enumerate("xy") for i in range(13) for t in range(20) if rng.random() < 0.6]
    series = spark.createDataFrame(rows, "block string, item_id long, period int, value double")
    want = {(r["p"], r["q"]): r["d"] for r in si.to_distance(si.pearson(series, "block"), min_overlap=3).collect()}
    for block, own in tiled(spark, series).toPandas().groupby("block"):
        items, d = gr.from_tiles(own)
        assert items.tolist() == [i + 100 * "xy".index(block) for i in range(13)]
        for i in range(13):
            for j in range(i):
                assert d[i, j] == d[j, i] == pytest.approx(want.get((items[j], items[i]), 1.0), abs=1e-6)
    a = gr.by_block(tiled(spark, series), series, g.GroupingSpec(k=3, low=2), methods=("relocate", "kernighan_lin", "kernel_repaired", "pam"), trials=2)
    assert a.groupBy("block", "method").agg(F.countDistinct("item_id").alias("n")).where("n <> 13").count() == 0
    pairs = si.pair_blocks(series, tile=4, block="block")
    assert {(r["p"], r["q"]) for r in pairs.collect()} == set(want)


def test_vectors_meet_in_tiles(spark):
    x, d = points(23)
    rows = spark.createDataFrame([(i, "a" if i < 15 else "b", row.tolist()) for i, row in enumerate(x)], "item_id long, kind string, t array<double>")
    got = {(r["p"], r["q"]): r["d"] for r in si.euclid(rows, block="kind", tile=4).collect()}
    assert set(got) == {(i, j) for i in range(23) for j in range(i + 1, 23) if (i < 15) == (j < 15)}
    assert all(v == pytest.approx(d[i, j]) for (i, j), v in got.items())


def test_gram_error_is_that_of_the_matrices(spark):
    rng = np.random.default_rng(4)
    y, t = rng.normal(size=(9, 5)), rng.normal(size=(9, 2))
    series = spark.createDataFrame([(i, p, float(v)) for i, row in enumerate(y) for p, v in enumerate(row)], "item_id long, period int, value double")
    scores = spark.createDataFrame([(i, row.tolist()) for i, row in enumerate(t)], "item_id long, t array<double>")
    want = np.linalg.norm(y @ y.T - t @ t.T) / np.linalg.norm(y @ y.T)
    assert em.gram_error(series, scores).first()["error"] == pytest.approx(want)
    u, s, _ = np.linalg.svd(y, full_matrices=False)
    best = spark.createDataFrame([(i, row.tolist()) for i, row in enumerate(u[:, :2] * s[:2])], "item_id long, t array<double>")
    assert em.gram_error(series, best).first()["error"] == pytest.approx(np.sqrt((s[2:] ** 4).sum() / (s**4).sum()))


def test_components_of_a_block():
    rng = np.random.default_rng(6)
    z, w = rng.normal(size=(80, 2)) * [3, 1], rng.normal(size=(12, 2))
    y = z @ w.T + rng.normal(0, 0.01, (80, 12))
    y[rng.random(y.shape) < 0.3] = np.nan
    t, loadings = factors.components_of_block(y, 2, iters=40, step=17)
    assert np.nanmean((y - t @ loadings.T) ** 2) < 0.01
    assert abs(np.corrcoef(t.T)[0, 1]) < 0.15
    errors = dict(factors.held_out_cells(y, z, np.arange(80) % 4, (1, 2)))
    assert errors[2] < errors[1] / 2  # two features explain two components


def test_batched_engine_keeps_every_rule(spark):
    rng = np.random.default_rng(7)
    n, k = 60, 4
    x = rng.normal(size=(n, 2))
    scores = spark.createDataFrame([(i, row.tolist()) for i, row in enumerate(x)], "item_id long, t array<double>")
    member = g.one_hot(np.arange(n) % k, k)
    member[:8, 3] = True  # some items are in two groups
    start = spark.createDataFrame([(int(i), int(c)) for i, c in zip(*np.nonzero(member), strict=True)], "item_id long, group_id int")
    cells = [(i, p) for i in range(n) for p in range(4) if rng.random() < 0.7]
    series = spark.createDataFrame(cells, "item_id long, period int")
    counts = np.zeros((n, 4), np.int64)
    for i, p in cells:
        counts[i, p] += 1
    need = int(g.min_quality(counts, member).min()) - 3
    for per_round, gap in ((None, 0), (1, 3)):
        final, trace = gr.batched(scores, start, low=8, high=24, rounds=12, per_round=per_round, series=series, need=need, cycle=4, gap=gap)
        done = np.zeros((n, k), bool)
        for r in final.collect():
            assert not done[r["item_id"], r["group_id"]]
            done[r["item_id"], r["group_id"]] = True
        assert (done.sum(1) == member.sum(1)).all() and done.sum(0).min() >= 8 and done.sum(0).max() <= 24
        assert g.min_quality(counts, done).min() >= need
        costs = [c for _, c, _ in trace]
        assert all(b <= a + 1e-6 for a, b in zip(costs, costs[1:], strict=False)) and sum(m for *_, m in trace) > 0
        if per_round:
            assert max(m for *_, m in trace) == 1


def test_soundness_holds(spark, sf):
    rows = QUERIES["w10_soundness"](spark, sf).collect()
    assert len(rows) == 40 and all(r["rises"] == 0 and r["infeasible"] == 0 for r in rows) and sum(r["moves"] for r in rows) > 0


def test_learned_neighbours_beat_text(spark):
    sf = "/root/testdata/sf0.01"
    rows = wl.neighbor_study(spark, sf, dims=(3,), kinds=("pls",), n_categories=2, folds=5).toPandas()
    by = rows.pivot(index="block", columns="method", values="overlap")
    assert (by.pls > by.text).all()


def test_cold_start_directions(spark):
    rows = {r["how"]: r["error"] for r in wl.cold_start(spark, "/root/testdata/sf0.01").collect()}
    assert set(rows) == {"learned", "text", "category", "all", "chance"}
    assert rows["learned"] < rows["chance"] and rows["learned"] < rows["category"] and rows["learned"] < rows["all"]


def test_forecast_table(spark, sf):
    rows = wl.forecast_study(spark, sf, models=("seasonal", "var"), views=("planted",), n_categories=2).toPandas()
    assert len(rows) == 8 and set(rows.method) == {"relocate", "kernel"}
    own = rows[rows.method == "relocate"].merge(rows[rows.method == "kernel"], on=["block", "model"])
    assert (own["items_x"] >= own["items_y"]).all()  # small groups can't be modelled
    assert np.allclose(own.gain_x, (own.error_y - own.error_x) / own.error_y)


def test_functions(spark):
    rows = spark.createDataFrame([(2.0, 10.0), (-1.0, 3.0), (0.0, 5.0), (None, 4.0), (1.0, -1.0)], "t double, df double")
    got = [r[0] for r in rows.select(udfs.student_cdf("t", "df")).collect()]
    assert got[:2] == pytest.approx([t_below(2.0, 10.0), t_below(-1.0, 3.0)]) and got[2] == 0.5 and got[3] is None and got[4] is None
    assert got[0] == pytest.approx(0.963306, abs=1e-5)
    w = spark.createDataFrame([(1, 1.0, 1.0), (1, 2.0, 5.0), (1, 9.0, 1.0), (2, 3.0, 0.0), (2, None, 1.0)], "k int, v double, w double")
    assert {r["k"]: r["m"] for r in w.groupBy("k").agg(udfs.weighted_median("v", "w").alias("m")).collect()} == {1: 2.0, 2: None}


def test_sketches_are_close(spark, sf):
    for r in QUERIES["approx_sketches"](spark, sf).collect():
        assert abs(r["hll"] - r["exact"]) <= 0.05 * r["exact"] + 1 and abs(r["theta"] - r["exact"]) <= 0.05 * r["exact"] + 1 and 20 <= r["median"] <= 31


@pytest.mark.parametrize("kind", ["csv", "json", "orc", "parquet"])
def test_formats_read_back(spark, tmp_path, kind):
    rows = spark.createDataFrame([(1, "a", 2.5), (2, "b, \"c\"", None), (3, None, -1.0)], "id bigint, name string, x double")
    write_partitioned(rows, str(tmp_path / "t"), ["id"], kind=kind)
    back = read_files(spark, str(tmp_path / "t"), kind, "name string, x double, id bigint").select("id", "name", "x")
    assert sorted(map(tuple, back.collect())) == sorted(map(tuple, rows.collect()))
    assert [r["name"] for r in read_partitions(spark, str(tmp_path / "t"), kind, "name string, x double, id bigint", id=2).collect()] == ['b, "c"']
    with pytest.raises(ValueError):
        read_files(spark, "x", "xml", "a int")


def test_running_errors_and_first_seen(spark, tmp_path):
    path = str(tmp_path / "in")
    rows = [(1, 2.0, 4.0), (1, 5.0, 4.0), (2, 1.0, 0.0), (2, None, 3.0)]
    spark.createDataFrame(rows, "item_id long, yhat double, y double").write.parquet(path)
    ev.run_available(ev.running_errors(spark.readStream.schema("item_id long, yhat double, y double").parquet(path)), "errors", "update", str(tmp_path / "c"))
    assert {r["item_id"]: (r["cells"], r["error"]) for r in spark.table("errors").collect()} == {1: (2, 3.0 / 8), 2: (1, None)}
    seen = spark.createDataFrame(pd.DataFrame({"event_id": range(4), "user_id": [1, 7, 7, 8], "ts": pd.to_datetime(["2020-01-01", "2020-01-02", "2020-01-03", "2020-01-04"])}))
    seen.write.parquet(str(tmp_path / "ev"))
    stream = ev.observed(spark.readStream.schema(seen.schema).parquet(str(tmp_path / "ev")), "seen")
    known = spark.createDataFrame([(1,)], "item_id long")
    done = ev.run_available(ev.first_seen(stream, known), "new", "append", str(tmp_path / "d"))
    assert sorted(r["item_id"] for r in spark.table("new").collect()) == [7, 8] and ev.dropped_late(done) == 0
    assert sorted(r["item_id"] for r in ev.first_seen(seen, known).collect()) == [7, 8]
