"""Correlation, significance, regression and embedding identities."""

import math

import numpy as np
import pandas as pd
import pytest
from pyspark.sql import functions as F

from panelgroup.functions import regression as r
from panelgroup.functions.student import critical_r, t_below, t_quantile
from panelgroup.operators import objective as ob
from panelgroup.operators import series as se
from panelgroup.operators import significance as sg
from panelgroup.operators import similarity as si
from panelgroup.plans import embedding as em
from panelgroup.plans import forecast as fo
from panelgroup.plans import steps as st


def frame(spark, y):
    rows = [(i, t, float(v)) for i, own in enumerate(y) for t, v in enumerate(own) if not math.isnan(v)]
    return spark.createDataFrame(rows, "item_id long, period int, value double")


def test_rank_example(spark):
    out = se.mid_ranks(frame(spark, [[10, 35, 11, 20]])).orderBy("period").collect()
    assert [x["value"] for x in out] == [1, 4, 2, 3]


def test_student():
    assert t_below(2.0, 10) == pytest.approx(0.963306, abs=1e-6)
    assert t_quantile(0.9, 5) == pytest.approx(1.475884, abs=1e-5)
    assert 0 < critical_r(0.1, 30) < critical_r(0.1, 5) < 1


def test_tiles_equal_pairs(spark):
    rng = np.random.default_rng(1)
    y = rng.normal(size=(12, 20))
    y[rng.uniform(size=y.shape) < 0.3] = np.nan
    y[3] = 5.0
    s = frame(spark, y)
    a = {(x["p"], x["q"]): (x["r"], x["overlap"]) for x in si.pearson(s).collect()}
    b = {(x["p"], x["q"]): (x["r"], x["overlap"]) for x in si.pair_blocks(s, tile=5).collect()}
    assert a.keys() == b.keys()
    for k in a:
        assert a[k][1] == b[k][1] and (a[k][0] is None) == (b[k][0] is None)
        assert a[k][0] is None or a[k][0] == pytest.approx(b[k][0], abs=1e-9)


def test_correlation_ignores_shift_and_scale(spark):
    y = np.random.default_rng(2).normal(size=(4, 9))
    one = {(x["p"], x["q"]): x["r"] for x in si.pearson(frame(spark, y)).collect()}
    two = {(x["p"], x["q"]): x["r"] for x in si.pearson(frame(spark, y * 7 + 3)).collect()}
    assert all(one[k] == pytest.approx(two[k]) for k in one)


def test_permutation_enumerates_short_series():
    up, down = sg.tails(np.array([1.0, 2, 3]), np.array([1.0, 2, 3]), 10, "x")
    assert up == pytest.approx(1 / 6) and down == 1


def test_regressions_agree():
    rng = np.random.default_rng(3)
    x, t = rng.normal(size=(60, 5)), rng.normal(size=(60, 3))
    x -= x.mean(0)
    t -= t.mean(0)
    s, c = x.T @ x, x.T @ t
    full = r.ols(s, c)
    assert np.allclose(r.pls(s, c, 5)[-1], full)
    assert np.allclose(r.pcr(s, c, 5), full)
    assert np.allclose(r.ridge(s, c, 1e-9), full)
    assert np.allclose(r.lasso(s, c, 1e-9), full, atol=1e-6)
    for k in (1, 2, 3):
        assert np.allclose(r.pls(s, c, k)[-1], r.nipals(x, t, k))
    with pytest.raises(r.Singular):
        r.ols(np.ones((2, 2)), np.ones((2, 1)))


def test_pls_score_maximises_covariance():
    rng = np.random.default_rng(4)
    x, t = rng.normal(size=(50, 4)), rng.normal(size=(50, 1))
    x, t = x - x.mean(0), t - t.mean(0)
    w = r.pls(x.T @ x, x.T @ t, 1)[0][:, 0]
    w /= np.linalg.norm(w)
    best = max(abs((x @ v / np.linalg.norm(v)) @ t[:, 0]) for v in rng.normal(size=(500, 4)))
    assert abs((x @ w) @ t[:, 0]) >= best - 1e-9


def test_missing_tolerant_pls_fits_complete_data():
    rng = np.random.default_rng(5)
    x = rng.normal(size=(40, 3))
    y = x @ rng.normal(size=(3, 6))
    assert np.abs(r.pls_missing(x, y, 3) - y).max() < 0.5


def test_pca_and_its_sequential_definition(spark):
    y = np.random.default_rng(6).normal(size=(10, 6)) * [4, 3, 2, 1, 1, 1]
    y -= y.mean(1, keepdims=True)
    got = np.array([x["t"] for x in em.pca(frame(spark, y), 2)[0].orderBy("item_id").collect()])
    want = em.pca_deflate(y, 2)
    assert np.allclose(np.abs(got), np.abs(want), atol=1e-6)


def test_ppca_spans_the_pca_space(spark):
    rng = np.random.default_rng(7)
    y = rng.normal(size=(40, 2)) @ rng.normal(size=(2, 8)) + 0.01 * rng.normal(size=(40, 8))
    scores, model = em.ppca(frame(spark, y), 2, iters=60, tol=1e-9)
    t = np.array([x["t"] for x in scores.orderBy("item_id").collect()])
    basis = np.linalg.svd(y, full_matrices=False)[0][:, :2]
    q, _ = np.linalg.qr(t)
    assert np.linalg.svd(basis.T @ q)[1].min() > 0.999


def test_moments_equal_pairs(spark):
    rng = np.random.default_rng(8)
    x = rng.normal(size=(9, 4))
    v = spark.createDataFrame([(i, row.tolist()) for i, row in enumerate(x)], "item_id long, t array<double>")
    m = spark.createDataFrame([(i, i % 3) for i in range(9)], "item_id long, group_id int")
    d2 = si.euclid(v).select("p", "q", (F.col("d") * F.col("d")).alias("d"))
    a = {r["group_id"]: r["cost"] for r in ob.within(m, d2).collect()}
    b = {r["group_id"]: r["cost"] for r in ob.cost_from_moments(v, m).collect()}
    assert all(a[k] == pytest.approx(b[k]) for k in a)


def test_race_is_proportional(spark):
    w = spark.createDataFrame([(i, 0, 1, float(1 + i % 3)) for i in range(3)], "item_id long, old_group int, new_group int, wt double")
    wins = np.zeros(3)
    for seed in range(60):
        wins[st.draw(w, str(seed)).first()["item_id"]] += 1
    assert wins[2] > wins[0]


def test_degenerate_series(spark):
    empty = spark.createDataFrame([], "item_id long, period int, value double")
    for df in (si.pearson(empty), si.spearman(empty), se.mid_ranks(empty), se.center(empty, True), se.fill_in_life(empty), se.descriptors(empty)):
        assert df.count() == 0
    flat = frame(spark, [[2, 2, 2, 2], [1, 2, 3, 4]])
    assert si.pearson(flat).first()["r"] is None
    assert si.to_distance(si.pearson(flat)).first()["d"] == 1.0


def test_forecasters_follow_a_season():
    t = np.arange(48)
    rows = pd.DataFrame({"item_id": np.repeat([1, 2], 48), "period": np.tile(t, 2), "value": np.concatenate([10 + 5 * np.sin(t / 12 * 2 * np.pi), 20 + 10 * np.sin(t / 12 * 2 * np.pi)])})
    want = 10 + 5 * np.sin(np.arange(48, 54) / 12 * 2 * np.pi)
    for fit in (fo.var1, fo.dlm):
        items, yhat = fit(rows, 48, 6)
        assert items.tolist() == [1, 2] and np.abs(yhat[0] - want).max() < 0.5


def test_search_space():
    partitions, covers = ob.log_search_space(10, 2)
    assert partitions == pytest.approx(math.log(2**10 / 2)) and covers == pytest.approx(2 * math.log(2**10 - 1))
