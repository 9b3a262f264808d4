"""Queries over all pairs of series move items, tiles and sums, never pairs."""

import re
import tracemalloc

import numpy as np
import pandas as pd
import pytest
from pyspark.sql import functions as F

from compare import differences
from panelgroup.functions import factors
from panelgroup.functions import grouping as g
from panelgroup.functions.grouping import GroupingSpec
from panelgroup.functions.regression import pls_missing
from panelgroup.operators import similarity as si
from panelgroup.operators.series import mid_ranks
from panelgroup.plans import forecast as fo
from panelgroup.plans import grouping as gr
from panelgroup.plans import regress as rg
from panelgroup.plans.neighbors import pls_missing_block
from panelgroup.queries import ORACLE_SQL, QUERIES

SMALL = "/root/testdata/sf0.001"


def plan_of(df) -> list[str]:
    """Lines of the plan from the result down."""
    return df._jdf.queryExecution().executedPlan().toString().split("== Initial Plan ==")[0].splitlines()


def moved_above(df) -> list[str]:
    """Exchanges of what a pair of tiles gave, down to the first of these operators."""
    lines = plan_of(df)
    first = next(i for i, x in enumerate(lines) if "FlatMapGroupsInArrow" in x)
    return [x for x in lines[:first] if re.search(r"(?<!Broadcast)Exchange|SortMergeJoin|ShuffledHashJoin", x)]


@pytest.mark.parametrize("name", ["significant_rank_pairs", "spearman_pairs", "significant_pairs", "distance_pairs"])
def test_pairs_leave_their_tiles_only_as_the_result(spark, name):
    assert moved_above(QUERIES[name](spark, SMALL)) == []
    assert sum("FlatMapGroupsInArrow" in x for x in plan_of(QUERIES[name](spark, SMALL))) == 1
    assert differences(QUERIES[name], ORACLE_SQL[name], spark, "/root/testdata/sf0.01") == []


SUMS = ["choose_k", "grouping_cost", "within_dissimilarity", "similarity_total", "item_group_sums", "medoid_step", "medoid_assign", "medoid_cost", "relocation_step", "relocation_weights_quality", "outlier_sensitivity", "w1_coherence"]


@pytest.mark.parametrize("name", SUMS)
def test_only_sums_leave_their_tiles(spark, name, monkeypatch):
    given = []
    own = si.by_tile_pairs
    monkeypatch.setattr(si, "by_tile_pairs", lambda series, reduce, schema, **more: given.append(schema) or own(series, reduce, schema, **more))
    df = QUERIES[name](spark, SMALL)
    assert len(given) == 1 and not re.search(r"\b(p|q) long", given[0])
    assert not re.search(r"\bp#\d+L?, q#", "".join(plan_of(df)))
    if name in ORACLE_SQL:
        assert differences(QUERIES[name], ORACLE_SQL[name], spark, "/root/testdata/sf0.01") == []


def test_swap_gains_move_no_pairs(spark):
    df = QUERIES["kl_swap_gains"](spark, SMALL)
    assert moved_above(df) == []
    assert differences(QUERIES["kl_swap_gains"], ORACLE_SQL["kl_swap_gains"], spark, "/root/testdata/sf0.01") == []


def series_of(spark, items=30, periods=9, gaps=0.4, seed=4):
    rng = np.random.default_rng(seed)
    rows = [(i, p, float(rng.integers(1, 9))) for i in range(items) for p in range(periods) if i % 5 == 0 or rng.random() > gaps]
    return spark.createDataFrame([*rows, (900, 0, 1.0), *[(901, p, 2.0) for p in range(periods)]], "item_id long, period int, value double")  # no partner; constant


def test_tiles_equal_the_join(spark):
    s = series_of(spark)
    want = {(r["p"], r["q"]): (r["r"], r["overlap"]) for r in si.pearson(s).collect()}
    got = {(r["p"], r["q"]): (r["r"], r["overlap"]) for r in si.pair_blocks(s, tile=7).collect()}
    assert want.keys() == got.keys() and all(got[k][1] == n and (got[k][0] is None if r is None else got[k][0] == pytest.approx(r)) for k, (r, n) in want.items())
    m = s.select("item_id").distinct().where("item_id < 25").select("item_id", (F.col("item_id") % 3).alias("group_id"))
    d = si.to_distance(si.pearson(s))
    sums = {(r["p"], r["group_id"]): r["t"] for r in si.symmetric(d).join(m.withColumnRenamed("item_id", "q"), "q").groupBy("p", "group_id").agg(F.sum("d").alias("t")).collect()}
    own = {(r["item_id"], r["group_id"]): r["total"] for r in si.group_sums(s, m, tile=7).collect()}
    assert own.keys() == sums.keys() and all(own[k] == pytest.approx(v) for k, v in sums.items())


def test_classes_equal_the_join(spark, monkeypatch):
    """Items that lack the same periods are summed up without masks, and as vectors; the results are those of the join."""
    monkeypatch.setattr(si, "CLASS", 3)
    rng = np.random.default_rng(5)
    rows = [(i, p, float(rng.integers(1, 9))) for i in range(60) for p in range(9) if (i % 3 == 0 or p != i % 3) and (i % 10 or rng.random() > 0.4)]
    s = spark.createDataFrame([*rows, *[(i, p, 2.0) for i in (901, 902, 903) for p in range(9)], *[(i, p, 1.0 + p % 2) for i in (904, 905, 906) for p in (3, 4)]], "item_id long, period int, value double")
    m = s.select("item_id", F.explode(F.array(F.col("item_id") % 3, F.col("item_id") % 2)).alias("group_id")).where("item_id < 40 or item_id > 900").distinct()
    pairs = si.pearson(s)
    for tile in (7, 2048):
        want, got = ({(r["p"], r["q"]): (r["r"], r["overlap"]) for r in x.collect()} for x in (pairs, si.pair_blocks(s, tile=tile)))
        assert want.keys() == got.keys() and all(got[k][1] == n and (got[k][0] is None if r is None else got[k][0] == pytest.approx(r)) for k, (r, n) in want.items())
        for kind, d in (("distance", si.to_distance(pairs)), ("similarity", pairs.where("r is not null").select("p", "q", F.col("r").alias("d")))):
            both = si.symmetric(d).join(m.withColumnRenamed("item_id", "q"), "q")
            sums = {(r["p"], r["group_id"]): r["t"] for r in both.groupBy("p", "group_id").agg(F.sum("d").alias("t")).collect()}
            own = {(r["item_id"], r["group_id"]): r["total"] for r in si.group_sums(s, m, kind=kind, tile=tile).collect()}
            assert own.keys() == sums.keys() and all(own[k] == pytest.approx(v, abs=1e-9) for k, v in sums.items())
            costs = {r["group_id"]: r["t"] for r in both.join(m.withColumnRenamed("item_id", "p"), ["p", "group_id"]).groupBy("group_id").agg(F.sum("d").alias("t")).collect()}
            own = {r["group_id"]: r["cost"] for r in si.group_costs(s, m, kind=kind, tile=tile).collect()}
            assert own.keys() == costs.keys() and all(own[k] == pytest.approx(v, abs=1e-9) for k, v in costs.items())


def test_classes_make_no_pairs(monkeypatch):
    rng = np.random.default_rng(6)
    rows = pd.DataFrame({"item_id": range(300), "a": 0, "b": 0, "tile": 0, "periods": [np.arange(20 - i % 2) for i in range(300)], "groups": [np.array([i % 4]) for i in range(300)]})
    rows["values"] = [rng.random(len(p)) for p in rows.periods]
    monkeypatch.setattr(si, "masked_correlation", None)
    tracemalloc.start()
    ((items, _, total, pairs),) = si._group_totals(rows, np.arange(4), "distance", 3)
    assert tracemalloc.get_traced_memory()[1] < 300 * 300 * 8
    tracemalloc.stop()
    assert len(items) == 300 and pairs.sum() == 300 * 299 and np.isfinite(total).all()


def test_start_of_one_block_equals_the_matrix(spark):
    s = series_of(spark, periods=24)
    spec = GroupingSpec(k=3, low=3, need=2, lam=0.9)
    d = si.to_distance(si.pearson(s)).withColumn("block", F.lit("all"))
    want = gr.by_block(d, s.withColumn("block", F.lit("all")), spec, methods=("initial",)).select("item_id", "group_id")
    assert sorted(map(tuple, gr.initial(s, spec).collect())) == sorted(map(tuple, want.collect()))


def test_start_takes_blocks_of_any_size(spark, monkeypatch):
    monkeypatch.setattr(gr, "BLOCK_ITEMS", 5)
    assert QUERIES["initial_grouping"](spark, SMALL).count() >= 10


def test_ranks_of_rows(spark):
    s = series_of(spark)
    want = {(r["item_id"], r["period"]): r["value"] for r in mid_ranks(s).collect()}
    wide = s.toPandas().pivot(index="item_id", columns="period", values="value")
    got = pd.DataFrame(si.rank_rows(wide.to_numpy()), wide.index, wide.columns).stack()
    assert {k: v for k, v in got.items() if not np.isnan(v)} == want


def test_var_makes_no_matrix_of_items():
    rng = np.random.default_rng(2)
    n, periods = 3000, 20
    rows = pd.DataFrame({"item_id": np.repeat(np.arange(n), periods), "period": np.tile(np.arange(periods), n), "value": rng.random(n * periods) * 9})
    tracemalloc.start()
    fo.var1(rows, periods, 6)
    assert tracemalloc.get_traced_memory()[1] < n * n * 8 / 4
    tracemalloc.stop()
    few = rows[rows.item_id < 15]
    items, y, mean, index = fo._panel(few, periods, 12)
    e = y - mean[:, None] * index[np.arange(periods) % 12]
    x, t = e[:, :-1], e[:, 1:]
    now = t @ x.T @ np.linalg.inv(x @ x.T + 10.0 * max(1.0, np.trace(x @ x.T) / 15) * np.eye(15)) @ e[:, -1]
    assert np.allclose(fo.var1(few, periods, 6)[1][:, 0], np.maximum(0.0, mean * index[periods % 12] + now))


def test_neighbour_fold_measures_strips():
    rng = np.random.default_rng(1)
    n = 1500
    y, x = rng.normal(size=(n, 12)), (rng.random((n, 20)) < 0.2).astype(float)
    sizes = []

    def similar(a, b):
        sizes.append(len(a) * len(b))
        return si.masked_correlation(a, b)

    rows = factors.neighbour_fold(np.arange(n), y, x, np.arange(n) % 5 == 0, similar, (2,), ("pls",), 20, 3)
    assert len(rows) == 2 * n // 5 and max(sizes) <= 64 * n
    d = np.round(rng.random((40, n)), 2)  # many ties
    want = [{int(j) for j in [j for j in np.lexsort((np.arange(n), row)) if j != i][:20]} for i, row in enumerate(d)]
    assert factors.nearest_of(lambda rows: d[rows], np.arange(40), np.arange(n), 20) == want


def test_moments_are_fetched_by_columns(spark, monkeypatch):
    x = spark.createDataFrame([(i, t, 1.0 + i) for i in range(6) for t in "abc" if (i + ord(t)) % 2], "item_id long, token string, weight double")
    y = spark.createDataFrame([(i, [float(i), 1.0]) for i in range(6)], "item_id long, t array<double>")
    xtx, xty, sums = rg.crossproducts(x, y, rg.folds(y, 3))
    want = {(r["fold"], r["a"], r["b"]): r["s"] for r in xtx.collect()}
    monkeypatch.setattr(type(xtx), "collect", lambda self, own=type(xtx).collect: own(self) if "b" not in self.columns else pytest.fail("a Row for each product"))
    m = rg.Moments(xtx, xty, sums)
    at = {t: i for i, t in enumerate(m.tokens)}
    assert all(m.s[f][at[a], at[b]] == m.s[f][at[b], at[a]] == s for (f, a, b), s in want.items())
    assert sum((s != 0).sum() for s in m.s.values()) == sum(1 + (a != b) for _, a, b in want)


def test_calendar_follows_the_orders(spark, tmp_path):
    pd.DataFrame({"o_orderdate": pd.to_datetime(["1995-02-01", "1995-05-31"]).astype("datetime64[us]")}).to_parquet(tmp_path / "orders.parquet")
    assert sorted(r["n"] for r in QUERIES["recursive_calendar"](spark, str(tmp_path)).collect()) == [1, 2, 3, 4, 5]
    assert differences(QUERIES["recursive_calendar"], ORACLE_SQL["recursive_calendar"], spark, SMALL) == []


def test_missing_tolerant_regression_is_dealt_out(spark):
    rng = np.random.default_rng(6)
    n, periods = 40, 7
    x = (rng.random((n, 5)) < 0.5) * rng.random((n, 5))
    x[3] = 0
    y = x @ rng.normal(size=(5, periods)) + 0.1 * rng.normal(size=(n, periods))
    y[rng.random(y.shape) < 0.3] = np.nan
    y[7], y[:, 0] = np.nan, np.where(np.arange(n) == 7, np.nan, 1.0)  # an item without sales
    rows = [(i, p + 3, float(v)) for (i, p), v in np.ndenumerate(y) if not np.isnan(v)]
    s = spark.createDataFrame(rows, "item_id long, period int, value double").repartition(5)
    f = spark.createDataFrame([(i, f"t{j}", float(v)) for (i, j), v in np.ndenumerate(x) if v], "item_id long, token string, weight double")
    keep = np.arange(n) != 7
    want = pls_missing(x[keep], y[keep], 3)
    df = pls_missing_block(s, f, 3)
    got = df.toPandas().pivot(index="item_id", columns="period", values="fitted")
    assert got.index.tolist() == np.arange(n)[keep].tolist() and np.allclose(got.to_numpy(), want, atol=1e-6)
    assert not any("FlatMapGroups" in line for line in plan_of(df))


@pytest.mark.parametrize("gaps", [0.0, 0.4])
def test_trials_need_no_pairs(spark, gaps, monkeypatch):
    s = series_of(spark, gaps=gaps)
    spec = GroupingSpec(k=2, low=2, lam=0.5)
    d = si.to_distance(si.pair_blocks(s)).withColumn("block", F.lit("all"))
    want = gr.by_block(d, None, spec, methods=("random", "relocate"), trials=3).collect()
    monkeypatch.setattr(gr, "BLOCK_ITEMS", 5)  # no block is refused
    found = gr.trials_of_series(s, spec, trials=3)
    assert not any("FlatMapGroupsInArrow" in x for x in plan_of(found))
    got = found.collect()
    assert sorted((r["method"], r["item_id"], r["group_id"], r["moves"]) for r in got) == sorted((r["method"], r["item_id"], r["group_id"], r["moves"]) for r in want)
    ends = lambda rows: {r["method"]: (r["trace"][0], r["trace"][-1]) for r in rows}
    assert all(ends(got)[k] == pytest.approx(v, rel=1e-6) for k, v in ends(want).items())


def test_crossproducts_join_no_cells(spark):
    from panelgroup.plans import regress as rg

    rng = np.random.default_rng(8)
    x = rng.integers(0, 3, (40, 6)).astype(float)
    t = rng.random((40, 2))
    cells = spark.createDataFrame([(i, f"w{j}", float(x[i, j])) for i in range(40) for j in range(6) if x[i, j] and i], "item_id long, token string, weight double")
    scores = spark.createDataFrame([(i, t[i].tolist()) for i in range(38)], "item_id long, t array<double>")
    products = rg.crossproducts(cells, scores, rg.folds(scores, 3))
    assert all("Join" not in df._jdf.queryExecution().executedPlan().toString() for df in products)
    m = rg.Moments(*products)
    x[0] = 0
    assert sum(m.n.values()) == 38 and np.allclose(sum(m.s.values()), x[:38].T @ x[:38]) and np.allclose(sum(m.c.values()), x[:38].T @ t[:38]) and np.allclose(sum(m.x.values()), x[:38].sum(0)) and np.allclose(sum(m.y.values()), t[:38].sum(0))


def test_scores_of_rows_with_gaps():
    from panelgroup.plans import embedding as em

    rng = np.random.default_rng(9)
    y, w, mu = np.where(rng.random((50, 9)) < 0.3, np.nan, rng.random((50, 9))), rng.random((9, 3)), rng.random(9)
    z, c = em._posterior(w, mu, 0.2, y)
    for row, mean, cov in zip(y, z, c, strict=True):
        at = ~np.isnan(row)
        inverse = np.linalg.inv(w[at].T @ w[at] + 0.2 * np.eye(3))
        assert np.allclose(mean, inverse @ w[at].T @ (row - mu)[at]) and np.allclose(cov, 0.2 * inverse)


def built_series(monkeypatch) -> list:
    """Gets an entry for each series that is packed anew."""
    found, own = [], si.packed
    monkeypatch.setattr(si, "packed", lambda series, block=None: (None if "periods" in series.columns else found.append(series)) or own(series, block))
    return found


def test_distances_to_medoids_join_no_cells(spark, monkeypatch):
    s = series_of(spark)
    few = spark.createDataFrame([(7, 0), (8, 3), (9, 901)], "group_id int, medoid long")
    found = si.to_few(s, few)
    assert found.schema["group_id"].dataType == few.schema["group_id"].dataType and not any(re.search(r"Join.*period", x) for x in plan_of(found))
    pairs = si.symmetric(si.to_distance(si.pearson(s))).join(few.withColumnRenamed("medoid", "q"), "q")
    want = {(r["p"], r["group_id"]): r["d"] for r in pairs.collect()}
    got = {(r["item_id"], r["group_id"]): r["d"] for r in found.collect()}
    assert want.keys() == got.keys() and all(got[k] == pytest.approx(v) for k, v in want.items())
    assert si.to_few(s, few.where("medoid > 999")).count() == 0
    built = built_series(monkeypatch)
    QUERIES["medoid_cost"](spark, SMALL)
    assert len(built) == 1


def test_start_builds_one_series(spark, monkeypatch):
    built = built_series(monkeypatch)
    assert QUERIES["initial_grouping"](spark, SMALL).count() >= 10
    assert len(built) == 1


def test_quality_after_a_move_needs_one_series(spark, monkeypatch):
    from panelgroup.plans import steps as st

    s = series_of(spark, periods=24, gaps=0.7)
    m = s.select("item_id").distinct().select("item_id", (F.col("item_id") % 3).alias("group_id"))
    own = s.toPandas()
    counts = own.assign(slot=own.period % 12, group=own.item_id % 3)
    total = counts.groupby(["group", "slot"]).size().unstack(fill_value=0)
    after = {i: (total.loc[i % 3] - counts[counts.item_id == i].groupby("slot").size().reindex(range(12), fill_value=0)).min() for i in own.item_id.unique()}
    sums = si.group_sums(s, m)
    free = {r["item_id"]: r["wt"] for r in st.weights(sums, m, s, 0, 1000, 0).collect()}
    need = sorted(after.values())[len(after) // 2]
    got = {r["item_id"]: r["wt"] for r in st.weights(sums, m, s, 0, 1000, int(need)).collect()}
    assert got == {i: wt if after[i] >= need else 0.0 for i, wt in free.items()} and len(set(got.values())) > 1
    built = built_series(monkeypatch)
    QUERIES["relocation_weights_quality"](spark, SMALL)
    assert len(built) == 1


def test_chunks_hold_whole_items_in_few_bytes(spark):
    rows = [(i, p, float((i * 7 + p * 3) % 150)) for i in range(600) for p in range(83) if i % 9 or p % 4]
    s = spark.createDataFrame(rows, "item_id long, period int, value double")
    extra = spark.createDataFrame([(i, [i % 3, 5]) for i in range(0, 600, 2)], "item_id long, groups array<long>")
    chunks = si._tile_pairs(s, 200, None, extra).toPandas()
    tiles = chunks.tile.nunique()
    assert sum(len(x) for c in ("head", "periods", "cells") for x in chunks[c]) < len(rows) * tiles * 2 + 1000 * len(chunks)  # 12 bytes a cell as they were
    own = si._tile_rows(chunks[chunks.a == chunks.b])
    assert sorted(own.item_id) == list(range(600))
    assert [(i, int(p), v) for i, ps, vs in sorted(zip(own.item_id, own.periods, own["values"], strict=True), key=lambda r: r[0]) for p, v in zip(ps, vs, strict=True)] == rows
    assert all((g is None) == bool(i % 2) and (g is None or list(g) == [i % 3, 5]) for i, g in zip(own.item_id, own.groups, strict=True))


def test_medoids_are_assigned_from_one_series(spark, monkeypatch):
    built = built_series(monkeypatch)
    QUERIES["medoid_assign"](spark, SMALL)
    assert len(built) == 1


def test_membership_sums_no_sales(spark, tmp_path):
    from panelgroup.queries import base

    spark.sql("""SELECT CAST(k AS LONG) AS l_suppkey, CAST(d AS TIMESTAMP_NTZ) AS l_shipdate, CAST(x AS DOUBLE) AS l_quantity FROM VALUES
      (1, '1995-02-01', '1'), (2, null, '1'), (3, '1995-02-01', null), (null, '1995-02-01', '1'), (5, '1996-02-01', 'NaN') AS t(k, d, x)""").write.parquet(str(tmp_path / "lineitem.parquet"))
    members = base.mem(spark, str(tmp_path))
    assert not any("sum(" in x for x in plan_of(members))
    assert sorted(r["item_id"] for r in members.collect()) == sorted(r["item_id"] for r in base.sm(spark, str(tmp_path)).select("item_id").distinct().collect()) == [1, 5]


def test_var_needs_no_task_with_a_group(spark, monkeypatch):
    rng = np.random.default_rng(3)
    rows = [(i, p, float(rng.random() * 9)) for i in range(70) for p in range(2 * (i % 3), 30) if rng.random() < 0.6] + [(999, 4, 0.0)]
    s = spark.createDataFrame(rows, "item_id long, period int, value double")
    m = s.select("item_id").distinct().select("item_id", (F.col("item_id") % 3).alias("group_id"))
    monkeypatch.setattr(si, "TILE", 10)
    own = pd.DataFrame(rows, columns=["item_id", "period", "value"])
    want = {}
    for _, part in own.groupby(own.item_id % 3):
        items, yhat = fo.var1(part, 30, 4)
        want |= {(int(i), k + 1): y for i, row in zip(items, yhat, strict=True) for k, y in enumerate(row)}
    found = fo.run(s, m, 30, 4, "var")
    got = {(r["item_id"], r["step"]): r["yhat"] for r in found.collect()}
    assert got.keys() == want.keys() and all(got[k] == pytest.approx(v) for k, v in want.items())
    assert sum("FlatMapGroups" in x for x in plan_of(found)) == 1  # sums of periods, not series


def test_shifts_read_a_packed_series(spark):
    assert not any("lineitem" in x for x in plan_of(QUERIES["outlier_sensitivity"](spark, SMALL)))  # built once, before


def test_ranks_are_made_in_the_tiles(spark):
    assert not any("Window" in x for x in plan_of(QUERIES["spearman_pairs"](spark, SMALL)))
    s = series_of(spark)
    want = {(r["p"], r["q"]): r["r"] for r in si.spearman(s).collect()}
    got = {(r["p"], r["q"]): r["r"] for r in si.pair_blocks(s, tile=7, kind="spearman").collect()}
    assert want.keys() == got.keys() and all(got[k] is None if r is None else got[k] == pytest.approx(r) for k, r in want.items())


def test_predictions_fetch_one_fold(spark, monkeypatch):
    from panelgroup.queries import methods

    made = []
    monkeypatch.setattr(methods.rg, "Moments", lambda *frames, own=rg.Moments: made.append(own(*frames)) or made[-1])
    found = {(r["kind"], r["item_id"]): r["t"] for r in QUERIES["regressor_predictions"](spark, SMALL).collect()}
    assert made[0].folds == [0]
    x, scores, m = methods._moments(spark, SMALL)
    assert len(m.folds) == 10
    want = rg.predict(x, *rg.fit("ridge", m, alpha=5.0)).collect()
    assert len(found) == 3 * len(want) and all(found["ridge", r["item_id"]] == pytest.approx(r["t"], abs=1e-6) for r in want)


def test_swap_gains_build_one_series(spark, monkeypatch):
    built = []
    monkeypatch.setattr(si, "checkpointed", lambda df, own=si.checkpointed: built.append(df) or own(df))
    QUERIES["kl_swap_gains"](spark, SMALL)
    assert len(built) == 1


def test_neighbour_fold_copies_no_features():
    rng = np.random.default_rng(4)
    n, tokens = 2500, 900
    x, y = (rng.random((n, tokens)) < 0.02).astype(float), rng.normal(size=(n, 12))
    tracemalloc.start()
    rows = factors.neighbour_fold(np.arange(n), y, x, np.arange(n) % 10 == 0, si.masked_correlation, (2,), ("pls",), 20, 3)
    assert tracemalloc.get_traced_memory()[1] < 2 * tokens * tokens * 8 + x.nbytes
    tracemalloc.stop()
    assert len(rows) == 2 * n // 10


def test_significant_pairs_read_a_packed_series(spark):
    assert not any("lineitem" in x for x in plan_of(QUERIES["significant_pairs"](spark, SMALL)))


def test_distance_pairs_read_a_packed_series(spark):
    assert not any("lineitem" in x for x in plan_of(QUERIES["distance_pairs"](spark, SMALL)))


def test_distances_are_rounded_without_decimals(spark):
    assert not any("round(" in x for x in plan_of(QUERIES["distance_pairs"](spark, SMALL)))
    values = [None, 0.0, 2.0, 1.0, 0.0078125, 1.2345675, 1.9999995, 4.9e-7, *np.random.default_rng(3).uniform(0, 2, 20_000).tolist()]
    rows = spark.createDataFrame([(x,) for x in values], "d double").select("d", si.rounded("d", 6).alias("own"), F.round("d", 6).alias("want"))
    assert rows.where("not own <=> want").count() == 0


def _odd_series(n: int, periods: int = 24, seed: int = 6) -> np.ndarray:
    """Counts of which some have gaps of their own, a third lacks the last period, and some are constant, empty or have one cell."""
    rng = np.random.default_rng(seed)
    y = rng.poisson(5, (n, periods)).astype(float)
    y[rng.random(n) < 0.33, -1] = np.nan
    some = rng.random(n) < 0.1
    y[some] = np.where(rng.random((some.sum(), periods)) < 0.5, np.nan, y[some])
    y[3:6], y[7], y[9, 1:] = 2.0, np.nan, np.nan
    y[11, :-1] = 4.0
    return y


@pytest.mark.parametrize("na", [1.0, 0.5])
def test_sums_of_distances_need_no_pairs(na, monkeypatch):
    y = _odd_series(300)
    d = gr.Correlations(y, na=na)
    whole = d[:, list(range(300))]
    r, n = si.masked_correlation(y, y)
    want = np.where(np.isnan(r) | (n < 3), na, 1 - r)
    np.fill_diagonal(want, 0)
    assert np.allclose(whole, want, atol=1e-6)
    m = np.random.default_rng(2).random((300, 3))
    assert np.allclose(d @ m, want @ m, atol=1e-4)
    rows, items = np.arange(0, 300, 2), np.array([7, 4, 11, 4, *range(20, 90), 20])
    assert np.allclose(d.sums(rows, items, np.tile(m, (1, 2))[: len(items)]), want[np.ix_(rows, items)] @ np.tile(m, (1, 2))[: len(items)], atol=1e-4)
    measured, own = [], gr._Rows.to
    monkeypatch.setattr(gr._Rows, "to", lambda self, items: measured.append(len(self) * len(items)) or own(self, items))
    gr.Correlations(y[(~np.isnan(y)).all(1)]) @ np.ones((int((~np.isnan(y)).all(1).sum()), 2))
    assert sum(measured) == 0


@pytest.mark.parametrize("k", [2, 3, 7])
def test_sleeping_items_change_no_move(k, monkeypatch):
    y = _odd_series(700)
    y = y[gr.with_partner(y, 3)]
    n, counts = len(y), np.ones((len(y), 12), np.int64)
    d = gr.Correlations(y)
    dense = d[:, list(range(n))]
    measured, own = [], gr._Rows.to
    monkeypatch.setattr(gr._Rows, "to", lambda self, items: measured.append(len(self) if len(items) == 1 else 0) or own(self, items))
    monkeypatch.setattr(g, "PART", 0.1)  # items sleep, however few there are
    moves = 0
    for seed in (1, 2):
        spec = GroupingSpec(k=k, low=n // k - 40, high=n // k + 60, need=5, trace_every=7, seed=seed)
        start = g.random_groups(n, spec)
        want, got = g.relocate(dense, start, counts, spec), g.relocate(d, start, counts, spec)
        assert want.moves == got.moves > 100 and (want.member == got.member).all() and np.allclose(want.trace, got.trace, rtol=1e-6)
        moves += got.moves
    assert sum(measured) < 0.9 * n * moves  # of the items that slept, none was measured for a move


def test_neighbour_fold_measures_pieces_of_both_sides():
    rng = np.random.default_rng(5)
    n, tokens = 40_000, 30
    y = rng.normal(size=(n, 40))
    y[rng.random(y.shape) < 0.3] = np.nan
    x = (rng.random((n, tokens)) < 0.2).astype(float)
    i, j = np.nonzero(x)
    cells = factors.Features(np.bincount(i, minlength=n), j, x[i, j], tokens)
    held = np.arange(n) % 625 == 0
    tracemalloc.start()
    rows = factors.neighbour_fold(np.arange(n), y, cells, held, si.masked_correlation, (2,), ("pls", "ridge"), 20, 3)
    assert tracemalloc.get_traced_memory()[1] < 6 * y.nbytes
    tracemalloc.stop()
    assert rows == factors.neighbour_fold(np.arange(n), y, x, held, si.masked_correlation, (2,), ("pls", "ridge"), 20, 3)
    r, both = si.masked_correlation(y[held], y)
    d = np.where(both < 3, np.inf, np.where(np.isnan(r), 1.0, np.round(1 - r, 9)))
    d[np.arange(held.sum()), np.flatnonzero(held)] = np.inf
    own = lambda rows, columns: d[rows, columns]
    assert (factors._nearest(own, np.flatnonzero(held), np.arange(n), 20) == np.lexsort((np.tile(np.arange(n), (len(d), 1)), d))[:, :20]).all()


def test_tasks_of_the_neighbour_study_get_compressed_chunks(spark):
    from panelgroup.plans import workloads as wl

    plan = "".join(plan_of(QUERIES["w3_regressor_sweep"](spark, SMALL)))
    assert "CoGroup" not in plan and "MapInArrow" in plan and "FlatMapGroupsInArrow" in plan
    rng = np.random.default_rng(9)
    series = [(i, p, float(rng.integers(1, 9))) for i in range(60) for p in range(8) if rng.random() < 0.6 or p == 2]
    own = [(i, f"t{j}", float(rng.random())) for i in range(1, 60) for j in rng.choice(9, 3, replace=False)]  # one item has no token
    s = spark.createDataFrame(series, "item_id long, period int, value double").withColumn("block", F.lit("a")).withColumn("fold", (F.col("item_id") % 3).cast("int"))
    f = spark.createDataFrame(own, "item_id long, token string, weight double")
    y = s.groupBy("block", "item_id", "fold").agg(F.collect_list(F.struct("period", "value")).alias("c")).select("block", "item_id", "fold", F.col("c.period").alias("periods"), F.col("c.value").alias("values"))
    x = f.groupBy("item_id").agg(F.collect_list("token").alias("token"), F.collect_list("weight").alias("weight"))
    chunks = si.compressed(y.join(x, "item_id", "left").repartition(4)).collect()
    assert len(chunks) > 1
    ids, fold, values, features = wl.block_of_chunks([(bytes(c["head"]), bytes(c["periods"]), bytes(c["cells"])) for c in chunks])
    want = wl.dense_block(s.toPandas(), f.toPandas())
    assert (ids == want[0]).all() and (fold == ids % 3).all() and np.array_equal(values, want[1], equal_nan=True) and np.array_equal(features[:], want[2]) and np.array_equal(features[np.array([7, 3])], want[2][[7, 3]])
