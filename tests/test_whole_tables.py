"""Queries look at every row of a table, also beyond the sizes of the smallest test data."""

import inspect

import numpy as np
import pandas as pd
import pytest
from pyspark.sql import functions as F

from panelgroup.functions import grouping as g
from panelgroup.operators import features as fe
from panelgroup.operators import significance as sg
from panelgroup.operators import similarity as si
from panelgroup.plans import grouping as gr
from panelgroup.plans import workloads as wl
from panelgroup.plans.neighbors import nearest
from panelgroup.queries import QUERIES
from panelgroup.queries.base import dist, toks
from panelgroup.sources import tables as tb

N = 700


@pytest.fixture(scope="module")
def vectors(tmp_path_factory):
    """Ids from 0 to 1398; ids 300 to 309 repeat one vector."""
    x = np.random.default_rng(3).normal(size=(N, 64)).astype(np.float32)
    x[150:155] = x[150]
    ids = np.arange(N) * 2
    at = tmp_path_factory.mktemp("vectors")
    pd.DataFrame({"vec_id": ids, "embedding": list(x), "label": (np.arange(N) % 10).astype(np.int32)}).to_parquet(at / "embeddings.parquet")
    return str(at), ids, x.astype(float)


def brute(ids, x, k):
    d = np.round(np.sqrt(((x[:, None] - x[None]) ** 2).sum(-1)), 9)
    np.fill_diagonal(d, np.inf)
    return {(int(i), r + 1, int(ids[j])) for i, row in zip(ids, d, strict=True) for r, j in enumerate(np.lexsort((ids, row))[:k])}


def triples(df):
    return {(r["item_id"], r["rank"], r["other_id"]) for r in df.collect()}


def test_neighbors_of_all_vectors(spark, vectors):
    sf, ids, x = vectors
    want = brute(ids, x, 5)
    assert triples(QUERIES["embedding_neighbors"](spark, sf)) == want
    v = spark.createDataFrame([(int(i), row.tolist()) for i, row in zip(ids, x, strict=True)], "item_id long, t array<double>")
    assert triples(nearest(v, 5, tile=150)) == want


def test_lsh_holds_all_vectors(spark, vectors):
    sf, ids, _ = vectors
    assert {r["item_id"] for r in QUERIES["embedding_neighbors_lsh"](spark, sf).collect()} == set(ids.tolist())
    assert QUERIES["lsh_recall"](spark, sf).first()["n"] == 5 * N


def test_group_queries_take_all_vectors(spark, vectors):
    sf, ids, x = vectors
    assert QUERIES["centroid_step"](spark, sf).count() == N
    label = ids % 10
    own = {r["group_id"]: r["cost"] for r in QUERIES["cost_from_moments"](spark, sf).collect()}
    for c in own:
        y = x[label == c]
        assert own[c] == pytest.approx(((y[:, None] - y[None]) ** 2).sum(), rel=1e-9)
    assert [r["n"] for r in QUERIES["w9_scaling"](spark, sf).orderBy("n").collect()] == [100, 200, 400, N]


def test_engines_of_all_vectors(spark, vectors):
    sf, ids, x = vectors
    rows = {r["engine"]: r for r in QUERIES["w16_batched_vs_block"](spark, sf).collect()}
    want = g.cost(((x[:, None] - x[None]) ** 2).sum(-1), g.one_hot(ids % 8, 8))
    assert rows["batched"]["cost_start"] == pytest.approx(want) and rows["block"]["cost_start"] == pytest.approx(want)
    label, trace = g.kmeans(x, g.farthest_label(x, 10), 10)
    r = QUERIES["w17_embedding_groups"](spark, sf).first()
    purity = sum(np.bincount(np.arange(N)[label == c] % 10).max() for c in np.unique(label)) / N
    assert r["iterations"] == len(trace) and r["last"] == pytest.approx(trace[-1]) and r["purity"] == pytest.approx(purity)


def test_points_act_as_their_matrix():
    x = np.random.default_rng(5).normal(size=(60, 4))
    for squared in (False, True):
        d = ((x[:, None] - x[None]) ** 2).sum(-1)
        d = d if squared else np.sqrt(d)
        spec = g.GroupingSpec(k=4, low=5, high=60)
        start, none = g.random_groups(60, spec), np.zeros((60, 12), np.int64)
        a, b = g.relocate(d, start, none, spec), g.relocate(g.Points(x, squared, most=100), start, none, spec)
        assert a.moves == b.moves and (a.member == b.member).all()


def test_kmeans_of_equal_points(spark):
    v = spark.createDataFrame([(i, [1.0, 2.0]) for i in range(6)], "item_id long, t array<double>")
    found, trace = gr.kmeans(v, 3)
    assert {r["group_id"] for r in found.collect()} == {0} and trace[-1] == 0


SF2 = "/root/testdata/sf0.01"


def test_text_pairs_of_all_parts(spark, sf):
    f = fe.tfidf(toks(spark, sf))
    want = {(r["p"], r["q"]): r["r"] for r in fe.cosine(f).collect()}
    assert max(q for _, q in want) > 150
    for got in (QUERIES["cosine_pairs"](spark, sf), fe.cosine_tiles(f, tile=40)):
        own = {(r["p"], r["q"]): r["r"] for r in got.collect()}
        assert own.keys() == want.keys() and all(abs(own[x] - want[x]) < 1e-6 for x in want)
    near = triples(si.top_k(fe.cosine(f).select("p", "q", (1 - F.col("r")).alias("d"))))
    assert triples(QUERIES["text_neighbors"](spark, sf)) == near == triples(fe.cosine_tiles(f, 20, tile=40))


def test_tokens_without_weight_count_as_shared(spark):
    f = spark.createDataFrame([(1, "a", 0.0), (1, "b", 1.0), (2, "a", 0.0), (2, "c", 1.0), (3, "b", 1.0)], "item_id long, token string, weight double")
    assert sorted(map(tuple, fe.cosine_tiles(f).collect())) == sorted(map(tuple, fe.cosine(f).collect())) == [(1, 2, 0.0), (1, 3, 1.0)]


def test_permutation_of_all_parts(spark, sf):
    s = tb.part_months(spark, sf).where("item_id between 50 and 75")
    key = lambda df: sorted(map(tuple, df.select("p", "q", "overlap", "p_upper", "sig").collect()))
    want = key(sg.permutation(s, si.pearson(s, min_overlap=3), draws=20))
    assert want and key(sg.permutation_tiles(s, draws=20, tile=7)) == want
    assert QUERIES["permutation_significance"](spark, sf).agg(F.max("p")).first()[0] > 60


def test_missing_regression_of_all_parts(spark, sf):
    fitted = QUERIES["pls_missing"](spark, sf).select("item_id").distinct()
    assert fitted.exceptAll(tb.planted_months(spark, sf).select("item_id").distinct()).isEmpty() and fitted.count() == tb.planted_months(spark, sf).select("item_id").distinct().count() > 150


def test_steps_and_companions_take_all_rows(spark):
    assert QUERIES["json_props"](spark, SF2).count() == 10_000
    assert QUERIES["map_tokens"](spark, SF2).select("item_id").distinct().count() == 2000
    assert QUERIES["kl_swap_gains"](spark, SF2).count() > 24 * 24


def test_swaps_of_all_suppliers_but_medoids(spark, sf):
    """Supplier 0 is a candidate too. Brute force over every swap, missing distances neither near nor costly."""
    d = {}
    for r in dist(spark, sf).collect():
        d[r["p"], r["q"]] = d[r["q"], r["p"]] = r["d"]
    items = sorted({p for p, _ in d})
    assert 0 in items
    want = {}
    for group in range(3):
        for c in set(items) - {1, 2, 3}:
            medoids = [c if m == group + 1 else m for m in (1, 2, 3)]
            slot = {i: min((round(0.0 if i == m else d[i, m], 9), s) for s, m in enumerate(medoids) if i == m or (i, m) in d)[1] for i in items if any(i == m or (i, m) in d for m in medoids)}
            want[group, c] = sum(d.get((i, j), 0.0) for i in slot for j in slot if slot[i] == slot[j])
    own = {(r["group_id"], r["candidate"]): r["cost"] for r in QUERIES["pam_swap_gains"](spark, sf).collect()}
    assert own.keys() == want.keys() and all(own[x] == pytest.approx(want[x], abs=1e-6) for x in want)


def test_document_groups_take_all_documents(spark):
    docs = tb.read_table(spark, SF2, "documents", "doc_id", "text")
    near = QUERIES["w18_document_groups"](spark, SF2).first()
    assert near["pairs"] >= 5 * docs.where("doc_id >= 200").count()


def test_studies_have_the_listed_categories_folds_dimensions_and_seeds(spark, sf, monkeypatch):
    asked = {}
    for study in ("neighbor_study", "convergence", "forecast_study"):
        def spy(*args, study=study, real=inspect.signature(getattr(wl, study)), **kwargs):
            bound = real.bind(*args, **kwargs)
            bound.apply_defaults()
            asked.setdefault(study, []).append(bound.arguments)

        monkeypatch.setattr(wl, study, spy)
    for name in ("w2_neighbor_overlap", "w3_regressor_sweep", "w5_convergence_relocate", "w6_convergence_baselines", "w7_forecast_table"):
        QUERIES[name](spark, sf)
    w2, w3 = asked["neighbor_study"]
    assert w2["n_categories"] == w3["n_categories"] == 4 and w2["folds"] == w3["folds"] == 10 and w3["dims"] == (2, 5, 10, 20, 50)
    assert all(len(x["seeds"]) >= 5 for x in asked["convergence"]) and asked["forecast_study"][0]["n_categories"] == 4


def test_item_errors_of_four_categories(spark, sf):
    parts = wl.categories(spark, sf).count()
    assert wl.categories(spark, sf, 2).count() < QUERIES["w8_item_errors"](spark, sf).agg(F.sum("items")).first()[0] <= parts
