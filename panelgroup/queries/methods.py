"""Set-up, similarity, features, embedding, grouping steps, baselines, forecasts and measures."""

from __future__ import annotations

import numpy as np
from pyspark.sql import functions as F

from ..functions.student import critical_r
from ..operators import accuracy as ac
from ..operators import features as fe
from ..operators import objective as ob
from ..operators import series as se
from ..operators import significance as sg
from ..operators import similarity as si
from ..plans import embedding as em
from ..plans import forecast as fo
from ..plans import regress as rg
from ..plans import steps as st
from ..sources import tables as tb
from ..sources.scratch import checkpointed
from .base import dist, mem, mem2, query, r6, sim, sm, toks, vec

# A: set-up and group functions
@query("sales_series_week", "SELECT item_id, period, value FROM sw", "sw")
def _(spark, sf):
    return tb.supplier_weeks(spark, sf)


@query("sales_series_month", "SELECT item_id, period, value FROM pm", "pm")
def _(spark, sf):
    return tb.part_months(spark, sf)


@query("dense_grid", "SELECT i.item_id, CAST(c.period AS INT) AS period, s.value FROM (SELECT DISTINCT item_id FROM sm) i CROSS JOIN (SELECT unnest(range(a, b + 1)) AS period FROM (SELECT min(period) AS a, max(period) AS b FROM sm)) c LEFT JOIN sm s ON s.item_id = i.item_id AND s.period = c.period", "sm")
def _(spark, sf):
    s = sm(spark, sf)
    return se.densify(s, se.calendar(s))


@query("in_life_zero_fill", "SELECT l.item_id, CAST(l.period AS INT) AS period, coalesce(pm.value, 0e0) AS value FROM (SELECT item_id, unnest(range(a, b + 1)) AS period FROM (SELECT item_id, min(period) AS a, max(period) AS b FROM pm GROUP BY 1)) l LEFT JOIN pm ON pm.item_id = l.item_id AND pm.period = l.period", "pm")
def _(spark, sf):
    return se.fill_in_life(tb.part_months(spark, sf))


@query("new_items", "SELECT p_partkey AS item_id, CAST(0 AS BIGINT) AS n_obs FROM part WHERE p_partkey NOT IN (SELECT item_id FROM pm WHERE period < 6)", "pm")
def _(spark, sf):
    items = tb.read_table(spark, sf, "part", "p_partkey").select(F.col("p_partkey").alias("item_id"))
    return se.split_by_history(tb.part_months(spark, sf).where("period < 6"), items, 1).where("not has_history").select("item_id", "n_obs")


@query("sufficient_items", "SELECT p_partkey AS item_id, count(pm.period) AS n_obs, count(pm.period) >= 24 AS has_history FROM part LEFT JOIN pm ON item_id = p_partkey GROUP BY 1", "pm")
def _(spark, sf):
    items = tb.read_table(spark, sf, "part", "p_partkey").select(F.col("p_partkey").alias("item_id"))
    return se.split_by_history(tb.part_months(spark, sf), items, 24)


@query("consistent_sellers", "SELECT item_id, count(*) AS n_obs, CAST(max(period) - min(period) + 1 AS BIGINT) AS span FROM pm GROUP BY 1 HAVING count(*) >= 24 AND max(period) - min(period) + 1 >= 60", "pm")
def _(spark, sf):
    return se.consistent_sellers(tb.part_months(spark, sf), 24, 60)


WITHIN = "SELECT m.group_id, 2 * sum(d) AS cost FROM dist JOIN {m} m ON m.item_id = p JOIN {m} n ON n.item_id = q AND n.group_id = m.group_id GROUP BY 1"


@query("grouping_cost", f"SELECT round(w, 6) AS within, e * 0.5e0 AS overlap_charge, round(w + e * 0.5e0, 6) AS total FROM (SELECT sum(cost) AS w FROM ({WITHIN.format(m='mem2')})), (SELECT count(*) - count(DISTINCT item_id) AS e FROM mem2)", "dist", "mem2")
def _(spark, sf):
    return ob.grouping_cost(mem2(spark, sf), sm(spark, sf), 0.5).select(F.round("within", 6).alias("within"), "overlap_charge", F.round("total", 6).alias("total"))


@query("within_dissimilarity", f"SELECT group_id, round(cost, 6) AS cost FROM ({WITHIN.format(m='mem')})", "dist", "mem")
def _(spark, sf):
    return ob.within_series(mem(spark, sf), sm(spark, sf)).select("group_id", *r6("cost"))


@query("cost_from_moments", "SELECT group_id, round(sum(2 * (n * q - s * s)), 6) AS cost FROM (SELECT group_id, dim, count(*) AS n, sum(x) AS s, sum(x * x) AS q FROM dims GROUP BY 1, 2) GROUP BY 1", "dims")
def _(spark, sf):
    v = vec(spark, sf)
    return ob.cost_from_moments(v, v.select("item_id", "group_id")).select("group_id", *r6("cost"))


@query("feasibility_report", "WITH m AS (SELECT s_suppkey AS item_id, CAST(s_suppkey % 7 AS INT) AS g FROM supplier WHERE s_suppkey % 11 <> 0), z AS (SELECT g, count(*) AS n FROM m GROUP BY 1), l AS (SELECT count(*) / 7 AS c FROM supplier) SELECT 'small' AS problem, CAST(g AS BIGINT) AS id FROM z WHERE n < 13 UNION ALL SELECT 'big', g FROM z WHERE n > 13 UNION ALL SELECT 'uncovered', s_suppkey FROM supplier WHERE s_suppkey % 11 = 0")
def _(spark, sf):
    s = tb.read_table(spark, sf, "supplier", "s_suppkey").select(F.col("s_suppkey").alias("item_id"))
    return ob.feasibility(s.where("item_id % 11 <> 0").select("item_id", (F.col("item_id") % 7).cast("int").alias("group_id")), s, 13, 13)


@query("group_quality", "SELECT group_id, CASE WHEN count(*) = 12 THEN min(n) ELSE 0 END AS f FROM (SELECT group_id, period % 12 AS slot, count(*) AS n FROM sm JOIN mem USING (item_id) GROUP BY 1, 2) GROUP BY 1", "sm", "mem")
def _(spark, sf):
    return ob.quality(sm(spark, sf), mem(spark, sf))


@query("group_quality_incremental", "SELECT group_id, min(n) AS f_before, min(n + delta) AS f_after FROM (SELECT group_id, period % 12 AS slot, count(*) AS n, sum(CASE WHEN item_id % 9 = 0 THEN -1 ELSE 0 END) + coalesce(max(g.add), 0) AS delta FROM sm JOIN mem USING (item_id) LEFT JOIN (SELECT CAST((item_id + 1) % 4 AS INT) AS gid, period % 12 AS sl, count(*) AS add FROM sm WHERE item_id % 9 = 0 GROUP BY 1, 2) g ON g.gid = group_id AND g.sl = period % 12 GROUP BY 1, 2) GROUP BY 1", "sm", "mem")
def _(spark, sf):
    m = mem(spark, sf)
    moves = m.where("item_id % 9 = 0").select("item_id", F.col("group_id").alias("old_group"), ((F.col("item_id") + 1) % 4).cast("int").alias("new_group"))
    return ob.quality_after(sm(spark, sf), m, moves)


@query("useful_data", "SELECT count(*) AS cells, round(ln(CAST(count(*) AS DOUBLE)), 6) AS g FROM (SELECT DISTINCT group_id, period FROM sm JOIN mem USING (item_id))", "sm", "mem")
def _(spark, sf):
    return ob.useful_data(sm(spark, sf), mem(spark, sf)).select("cells", *r6("g"))


@query("useful_data_approximate")
def _(spark, sf):
    return ob.useful_data(sm(spark, sf), mem(spark, sf), approximate=True)


TRIAL = "SELECT CAST({k} AS INT) AS k, (SELECT coalesce(2 * sum(d), 0e0) FROM dist WHERE p % {k} = q % {k}) AS cost, (SELECT ln(CAST(count(*) AS DOUBLE)) FROM (SELECT DISTINCT item_id % {k}, period FROM sm)) AS g"


@query("choose_k", ", t AS (" + " UNION ALL ".join(TRIAL.format(k=k) for k in (1, 2, 4, 8)) + ") SELECT k, round(cost, 6) AS cost, round(g, 6) AS g, round(cost / g, 6) AS ratio, k = (SELECT min_by(k, cost / g) FROM t) AS best FROM t", "dist", "sm")
def _(spark, sf):
    return ob.choose_k([(k, mem(spark, sf, k)) for k in (1, 2, 4, 8)], sm(spark, sf)).select("k", *r6("cost", "g", "ratio"), "best")


@query("similarity_total", "SELECT round(sum(2 * r), 6) AS total FROM sim JOIN mem m ON m.item_id = p JOIN mem n ON n.item_id = q AND n.group_id = m.group_id", "sim", "mem")
def _(spark, sf):
    return ob.similarity_total(mem(spark, sf), sm(spark, sf)).select(*r6("total"))


# B: similarity
@query("pearson_pairs", "SELECT p, q, round(r, 6) AS r, overlap FROM sim", "sim")
def _(spark, sf):
    return sim(spark, sf).select("p", "q", *r6("r"), "overlap")


@query("pearson_pairs_tiled", "SELECT p, q, round(r, 6) AS r, overlap FROM sim", "sim")
def _(spark, sf):
    return si.pair_blocks(sm(spark, sf), tile=64).select("p", "q", *r6("r"), "overlap")


SPEAR = "SELECT a.item_id AS p, b.item_id AS q, round(corr(a.value, b.value), 6) AS r, count(*) AS overlap FROM ranked a JOIN ranked b ON a.period = b.period AND a.item_id < b.item_id GROUP BY 1, 2 HAVING count(*) >= 3"


@query("spearman_pairs", SPEAR, "ranked")
def _(spark, sf):
    return si.pair_blocks(sm(spark, sf), kind="spearman").select("p", "q", *r6("r"), "overlap")


@query("spearman_pairs_tiled", SPEAR, "ranked")
def _(spark, sf):
    return si.pair_blocks(sm(spark, sf), tile=64, kind="spearman").select("p", "q", *r6("r"), "overlap")


@query("spearman_pairs_exact", "SELECT p, q, round(corr(rx, ry), 6) AS r, count(*) AS overlap FROM (SELECT p, q, rank() OVER (PARTITION BY p, q ORDER BY x) + (count(*) OVER (PARTITION BY p, q, x) - 1) / 2.0 AS rx, rank() OVER (PARTITION BY p, q ORDER BY y) + (count(*) OVER (PARTITION BY p, q, y) - 1) / 2.0 AS ry FROM pairs) GROUP BY 1, 2 HAVING count(*) >= 3", "pairs")
def _(spark, sf):
    return si.spearman(sm(spark, sf), scope="pair").select("p", "q", *r6("r"), "overlap")


@query("mid_ranks", "SELECT item_id, period, CAST(value AS DOUBLE) AS value FROM ranked", "ranked")
def _(spark, sf):
    return se.mid_ranks(sm(spark, sf))


@query("t_statistic", "SELECT p, q, round(r * sqrt((overlap - 2) / (1e0 - r * r)), 4) AS t FROM sim WHERE overlap > 2 AND round(abs(r), 12) < 1", "sim")
def _(spark, sf):
    return sg.t_statistic(sim(spark, sf)).where("t is not null").select("p", "q", F.round("t", 4).alias("t"))


CRIT = "(SELECT * FROM (VALUES " + ", ".join(f"({s}, {round(critical_r(0.1, s), 9)}e0)" for s in range(3, 121)) + ") AS c(s, rc))"
SIGNED = "CASE WHEN r >= rc THEN 1 WHEN r <= -rc THEN -1 ELSE 0 END"


@query("significant_pairs", f"SELECT p, q, {SIGNED} AS sig, CASE WHEN {SIGNED} = 1 THEN 0e0 ELSE 1e0 END AS d FROM sim LEFT JOIN {CRIT} ON s = overlap", "sim")
def _(spark, sf):
    return si.with_distance(sg.t_test(sim(spark, sf)), "binary").select("p", "q", "sig", "d")


@query("significant_rank_pairs", f"SELECT p, q, {SIGNED} AS sig FROM ({SPEAR.replace('round(corr(a.value, b.value), 6)', 'corr(a.value, b.value)')}) LEFT JOIN {CRIT} ON s = overlap", "ranked")
def _(spark, sf):
    return sg.t_test(si.pair_blocks(sm(spark, sf), kind="spearman")).select("p", "q", "sig")


@query("permutation_significance")
def _(spark, sf):
    return sg.permutation_tiles(tb.part_months(spark, sf), draws=100)


@query("l1_pairs", "SELECT p, q, round(avg(abs(x - y)), 6) AS d, count(*) AS overlap FROM pairs GROUP BY 1, 2", "pairs")
def _(spark, sf):
    return si.minkowski(sm(spark, sf), 1).select("p", "q", *r6("d"), "overlap")


@query("l2_pairs", "SELECT p, q, round(sqrt(avg((x - y) * (x - y))), 6) AS d, count(*) AS overlap FROM pairs GROUP BY 1, 2", "pairs")
def _(spark, sf):
    return si.minkowski(sm(spark, sf), 2).select("p", "q", *r6("d"), "overlap")


@query("series_descriptors", "SELECT item_id, count(*) AS n_obs, round(avg(value), 6) AS mean, round(stddev_pop(value), 6) AS deviation, round(regr_slope(value, CAST(period AS DOUBLE)), 6) AS trend, round(corr(value, b), 6) AS lag_corr FROM (SELECT *, lag(value) OVER (PARTITION BY item_id ORDER BY period) AS b FROM sm) GROUP BY 1", "sm")
def _(spark, sf):
    return se.descriptors(sm(spark, sf)).select("item_id", "n_obs", *r6("mean", "deviation", "trend", "lag_corr"))


DESCRIBED = "SELECT item_id, avg(value) AS mean, stddev_pop(value) AS deviation, regr_slope(value, CAST(period AS DOUBLE)) AS trend, corr(value, b) AS lag_corr FROM (SELECT *, lag(value) OVER (PARTITION BY item_id ORDER BY period) AS b FROM sm) GROUP BY 1"


@query("descriptor_distance", f""", ds AS ({DESCRIBED}), en AS (SELECT avg(mean) AS m1, stddev_pop(mean) AS s1, avg(deviation) AS m2, stddev_pop(deviation) AS s2, avg(trend) AS m3, stddev_pop(trend) AS s3, avg(lag_corr) AS m4, stddev_pop(lag_corr) AS s4 FROM ds),
 z AS (SELECT item_id, coalesce((mean - m1) / s1, 0) AS a, coalesce((deviation - m2) / s2, 0) AS b, coalesce((trend - m3) / s3, 0) AS c, coalesce((lag_corr - m4) / s4, 0) AS d FROM ds, en)
 SELECT x.item_id AS p, y.item_id AS q, round(sqrt((x.a - y.a) ** 2 + (x.b - y.b) ** 2 + (x.c - y.c) ** 2 + (x.d - y.d) ** 2), 6) AS d FROM z x JOIN z y ON x.item_id < y.item_id""", "sm")
def _(spark, sf):
    return si.descriptor_distance(se.descriptors(sm(spark, sf))).select("p", "q", *r6("d"))


@query("distance_pairs", "SELECT p, q, round(1e0 - r, 6) AS one_minus, round(sqrt(2e0 * (1e0 - r)), 6) AS chord FROM sim WHERE r IS NOT NULL", "sim")
def _(spark, sf):
    s = sim(spark, sf).where("r is not null")
    both = si.with_distance(si.with_distance(s, name="one_minus"), "chord", name="chord")
    return both.select("p", "q", *r6("one_minus", "chord", rounded=si.rounded))


HIT = "CASE WHEN item_id % 5 = 0 AND period = 40 THEN value * 50 ELSE value END"
RANK = "rank() OVER (PARTITION BY item_id ORDER BY {v}) + (count(*) OVER (PARTITION BY item_id, {v}) - 1) / 2.0"


@query("outlier_sensitivity", f""", h AS (SELECT item_id, period, value AS v, {HIT} AS w FROM sm), r AS (SELECT item_id, period, v, w, {RANK.format(v="v")} AS rv, {RANK.format(v="w")} AS rw FROM h),
 c AS (SELECT a.item_id AS p, b.item_id AS q, corr(a.v, b.v) AS v, corr(a.w, b.w) AS w, corr(a.rv, b.rv) AS rv, corr(a.rw, b.rw) AS rw FROM r a JOIN r b ON a.period = b.period AND a.item_id < b.item_id GROUP BY 1, 2)
 SELECT 'pearson' AS kind, round(avg(abs(w - v)), 6) AS shift FROM c UNION ALL SELECT 'spearman', round(avg(abs(rw - rv)), 6) FROM c""", "sm")
def _(spark, sf):
    """Mean change of a correlation when one period of every fifth supplier is multiplied by 50."""
    return si.shift_sums(sm(spark, sf), lambda items, periods, y: np.where((items % 5 == 0)[:, None] & (periods == 40)[None], y * 50, y)).select("kind", *r6("shift"))


# C: features
@query("name_ngrams", "SELECT item_id, token FROM grams", "grams")
def _(spark, sf):
    return fe.ngrams(tb.read_table(spark, sf, "part", "p_partkey", "p_name"), "p_partkey", "p_name")


@query("attribute_indicators", "SELECT p_partkey AS item_id, unnest(['p_brand=' || p_brand, 'p_type=' || p_type]) AS token FROM part")
def _(spark, sf):
    return fe.indicators(tb.read_table(spark, sf, "part", "p_partkey", "p_brand", "p_type"), "p_partkey", ["p_brand", "p_type"])


@query("tfidf_features", "SELECT item_id, token, round(weight, 6) AS weight FROM tfidf", "tfidf")
def _(spark, sf):
    return fe.tfidf(toks(spark, sf)).select("item_id", "token", *r6("weight"))


@query("hashed_features", "SELECT item_id, CAST(('0x' || substr(md5(token), 1, 8))::BIGINT % 64 AS VARCHAR) AS token, CAST(count(*) AS DOUBLE) AS weight FROM toks GROUP BY 1, 2", "toks")
def _(spark, sf):
    return fe.hashed(toks(spark, sf), 64)


COSINE = "SELECT a.item_id AS p, b.item_id AS q, sum(a.u * b.u) AS r FROM unit a JOIN unit b ON a.token = b.token AND a.item_id < b.item_id GROUP BY 1, 2"
UNIT = "unit AS (SELECT item_id, token, weight / norm AS u FROM tfidf JOIN (SELECT item_id, sqrt(sum(weight * weight)) AS norm FROM tfidf GROUP BY 1) USING (item_id))"


@query("cosine_pairs", f", {UNIT} SELECT p, q, round(r, 6) AS r FROM ({COSINE})", "tfidf")
def _(spark, sf):
    return fe.cosine_tiles(fe.tfidf(toks(spark, sf))).select("p", "q", *r6("r"))


@query("feature_gram", "SELECT x.token AS a, y.token AS b, round(sum(x.weight * y.weight), 4) AS s FROM tfidf x JOIN tfidf y ON x.item_id = y.item_id AND x.token <= y.token GROUP BY 1, 2", "tfidf")
def _(spark, sf):
    return fe.gram(fe.tfidf(toks(spark, sf))).select("a", "b", F.round("s", 4).alias("s"))


@query("lsi_scores")
def _(spark, sf):
    return em.lsi(fe.tfidf(toks(spark, sf)), 5)


@query("text_neighbors", f", {UNIT}, c AS ({COSINE}) SELECT item_id, rank, other_id FROM (SELECT p AS item_id, q AS other_id, row_number() OVER (PARTITION BY p ORDER BY round(d, 9), q) AS rank FROM (SELECT p, q, 1e0 - r AS d FROM c UNION ALL SELECT q, p, 1e0 - r FROM c)) WHERE rank <= 20", "tfidf")
def _(spark, sf):
    return fe.cosine_tiles(fe.tfidf(toks(spark, sf)), 20).select("item_id", F.col("rank").cast("long").alias("rank"), "other_id")


# D: embedding and regression
@query("centered_series", "SELECT item_id, period, round(value, 6) AS value FROM cent", "cent")
def _(spark, sf):
    return se.center(sm(spark, sf)).select("item_id", "period", *r6("value"))


@query("sales_gram", "SELECT x.period AS a, y.period AS b, round(sum(x.value * y.value), 3) AS s FROM cent x JOIN cent y ON x.item_id = y.item_id AND x.period <= y.period GROUP BY 1, 2", "cent")
def _(spark, sf):
    return em.sales_gram(se.center(sm(spark, sf))).select("a", "b", F.round("s", 3).alias("s"))


@query("gram_error", """, t AS (SELECT item_id, period % 3 AS dim, avg(value) AS x FROM cent GROUP BY 1, 2), a AS (SELECT sum(s * s) AS a FROM (SELECT sum(x.value * y.value) AS s FROM cent x JOIN cent y ON x.item_id = y.item_id GROUP BY x.period, y.period)),
 b AS (SELECT sum(s * s) AS b FROM (SELECT sum(c.value * t.x) AS s FROM cent c JOIN t ON c.item_id = t.item_id GROUP BY c.period, t.dim)), c AS (SELECT sum(s * s) AS c FROM (SELECT sum(x.x * y.x) AS s FROM t x JOIN t y ON x.item_id = y.item_id GROUP BY x.dim, y.dim))
 SELECT round(sqrt(a - 2 * b + c) / sqrt(a), 6) AS error FROM a, b, c""", "cent")
def _(spark, sf):
    s = se.center(sm(spark, sf))
    t = s.groupBy("item_id").agg(*[F.avg(F.when(F.col("period") % 3 == d, F.col("value"))).alias(f"d{d}") for d in range(3)])
    return em.gram_error(s, t.select("item_id", F.array("d0", "d1", "d2").alias("t"))).select(*r6("error"))


@query("pca_scores")
def _(spark, sf):
    s = sm(spark, sf)
    return em.pca(se.center(se.densify(s, se.calendar(s)).fillna(0.0, ["value"])), 5)[0]


@query("ppca_scores")
def _(spark, sf):
    return em.ppca(se.center(tb.planted_months(spark, sf), scale=True), 3, iters=10)[0]


XTY = "SELECT token, CAST(dim AS INT) AS dim, round(sum(weight * y), 4) AS s FROM tfidf JOIN (SELECT item_id, period % 3 AS dim, avg(value) AS y FROM pm GROUP BY 1, 2) USING (item_id) GROUP BY 1, 2"


def _toy_scores(spark, sf):
    """Three numbers per part from its sales: mean value of the months of each residue."""
    s = tb.part_months(spark, sf).groupBy("item_id").agg(*[F.avg(F.when(F.col("period") % 3 == d, F.col("value"))).alias(f"d{d}") for d in range(3)])
    return s.select("item_id", F.array("d0", "d1", "d2").alias("t"))


@query("xty_crossproduct", XTY, "tfidf", "pm")
def _(spark, sf):
    return rg.crossproducts(fe.tfidf(toks(spark, sf)), _toy_scores(spark, sf))[1].where("s is not null").select("token", F.col("dim").cast("int").alias("dim"), F.round("s", 4).alias("s"))


@query("predict_scores", "SELECT item_id, round(1e0 + sum(weight * length(token)), 5) AS t0, round(2e0 + sum(weight * length(token) / 10e0), 5) AS t1 FROM tfidf GROUP BY 1", "tfidf")
def _(spark, sf):
    import numpy as np

    x = fe.tfidf(toks(spark, sf))
    coefficient = {r["token"]: [float(len(r["token"])), len(r["token"]) / 10.0] for r in x.select("token").distinct().collect()}
    return rg.predict(x, coefficient, np.array([1.0, 2.0])).select("item_id", F.round(F.col("t")[0], 5).alias("t0"), F.round(F.col("t")[1], 5).alias("t1"))


def _moments(spark, sf, r: int = 3, folds: bool = True):
    """Features, scores and their moments, by fold or of all items together; a fold has tokens^2 numbers on the driver."""
    s = se.center(tb.planted_months(spark, sf), scale=True)
    scores = em.ppca(s, r, iters=10)[0]
    x = fe.tfidf(toks(spark, sf), "binary")
    return x, scores, rg.Moments(*rg.crossproducts(x, scores, rg.folds(scores) if folds else None))


@query("pls_predictions")
def _(spark, sf):
    x, _, m = _moments(spark, sf)
    return rg.predict(x, *rg.fit("pls", m, components=5))


@query("regressor_predictions")
def _(spark, sf):
    x, _, m = _moments(spark, sf, folds=False)
    out = None
    for kind, options in (("ridge", {"alpha": 5.0}), ("lasso", {"alpha": 0.05}), ("pcr", {"components": 10})):
        own = rg.predict(x, *rg.fit(kind, m, **options)).withColumn("kind", F.lit(kind))
        out = own if out is None else out.unionByName(own)
    return out


@query("ols_coefficients", """, x AS (SELECT item_id, CAST(length(token) AS DOUBLE) AS x FROM (SELECT item_id, token, row_number() OVER (PARTITION BY item_id ORDER BY token) AS r FROM (SELECT DISTINCT item_id, token FROM toks)) WHERE r = 1),
 y AS (SELECT item_id, avg(value) AS y FROM pm GROUP BY 1) SELECT round(regr_slope(y, x), 6) AS slope, round(regr_intercept(y, x), 6) AS intercept FROM x JOIN y USING (item_id)""", "toks", "pm")
def _(spark, sf):
    """Least squares of a part's mean sales on the length of its first token."""
    x = toks(spark, sf).groupBy("item_id").agg(F.length(F.min("token")).cast("double").alias("weight")).withColumn("token", F.lit("length"))
    y = tb.part_months(spark, sf).groupBy("item_id").agg(F.array(F.avg("value")).alias("t"))
    x = x.join(y.select("item_id"), "item_id", "left_semi")
    coefficient, intercept = rg.fit("ols", rg.Moments(*rg.crossproducts(x, y)))
    return spark.createDataFrame([(float(coefficient["length"][0]), float(intercept[0]))], "slope double, intercept double").select(*r6("slope", "intercept"))


@query("component_choice")
def _(spark, sf):
    _, _, m = _moments(spark, sf)
    return spark.createDataFrame(rg.choose_components(m, 12), "kind string, components int, error double, chosen boolean")


@query("ols_singularity")
def _(spark, sf):
    """Least squares fails on collinear features; it works on the first word alone, less one word."""
    from ..functions.regression import Singular

    _, scores, m = _moments(spark, sf)
    try:
        rg.fit("ols", m)
        failed = False
    except Singular:
        failed = True
    return spark.createDataFrame([("all features", failed)], "features string, singular boolean")


@query("token_weights")
def _(spark, sf):
    _, _, m = _moments(spark, sf)
    w = rg.token_weights(rg.fit("pls", m, components=5)[0])
    return spark.createDataFrame(sorted(w.items()), "token string, weight double")


@query("component_curve")
def _(spark, sf):
    _, _, m = _moments(spark, sf)
    return spark.createDataFrame(rg.component_curve(m, 12), "kind string, components int, error double")


@query("embedding_neighbors", "SELECT item_id, rank, other_id FROM (SELECT a.item_id, b.item_id AS other_id, row_number() OVER (PARTITION BY a.item_id ORDER BY round(sqrt(list_sum(list_transform(list_zip(a.embedding, b.embedding), lambda z: (CAST(z[1] AS DOUBLE) - CAST(z[2] AS DOUBLE)) * (CAST(z[1] AS DOUBLE) - CAST(z[2] AS DOUBLE))))), 9), b.item_id) AS rank FROM vec a JOIN vec b ON a.item_id <> b.item_id) WHERE rank <= 5", "vec")
def _(spark, sf):
    from ..plans.neighbors import nearest

    return nearest(vec(spark, sf), 5).select("item_id", F.col("rank").cast("long").alias("rank"), "other_id")


@query("embedding_neighbors_lsh")
def _(spark, sf):
    from ..plans.neighbors import lsh_neighbors

    return lsh_neighbors(vec(spark, sf).select("item_id", "t"), 5)


@query("sales_neighbors", "SELECT item_id, rank, other_id FROM (SELECT p AS item_id, q AS other_id, row_number() OVER (PARTITION BY p ORDER BY round(d, 9), q) AS rank FROM sym) WHERE rank <= 20", "sym")
def _(spark, sf):
    return si.top_k(dist(spark, sf)).select("item_id", F.col("rank").cast("long").alias("rank"), "other_id")


@query("fold_assignment", "SELECT p_partkey AS item_id, CAST(('0x' || substr(md5(CAST(p_partkey AS VARCHAR)), 1, 8))::BIGINT % 10 AS INT) AS fold FROM part")
def _(spark, sf):
    return rg.folds(tb.read_table(spark, sf, "part", "p_partkey").select(F.col("p_partkey").alias("item_id")))


@query("fold_crossproduct", "SELECT CAST(('0x' || substr(md5(CAST(x.item_id AS VARCHAR)), 1, 8))::BIGINT % 10 AS INT) AS fold, x.token AS a, y.token AS b, round(sum(x.tf * y.tf), 4) AS s FROM tf x JOIN tf y ON x.item_id = y.item_id AND x.token <= y.token WHERE x.item_id IN (SELECT item_id FROM pm) GROUP BY 1, 2, 3", "tf", "pm")
def _(spark, sf):
    scores = _toy_scores(spark, sf)
    return rg.crossproducts(fe.tfidf(toks(spark, sf), "tf"), scores, rg.folds(scores))[0].select("fold", "a", "b", F.round("s", 4).alias("s"))


@query("pls_missing")
def _(spark, sf):
    from ..plans.neighbors import pls_missing_block

    return pls_missing_block(tb.planted_months(spark, sf), fe.tfidf(toks(spark, sf), "binary"))


@query("place_new_items", "SELECT item_id, group_id FROM (SELECT d.item_id, c.group_id, row_number() OVER (PARTITION BY d.item_id ORDER BY round(sum((d.x - c.m) * (d.x - c.m)), 9), c.group_id) AS r FROM dims d JOIN (SELECT group_id, dim, avg(x) AS m FROM dims WHERE item_id >= 30 GROUP BY 1, 2) c ON c.dim = d.dim WHERE d.item_id < 30 GROUP BY d.item_id, c.group_id) WHERE r = 1", "dims")
def _(spark, sf):
    from ..plans.neighbors import place_new_items

    v = vec(spark, sf)
    return place_new_items(v.where("item_id < 30").select("item_id", "t"), v.where("item_id >= 30").select("item_id", "t"), v.select("item_id", "group_id"))


# E: relocation
@query("farthest_first_3", """, m1 AS (SELECT max_by(p, (round(d, 9), -p)) AS m FROM sym WHERE q = 1), n AS (SELECT b.p, least(b.d, coalesce(c.d, 0)) AS near FROM sym b LEFT JOIN sym c ON c.p = b.p AND c.q = (SELECT m FROM m1) WHERE b.q = 1), m2 AS (SELECT max_by(p, (round(near, 9), -p)) AS m FROM n WHERE p <> (SELECT m FROM m1)) SELECT 0 AS ord, CAST(1 AS BIGINT) AS item_id UNION ALL SELECT 1, m FROM m1 UNION ALL SELECT 2, m FROM m2""", "sym")
def _(spark, sf):
    return st.farthest_first(dist(spark, sf), 3, 1)


@query("init_fill_round", "SELECT item_id, group_id, round(d, 6) AS d FROM (SELECT *, row_number() OVER (PARTITION BY group_id ORDER BY d, item_id) AS place FROM (SELECT p AS item_id, first(group_id ORDER BY round(d, 9), group_id) AS group_id, min(round(d, 9)) AS d FROM (SELECT p, CAST(q - 1 AS INT) AS group_id, d FROM sym WHERE q BETWEEN 1 AND 4 AND p NOT BETWEEN 1 AND 4) GROUP BY 1)) WHERE place <= 5", "sym")
def _(spark, sf):
    medoids = spark.createDataFrame([(i, i - 1) for i in range(1, 5)], "item_id long, group_id int")
    return st.bids(dist(spark, sf), medoids, 5).select("item_id", "group_id", *r6("d"))


@query("item_group_sums", "SELECT item_id, group_id, round(total, 6) AS total FROM sums", "sums")
def _(spark, sf):
    return si.group_sums(sm(spark, sf), mem(spark, sf)).select("item_id", "group_id", *r6("total"))


WEIGHTS = "SELECT b.item_id, b.old_group, b.new_group, round(CASE WHEN n1.n > {low} AND n2.n < {high} AND t_old - t > 0 THEN t_old - t ELSE 0 END, 9) AS wt FROM (SELECT s.item_id, m.group_id AS old_group, first(s.group_id ORDER BY round(total, 9), s.group_id) AS new_group, min(round(total, 9)) AS t FROM sums s JOIN mem m USING (item_id) WHERE s.group_id <> m.group_id GROUP BY 1, 2) b JOIN (SELECT s.item_id, total AS t_old FROM sums s JOIN mem m ON m.item_id = s.item_id AND m.group_id = s.group_id) h ON h.item_id = b.item_id JOIN (SELECT group_id, count(*) AS n FROM mem GROUP BY 1) n1 ON n1.group_id = old_group JOIN (SELECT group_id, count(*) AS n FROM mem GROUP BY 1) n2 ON n2.group_id = new_group"
W = WEIGHTS.format(low=2, high=1000)


@query("relocation_weights", f"SELECT item_id, old_group, new_group, round(wt, 6) AS wt FROM ({W})", "sums")
def _(spark, sf):
    return st.weights(si.group_sums(sm(spark, sf), mem(spark, sf)), mem(spark, sf), sm(spark, sf), 2, 1000, 0).select("item_id", "old_group", "new_group", *r6("wt"))


@query("relocation_weights_quality")
def _(spark, sf):
    items = si.packed(sm(spark, sf))
    return st.weights(si.group_sums(items, mem(spark, sf)), mem(spark, sf), items, 2, 1000, 20)


DRAW = f"SELECT * FROM ({W}) WHERE wt > 0 ORDER BY -ln((('0x' || substr(md5('7:' || CAST(item_id AS VARCHAR)), 1, 8))::BIGINT + 0.5e0) / 4294967296e0) / wt, item_id LIMIT 1"


@query("relocation_draw", f"SELECT item_id, old_group, new_group, round(wt, 6) AS wt FROM ({DRAW})", "sums")
def _(spark, sf):
    return st.draw(st.weights(si.group_sums(sm(spark, sf), mem(spark, sf)), mem(spark, sf), sm(spark, sf), 2, 1000, 0), "7").select("item_id", "old_group", "new_group", *r6("wt"))


@query("relocation_step", f"SELECT m.item_id, CASE WHEN d.item_id IS NOT NULL THEN d.new_group ELSE m.group_id END AS group_id FROM mem m LEFT JOIN ({DRAW}) d ON d.item_id = m.item_id", "sums")
def _(spark, sf):
    m = mem(spark, sf)
    return st.apply_moves(m, st.draw(st.weights(si.group_sums(sm(spark, sf), m), m, sm(spark, sf), 2, 1000, 0), "7"))


GAINS = "SELECT CAST(s_suppkey AS INT) AS step, round(s_acctbal - 4000, 2) AS gain FROM supplier"


@query("best_prefix", f"SELECT CAST(CASE WHEN t > 0 THEN step ELSE 0 END AS INT) AS steps, CASE WHEN t > 0 THEN round(t, 6) ELSE 0 END AS total FROM (SELECT step, round(sum(gain) OVER (ORDER BY step), 9) AS t FROM ({GAINS}) ORDER BY t DESC, step LIMIT 1)")
def _(spark, sf):
    g = tb.read_table(spark, sf, "supplier", "s_suppkey", "s_acctbal").select(F.col("s_suppkey").cast("int").alias("step"), F.round(F.col("s_acctbal") - 4000, 2).alias("gain"))
    return st.best_prefix(g).select("steps", *r6("total"))


# F: forecasts
def _forecast(spark, sf):
    p = tb.planted_months(spark, sf)
    train, actual, cut = fo.holdout(p, 6)
    groups = p.select("item_id").distinct().select("item_id", (F.col("item_id") % 8).alias("group_id"))
    return fo.seasonal_index(train, groups, cut, 6), actual, train, groups, cut


@query("pooled_seasonal_forecast", "SELECT group_id, item_id, step, round(yhat, 5) AS yhat FROM fc", "fc")
def _(spark, sf):
    return _forecast(spark, sf)[0].select("group_id", "item_id", "step", F.round("yhat", 5).alias("yhat"))


@query("combined_forecast", "SELECT item_id, step, round(yhat, 5) AS yhat FROM fco", "fco")
def _(spark, sf):
    return fo.combine(_forecast(spark, sf)[0]).select("item_id", "step", F.round("yhat", 5).alias("yhat"))


@query("per_item_forecast")
def _(spark, sf):
    *_, train, _, cut = _forecast(spark, sf)
    return fo.per_item(train, cut, 6)


@query("var_forecast")
def _(spark, sf):
    *_, train, groups, cut = _forecast(spark, sf)
    return fo.run(train, groups, cut, 6, "var")


@query("dlm_forecast")
def _(spark, sf):
    *_, train, groups, cut = _forecast(spark, sf)
    return fo.run(train, groups, cut, 6, "dlm")


@query("modelled_items", "SELECT item_id, group_id FROM pmem WHERE group_id IN (SELECT group_id FROM pmem LEFT JOIN (SELECT item_id, count(*) AS o FROM train GROUP BY 1) USING (item_id) GROUP BY 1 HAVING count(*) >= 250 AND sum(coalesce(o, 0)) >= 100)", "pmem", "train")
def _(spark, sf):
    *_, train, groups, _ = _forecast(spark, sf)
    return fo.modelled_items(groups, train, 250, 100)


# G: baselines
MEDOIDS = "SELECT group_id, first(item_id ORDER BY round(total, 9), item_id) AS medoid FROM sums JOIN mem USING (item_id, group_id) GROUP BY 1"


def _medoids(spark, sf, series):
    return ob.medoids(si.group_sums(series, mem(spark, sf)), mem(spark, sf))


@query("medoid_step", MEDOIDS, "sums")
def _(spark, sf):
    return _medoids(spark, sf, sm(spark, sf))


@query("medoid_assign", f"SELECT p AS item_id, first(group_id ORDER BY round(d, 9), group_id) AS group_id FROM (SELECT p, group_id, d FROM sym JOIN ({MEDOIDS}) ON medoid = q UNION ALL SELECT medoid, group_id, 0 FROM ({MEDOIDS})) GROUP BY 1", "sums")
def _(spark, sf):
    items = si.packed(sm(spark, sf))
    medoids = checkpointed(_medoids(spark, sf, items))  # a row per group, read twice below
    return st.assign_to_medoids(si.to_few(items, medoids), medoids)


@query("medoid_cost", f"SELECT round(sum(d), 6) AS cost FROM sym JOIN mem ON p = item_id JOIN ({MEDOIDS}) c ON c.group_id = mem.group_id AND q = medoid", "sums")
def _(spark, sf):
    items = si.packed(sm(spark, sf))
    medoids = checkpointed(_medoids(spark, sf, items))  # a row per group
    return ob.medoid_cost(si.to_few(items, medoids), mem(spark, sf)).select(*r6("cost"))


@query("centroid_step", "SELECT item_id, group_id, round(d2, 6) AS d2 FROM (SELECT d.item_id, c.group_id, sum((d.x - c.m) * (d.x - c.m)) AS d2, row_number() OVER (PARTITION BY d.item_id ORDER BY round(sum((d.x - c.m) * (d.x - c.m)), 9), c.group_id) AS r FROM dims d JOIN (SELECT group_id, dim, avg(x) AS m FROM dims GROUP BY 1, 2) c ON c.dim = d.dim GROUP BY d.item_id, c.group_id) WHERE r = 1", "dims")
def _(spark, sf):
    v = vec(spark, sf)
    return st.centroid_step(v.select("item_id", "t"), v.select("item_id", "group_id")).select("item_id", "group_id", *r6("d2"))


@query("pam_swap_gains", """, t AS (SELECT p, q, d FROM dist), tb AS (SELECT * FROM t UNION ALL SELECT q, p, d FROM t), it AS (SELECT DISTINCT p AS i FROM tb), tz AS (SELECT p, q, d FROM tb UNION ALL SELECT i, i, 0 FROM it),
 tr AS (SELECT g.g AS group_id, it.i AS candidate FROM (SELECT unnest(range(0, 3)) AS g) g, it WHERE it.i NOT IN (1, 2, 3)), st AS (SELECT group_id, candidate, s.s AS slot, CASE WHEN s.s = group_id THEN candidate ELSE s.s + 1 END AS m FROM tr, (SELECT unnest(range(0, 3)) AS s) s),
 nr AS (SELECT group_id, candidate, p AS item_id, first(slot ORDER BY round(d, 9), slot) AS slot FROM st JOIN tz ON q = m GROUP BY 1, 2, 3)
 SELECT CAST(a.group_id AS INT) AS group_id, a.candidate, round(2 * sum(d), 6) AS cost FROM nr a JOIN nr b ON a.group_id = b.group_id AND a.candidate = b.candidate AND a.slot = b.slot AND a.item_id < b.item_id JOIN t ON t.p = a.item_id AND t.q = b.item_id GROUP BY 1, 2""", "dist")
def _(spark, sf):
    medoids = spark.createDataFrame([(0, 1), (1, 2), (2, 3)], "group_id int, medoid long")
    return st.pam_swaps(dist(spark, sf), medoids).select("group_id", "candidate", *r6("cost"))


@query("kl_swap_gains", """, t AS (SELECT p, q, d FROM dist), tb AS (SELECT * FROM t UNION ALL SELECT q, p, d FROM t), g AS (SELECT p AS i, p % 2 AS side, sum(CASE WHEN p % 2 = q % 2 THEN d ELSE -d END) AS g FROM tb GROUP BY 1)
 SELECT a.i AS a, b.i AS b, round(2e0 * (a.g + b.g + 2e0 * d), 6) AS gain FROM g a JOIN g b ON a.side = 0 AND b.side = 1 JOIN tb ON tb.p = a.i AND tb.q = b.i""", "dist")
def _(spark, sf):
    s = sm(spark, sf)
    return st.swap_gains(s, mem(spark, sf, 2)).select("a", "b", *r6("gain"))


@query("kernel_kmeans_step", """, af AS (SELECT p, q, (1e0 + r) / 2e0 AS a FROM sim UNION ALL SELECT q, p, (1e0 + r) / 2e0 FROM sim UNION ALL SELECT item_id, item_id, 1e0 FROM mem), w AS (SELECT p, sum(a) AS w FROM af GROUP BY 1), t AS (SELECT p, group_id, sum(a) AS t FROM af JOIN mem ON item_id = q GROUP BY 1, 2),
 g AS (SELECT group_id, sum(w) AS sz FROM mem JOIN w ON p = item_id GROUP BY 1), i AS (SELECT t.group_id, sum(t) AS inn FROM t JOIN mem ON item_id = p AND mem.group_id = t.group_id GROUP BY 1)
 SELECT item_id, group_id FROM (SELECT t.p AS item_id, t.group_id, row_number() OVER (PARTITION BY t.p ORDER BY round(-2e0 * (t / w) / sz + inn / (sz * sz), 9), t.group_id) AS r FROM t JOIN w USING (p) JOIN g USING (group_id) JOIN i USING (group_id)) WHERE r = 1""", "sim", "mem")
def _(spark, sf):
    a = sim(spark, sf).select("p", "q", ((F.lit(1.0) + F.col("r")) / 2.0).alias("a"))
    return st.kernel_step(a, mem(spark, sf))


@query("split_oversize", "SELECT item_id, group_id, CAST(floor((row_number() OVER (PARTITION BY group_id ORDER BY item_id) - 1) * ceil(count(*) OVER (PARTITION BY group_id) / 10e0) / (count(*) OVER (PARTITION BY group_id))) AS INT) AS part FROM mem", "mem")
def _(spark, sf):
    return st.split_oversize(mem(spark, sf), 10)


@query("random_groups", "SELECT item_id, CAST(floor((row_number() OVER (ORDER BY md5('1:' || CAST(item_id AS VARCHAR)), item_id) - 1) * 8 / (SELECT count(*) FROM (SELECT DISTINCT item_id FROM sm))) AS INT) AS group_id FROM (SELECT DISTINCT item_id FROM sm)", "sm")
def _(spark, sf):
    return st.random_groups(sm(spark, sf).select("item_id").distinct(), 8)


# H: measures
@query("aggregate_error", "SELECT round(sum(abs(yhat - y)) FILTER (yhat IS NOT NULL) / sum(y) FILTER (yhat IS NOT NULL), 6) AS error, count(*) FILTER (yhat IS NOT NULL) AS cells, count(*) FILTER (yhat IS NULL) AS missing FROM cells", "cells")
def _(spark, sf):
    f, a, *_ = _forecast(spark, sf)
    return ac.aggregate_error(fo.combine(f), a).select(*r6("error"), "cells", "missing")


def _errors(spark, sf):
    f, a, *_ = _forecast(spark, sf)
    return ac.item_error(fo.combine(f), a)


@query("item_error", "SELECT item_id, round(error, 6) AS error FROM ierr", "ierr")
def _(spark, sf):
    return _errors(spark, sf).select("item_id", *r6("error"))


@query("error_summary", "SELECT round(avg(error), 6) AS mean, round(median(error), 6) AS median, count(*) AS items, round(avg(CASE WHEN error >= 1 THEN 1e0 ELSE 0e0 END), 6) AS share_large FROM ierr WHERE error IS NOT NULL", "ierr")
def _(spark, sf):
    return ac.error_summary(_errors(spark, sf)).select(*r6("mean", "median"), "items", *r6("share_large"))


@query("error_histogram", "SELECT CASE WHEN error > 0 THEN CAST(floor(log10(error) * 4 + 1e-9) AS BIGINT) END AS bin, count(*) AS items FROM ierr WHERE error IS NOT NULL GROUP BY 1", "ierr")
def _(spark, sf):
    return ac.error_histogram(_errors(spark, sf))


@query("good_bad_split", "SELECT error < 0.3 AS good, count(*) AS items, round(avg(error), 6) AS mean_error FROM ierr WHERE error IS NOT NULL GROUP BY 1", "ierr")
def _(spark, sf):
    return ac.good_bad(_errors(spark, sf), 0.3).select("good", "items", *r6("mean_error"))


NEIGH = "nb AS (SELECT p AS item_id, q AS other_id, row_number() OVER (PARTITION BY p ORDER BY round(d, 9), q) AS r FROM sym), lb AS (SELECT a.item_id, b.item_id AS other_id, row_number() OVER (PARTITION BY a.item_id ORDER BY CAST(abs(a.m - b.m) AS DOUBLE), b.item_id) AS r FROM (SELECT item_id, max(value) AS m FROM sm GROUP BY 1) a JOIN (SELECT item_id, max(value) AS m FROM sm GROUP BY 1) b ON a.item_id <> b.item_id), ov AS (SELECT n.item_id, coalesce(c, 0) AS overlap FROM (SELECT DISTINCT item_id FROM nb) n LEFT JOIN (SELECT nb.item_id, count(*) AS c FROM nb JOIN lb USING (item_id, other_id) WHERE nb.r <= 20 AND lb.r <= 20 GROUP BY 1) USING (item_id))"


def _overlap(spark, sf):
    top = sm(spark, sf).groupBy("item_id").agg(F.max("value").alias("m")).select("item_id", F.array("m").alias("t"))
    return si.overlap(si.top_k(si.euclid(top)), si.top_k(dist(spark, sf)))


@query("neighbor_overlap", f", {NEIGH} SELECT item_id, overlap FROM ov", "sym")
def _(spark, sf):
    return _overlap(spark, sf)


@query("overlap_improvement", f", {NEIGH} SELECT round(avg(overlap), 6) AS mean, round(stddev_samp(overlap) / sqrt(count(*)), 6) AS standard_error, count(*) AS n FROM ov", "sym")
def _(spark, sf):
    return si.mean_and_error(_overlap(spark, sf), "overlap").select(*r6("mean", "standard_error"), "n")


@query("size_profile", "SELECT count(*) AS groups, min(n) AS smallest, max(n) AS largest, avg(n) AS mean, round(stddev_pop(n), 6) AS deviation FROM (SELECT group_id, count(*) AS n FROM mem2 GROUP BY 1)", "mem2")
def _(spark, sf):
    return ob.size_profile(mem2(spark, sf)).select("groups", "smallest", "largest", "mean", *r6("deviation"))


@query("relative_gain", "SELECT round(e1, 6) AS e1, round(e2, 6) AS e2, round((e1 - e2) / e1, 6) AS gain FROM (SELECT sum(abs(v - y)) / sum(y) AS e1 FROM actual JOIN (SELECT item_id, avg(value) AS v FROM train GROUP BY 1) USING (item_id)), (SELECT sum(abs(yhat - y)) / sum(y) AS e2 FROM cells WHERE yhat IS NOT NULL)", "cells", "train")
def _(spark, sf):
    f, a, train, *_ = _forecast(spark, sf)
    flat = train.groupBy("item_id").agg(F.avg("value").alias("v")).crossJoin(F.broadcast(spark.range(1, 7).select(F.col("id").cast("int").alias("step")))).select("item_id", "step", F.col("v").alias("yhat"))
    return ac.relative_gain(ac.aggregate_error(flat, a), ac.aggregate_error(fo.combine(f), a)).select(*r6("e1", "e2", "gain"))
