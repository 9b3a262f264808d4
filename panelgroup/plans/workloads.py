"""The experiments, re-expressed on the given tables. View 'planted' has a season by noun (effects can show), 'raw' is noise."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import factors
from ..functions import grouping as g
from ..operators import accuracy as ac
from ..operators import features as fe
from ..operators import objective as ob
from ..operators import series as se
from ..operators import similarity as si
from ..sources import tables as tb
from ..sources.scratch import checkpointed
from . import embedding as em
from . import forecast as fo
from . import grouping as gr
from . import regress as rg
from .neighbors import lsh_neighbors, nearest, place_new_items, recall

CATEGORIES = ("ECONOMY", "LARGE", "MEDIUM", "PROMO", "SMALL", "STANDARD")


def view(spark: SparkSession, sf: str, name: str) -> DataFrame:
    return tb.planted_months(spark, sf) if name == "planted" else tb.part_months(spark, sf)


def categories(spark: SparkSession, sf: str, n: int = 4) -> DataFrame:
    """(item_id, block): parts of the n largest types."""
    part = tb.read_table(spark, sf, "part", "p_partkey", "p_type")
    top = part.groupBy("p_type").agg(F.count(F.lit(1)).alias("c")).orderBy(F.desc("c"), "p_type").limit(n).select("p_type")
    return part.join(F.broadcast(top), "p_type").select(F.col("p_partkey").alias("item_id"), F.col("p_type").alias("block"))


def block_tiles(series: DataFrame, blocks: DataFrame, kind: str = "spearman", min_overlap: int = 6) -> DataFrame:
    """Distances within each block as packed tiles."""
    return si.distance_tiles(series.join(blocks, "item_id"), "block", min_overlap=min_overlap, kind=kind)


def curves(spark: SparkSession, sf: str, noun: str = "ring", items: int = 12) -> DataFrame:
    """Month curves of parts of one noun, each divided by its mean."""
    part = tb.read_table(spark, sf, "part", "p_partkey", "p_name").where(F.split("p_name", " ")[1] == noun).orderBy("p_partkey").limit(items).select(F.col("p_partkey").alias("item_id"))
    rows = view(spark, sf, "planted").join(part, "item_id")
    mean = rows.groupBy("item_id").agg(F.avg("value").alias("m"))
    return rows.join(mean, "item_id").select("item_id", "period", (F.col("value") / F.col("m")).alias("relative"))


def coherence(spark: SparkSession, sf: str, name: str = "planted") -> DataFrame:
    """Mean correlation within and across nouns, in one category."""
    blocks = categories(spark, sf, 1)
    noun = tb.read_table(spark, sf, "part", "p_partkey", "p_name").select(F.col("p_partkey").alias("item_id"), F.xxhash64(F.split("p_name", " ")[1]).alias("noun"))
    return si.class_means(view(spark, sf, name).join(blocks, "item_id"), noun, "noun", block="block", min_overlap=6).select(F.col("same").alias("same_noun"), "mean_r", "pairs")


def block_features(spark: SparkSession, sf: str, items: DataFrame) -> DataFrame:
    """(item_id, token, weight): binary features of some parts, weighted over them."""
    return fe.tfidf(fe.part_tokens(tb.read_table(spark, sf, "part")).join(items.select("item_id"), "item_id", "left_semi"), "binary")


def dense_block(series: pd.DataFrame, features: pd.DataFrame) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(ids, values (items, periods) with NaN, features (items, tokens)) of a block's long rows."""
    ids, periods = np.unique(series.item_id), np.unique(series.period)
    y = np.full((len(ids), len(periods)), np.nan)
    y[np.searchsorted(ids, series.item_id), np.searchsorted(periods, series.period)] = series["value"]
    own = features[np.isin(features.item_id, ids)]
    token, names = pd.factorize(own.token, sort=True)
    x = np.zeros((len(ids), len(names)))
    x[np.searchsorted(ids, own.item_id), token] = own.weight
    return ids, y, x


def block_of_chunks(chunks: list[tuple[bytes, bytes, bytes]]) -> tuple[np.ndarray, np.ndarray, np.ndarray, factors.Features]:
    """dense_block() of chunks (head, periods, cells) of similarity.compressed(): (ids, folds, values, features). Chunks are opened one after the other,
    tokens stay in Arrow and features by their cells."""
    heads = [pa.ipc.open_stream(c[0]).read_all().combine_chunks() for c in chunks]
    ids, fold, cells = (np.concatenate([h[c].to_numpy() for h in heads]) for c in ("item_id", "fold", "n"))
    order = np.argsort(ids)
    place = np.empty(len(ids), np.int64)
    place[order] = np.arange(len(ids))
    places = np.split(place, np.cumsum([len(h) for h in heads])[:-1])
    total = [int(h["n"].to_numpy().sum()) for h in heads]
    periods = np.unique(np.concatenate([np.unique(si.restored(c[1], n, np.int32)) for c, n in zip(chunks, total, strict=True)]))
    y = np.full((len(ids), len(periods)), np.nan)
    texts = [h["token"].combine_chunks().flatten().dictionary_encode() for h in heads]
    names = sorted({name for t in texts for name in t.dictionary.to_pylist()})
    number = {name: i for i, name in enumerate(names)}
    item, token, weight = [], [], []
    for c, h, at, n, t in zip(chunks, heads, places, total, texts, strict=True):
        y[np.repeat(at, h["n"].to_numpy()), np.searchsorted(periods, si.restored(c[1], n, np.int32))] = si.restored(c[2], n, np.float64)
        item.append(np.repeat(at, pc.fill_null(pc.list_value_length(h["token"]), 0).to_numpy()))
        token.append(np.array([number[x] for x in t.dictionary.to_pylist()], np.int32)[t.indices.to_numpy()] if len(t) else np.zeros(0, np.int32))
        weight.append(h["weight"].combine_chunks().flatten().to_numpy(zero_copy_only=False))
    item, token, weight = (np.concatenate(x) for x in (item, token, weight))
    by = np.argsort(item, kind="stable")
    return ids[order], fold[order], y, factors.Features(np.bincount(item, minlength=len(ids)), token[by], weight[by], len(names))


def by_category(spark: SparkSession, sf: str, series: DataFrame, blocks: DataFrame, min_obs: int = 12) -> tuple[DataFrame, DataFrame]:
    """Centred series of consistent sellers, (block, item_id, period, value, fold), and their features, (block, item_id, token, weight)."""
    own = se.center(series.join(blocks.select("item_id"), "item_id", "left_semi"), scale=True)
    seen = se.consistent_sellers(own, min_obs, min_obs).select("item_id").join(blocks, "item_id")
    own = own.join(seen, "item_id").join(rg.folds(seen), "item_id").select("block", "item_id", "period", "value", "fold")
    return own, block_features(spark, sf, blocks).join(seen, "item_id").select("block", "item_id", "token", "weight")


def neighbor_study(spark: SparkSession, sf: str, name: str = "planted", *, dims: tuple[int, ...] = (2, 10), kinds: tuple[str, ...] = ("pls",), n_categories: int = 4, folds: int = 10, top: int = 20) -> DataFrame:
    """Overlap of the 20 nearest by predicted scores with the 20 nearest by sales, per category, method and number of dimensions.

    One task per category and fold, with the category's rows; scores are fitted on the training items of a fold only, held-out sales form nothing but
    the truth.
    """
    series, features = by_category(spark, sf, view(spark, sf, name), categories(spark, sf, n_categories))
    # a row per item, and of these compressed chunks: all that a block's tasks get
    y = series.groupBy("block", "item_id", (F.col("fold") % folds).alias("fold")).agg(F.collect_list(F.struct("period", "value")).alias("cells")).select("block", "item_id", "fold", F.col("cells.period").alias("periods"), F.col("cells.value").alias("values"))
    x = features.groupBy("item_id").agg(F.collect_list(F.struct("token", "weight")).alias("tokens")).select("item_id", F.col("tokens.token").alias("token"), F.col("tokens.weight").alias("weight"))
    dealt = si.compressed(y.join(x, "item_id", "left")).select("block", F.explode(F.sequence(F.lit(0), F.lit(folds - 1))).alias("left_out"), "head", "periods", "cells").repartition(si.TASKS, "block", "left_out")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        chunks = []
        for batch in batches:
            block, left_out = batch["block"][0].as_py(), batch["left_out"][0].as_py()
            chunks += [tuple(batch[c][i].as_py() for c in ("head", "periods", "cells")) for i in range(batch.num_rows)]
        ids, fold, y, x = block_of_chunks(chunks)
        del chunks, batch
        held = fold == left_out
        if held.any():
            for method, r, overlaps in factors.fold_overlaps(ids, y, x, held, si.masked_correlation, dims, kinds, top, 6):
                n = len(overlaps)
                yield pa.RecordBatch.from_arrays([pa.array([block] * n, pa.string()), pa.array([method] * n, pa.string()), pa.array([r] * n, pa.int32()), pa.array(ids[held]), pa.array(overlaps)], names=["block", "method", "dims", "item_id", "overlap"])

    found = dealt.groupBy("block", "left_out").applyInArrow(run, "block string, method string, dims int, item_id long, overlap long")
    return found.groupBy("block", "method", "dims").agg(F.avg("overlap").alias("overlap"), (F.stddev_samp("overlap") / F.sqrt(F.count("overlap"))).alias("standard_error"), F.count("overlap").alias("n"))


def choose_r(spark: SparkSession, sf: str, dims: tuple[int, ...] = (1, 2, 3, 5, 8), n_categories: int = 4, name: str = "planted") -> DataFrame:
    """(block, r, error, chosen): the number of score dimensions by cross-validation over the md5 folds, one task per category."""
    series, features = by_category(spark, sf, view(spark, sf, name), categories(spark, sf, n_categories))

    def run(key: tuple, own: pd.DataFrame, known: pd.DataFrame) -> pd.DataFrame:
        rows = []
        if len(own):
            ids, y, x = dense_block(own, known)
            fold = own.drop_duplicates("item_id").set_index("item_id").fold.reindex(ids).to_numpy()
            rows = factors.held_out_cells(y, x, fold, dims)
        best = min(rows, key=lambda r: (r[1], r[0]))[0] if rows else None
        return pd.DataFrame([(str(key[0]), r, e, r == best) for r, e in rows], columns=["block", "r", "error", "chosen"])

    return series.groupBy("block").cogroup(features.withColumnRenamed("block", "in_block").groupBy("in_block")).applyInPandas(run, "block string, r int, error double, chosen boolean")


def _mean(values: DataFrame) -> tuple:
    r = si.mean_and_error(values, "overlap").first()
    return r["mean"], r["standard_error"], r["n"]


def component_study(spark: SparkSession, sf: str, most: int = 20) -> DataFrame:
    """Held-out squared error against number of components, PLS and PCR."""
    s = se.center(view(spark, sf, "planted"), scale=True)
    scores = em.ppca(s, 3, iters=8)[0]
    x = fe.tfidf(fe.part_tokens(tb.read_table(spark, sf, "part")), "binary")
    m = rg.Moments(*rg.crossproducts(x, scores, rg.folds(scores)))
    return spark.createDataFrame(rg.component_curve(m, most), "kind string, components int, error double")


def convergence(spark: SparkSession, sf: str, *, methods: tuple[str, ...] = ("relocate", "twin", "kmedoids", "kernel", "spectral"), seeds: tuple[int, ...] = (1, 2, 3, 4, 5), gaps: tuple[float, ...] = (0, 0.2), n_categories: int = 1, per_group: int = 25, explore: float = 0.0, name: str = "planted") -> DataFrame:
    """(block, method, seed, gap, start, final, moves, largest, smallest, trace) from one initial grouping."""
    blocks = categories(spark, sf, n_categories)
    series = view(spark, sf, name)
    spec = g.GroupingSpec(k=0, low=5, high=60, explore=explore, lam=0.5)
    runs = gr.by_block(block_tiles(series, blocks), series.join(blocks, "item_id"), spec, methods=methods, seeds=seeds, gaps=gaps, items_per_group=per_group)
    sizes = runs.groupBy("block", "method", "seed", "gap", "group_id").agg(F.count(F.lit(1)).alias("n"), F.first("trace").alias("trace"), F.first("moves").alias("moves"))
    return sizes.groupBy("block", "method", "seed", "gap").agg(F.first(F.element_at("trace", 1)).alias("start"), F.first(F.element_at("trace", -1)).alias("final"), F.first("moves").alias("moves"), F.max("n").alias("largest"), F.min("n").alias("smallest"), F.first("trace").alias("trace"))


def forecast_study(spark: SparkSession, sf: str, *, methods: tuple[str, ...] = ("relocate", "kernel"), models: tuple[str, ...] = ("seasonal", "var", "dlm"), views: tuple[str, ...] = ("planted", "raw"), n_categories: int = 4, h: int = 6, min_size: int = 5) -> DataFrame:
    """(view, block, model, method, error, cells, missing, items, gain): grouping learned on the training months only; groups too small to be
    modelled are left out; gain is the share of the last method's error that a method saves."""
    blocks = categories(spark, sf, n_categories)
    out = None
    for name in views:
        train, actual, cut = fo.holdout(view(spark, sf, name).join(blocks.select("item_id"), "item_id"), h)
        runs = checkpointed(gr.by_block(block_tiles(train, blocks), train.join(blocks, "item_id"), g.GroupingSpec(k=0, low=5, high=60, lam=0.5), methods=methods, items_per_group=25).select("block", "method", "item_id", "group_id"))
        for method in methods:
            membership = runs.where(F.col("method") == method).select("item_id", F.xxhash64("block", "group_id").alias("group_id"))
            kept = fo.modelled_items(membership, train, min_size, 50)
            items = kept.select("item_id").distinct().join(blocks, "item_id").groupBy("block").agg(F.count(F.lit(1)).alias("items"))
            for model in models:
                cells = actual.join(kept.select("item_id").distinct(), "item_id", "left_semi").join(fo.run(train, kept, cut, h, model), ["item_id", "step"], "left").join(blocks, "item_id")
                known = F.col("yhat").isNotNull()
                row = cells.groupBy("block").agg(F.try_divide(F.sum(F.when(known, F.abs(F.col("yhat") - F.col("y")))), F.sum(F.when(known, F.col("y")))).alias("error"), F.count("yhat").alias("cells"), F.count(F.when(~known, 1)).alias("missing")).join(items, "block")
                row = row.select(F.lit(name).alias("view"), "block", F.lit(model).alias("model"), F.lit(method).alias("method"), "error", "cells", "missing", "items")
                out = row if out is None else out.unionByName(row)
    out = checkpointed(out)
    against = out.where(F.col("method") == methods[-1]).select("view", "block", "model", F.col("error").alias("base"))
    return out.join(against, ["view", "block", "model"], "left").withColumn("gain", F.when(F.col("method") != methods[-1], F.try_divide(F.col("base") - F.col("error"), F.col("base")))).drop("base")


def item_errors(spark: SparkSession, sf: str, method: str = "relocate", name: str = "planted", h: int = 6) -> DataFrame:
    """Log-binned item errors of one grouping method."""
    blocks = categories(spark, sf)
    train, actual, cut = fo.holdout(view(spark, sf, name).join(blocks.select("item_id"), "item_id"), h)
    runs = gr.by_block(block_tiles(train, blocks), None, g.GroupingSpec(k=0, low=5, high=60, lam=0.5), methods=(method,), items_per_group=25)
    membership = runs.select("item_id", F.xxhash64("block", "group_id").alias("group_id"))
    return ac.error_histogram(ac.item_error(fo.run(train, membership, cut, h), actual))


def points(spark: SparkSession, sf: str) -> DataFrame:
    """(item_id, t, label) of all vectors."""
    return tb.read_table(spark, sf, "embeddings").select(F.col("vec_id").alias("item_id"), F.col("embedding").cast("array<double>").alias("t"), "label")


def scaling(spark: SparkSession, sf: str, smallest: int = 100) -> DataFrame:
    """(n, moves, seconds_per_move) of the block engine on embeddings, for 100, 200, 400, ... items and for all of them, in one task."""
    def run(rows: pd.DataFrame) -> pd.DataFrame:
        import time

        x = np.stack(rows.sort_values("item_id").t.to_numpy())
        sizes = [smallest << i for i in range(64) if smallest << i < len(x)] + [len(x)]
        out = []
        for n in sizes:
            spec = g.GroupingSpec(k=min(8, n), low=min(2, n // min(8, n)), high=n, max_iter=300, trace_every=1000)
            start = g.random_groups(n, spec)
            began = time.perf_counter()
            done = g.relocate(g.Points(x[:n]), start, np.zeros((n, 12), np.int64), spec)
            out.append((n, done.moves, (time.perf_counter() - began) / max(1, done.moves)))
        return pd.DataFrame(out, columns=["n", "moves", "seconds_per_move"])

    return points(spark, sf).withColumn("block", F.lit(0)).groupBy("block").applyInPandas(run, "n long, moves long, seconds_per_move double")


def choose_k(spark: SparkSession, sf: str, ks: tuple[int, ...] = (1, 2, 4, 8, 16, 32)) -> DataFrame:
    """Objective per useful data for each k up to the number of items, from one group for all to one for each; groups found by relocation on the
    suppliers' months."""
    s = tb.supplier_weeks(spark, sf, "month")
    d = checkpointed(si.to_distance(si.pair_blocks(s)).withColumn("block", F.lit("all")))
    items = s.select("item_id").distinct()
    n = items.count()
    trials = [(1, items.withColumn("group_id", F.lit(0)))]
    for k in ks:
        if 1 < k < n:
            runs = gr.by_block(d, None, g.GroupingSpec(k=k, low=1, lam=0.5, max_iter=3000, trace_every=1000))
            trials.append((k, checkpointed(runs.select("item_id", "group_id"))))
    if n > 1:
        trials.append((n, items.withColumn("group_id", F.col("item_id").cast("int"))))
    return ob.choose_k(trials, s)


def soundness(spark: SparkSession, sf: str, *, seeds: tuple[int, ...] = (1, 2, 3, 4, 5), gaps: tuple[float, ...] = (0, 0.2), need: int = 2, n_categories: int = 4) -> DataFrame:
    """(block, seed, gap, moves, rises, infeasible): moves after which the cost was higher, or a size, quality or cover rule broken; none is expected."""
    blocks = categories(spark, sf, n_categories)
    series = view(spark, sf, "planted")
    slots = series.join(blocks, "item_id").groupBy("block", "item_id", (F.col("period") % 12).alias("slot")).agg(F.count(F.lit(1)).alias("n"))

    def run(rows: pd.DataFrame, slots: pd.DataFrame) -> pd.DataFrame:
        out = []
        if len(rows):
            items, d = gr.from_tiles(rows)
            counts = np.zeros((len(items), 12), np.int64)
            own = slots[np.isin(slots.item_id, items)]
            counts[np.searchsorted(items, own.item_id), own.slot.to_numpy(int)] = own.n
            for seed in seeds:
                for gap in gaps:
                    spec = g.GroupingSpec(k=max(2, len(items) // 25), low=5, high=60, need=need, lam=0.5, seed=seed, gap=gap, audit=True)
                    done = g.relocate(d, g.initial_groups(d, counts, spec), counts, spec)
                    rises = int((np.diff(done.trace) > 1e-6 * max(1.0, done.trace[0])).sum())
                    out.append((str(rows.block.iloc[0]), seed, float(gap), done.moves, rises, done.broken))
        return pd.DataFrame(out, columns=["block", "seed", "gap", "moves", "rises", "infeasible"])

    return block_tiles(series, blocks).groupBy("block").cogroup(slots.groupBy("block")).applyInPandas(run, "block string, seed int, gap double, moves long, rises long, infeasible long")


def initial_ablation(spark: SparkSession, sf: str) -> DataFrame:
    """Moves and final cost from far-apart medoids against a random start."""
    def run(rows: pd.DataFrame) -> pd.DataFrame:
        items, d = gr.from_tiles(rows)
        counts = np.zeros((len(items), 12), np.int64)
        out = []
        for seed in (1, 2, 3):
            spec = g.GroupingSpec(k=max(2, len(items) // 25), low=5, high=60, lam=0.5, seed=seed, trace_every=1000)
            for name, start in (("farthest", g.initial_groups(d, counts, spec)), ("random", g.random_groups(len(items), spec))):
                done = g.relocate(d, start, counts, spec)
                out.append((name, seed, done.moves, g.cost(d, start), g.cost(d, done.member)))
        return pd.DataFrame(out, columns=["start", "seed", "moves", "cost_start", "cost_final"])

    return block_tiles(view(spark, sf, "planted"), categories(spark, sf, 1)).groupBy("block").applyInPandas(run, "start string, seed int, moves long, cost_start double, cost_final double")


def outlier_study(spark: SparkSession, sf: str) -> DataFrame:
    """Overlap of neighbour lists with and without spikes, for three measures."""
    blocks = categories(spark, sf, 1)
    clean = view(spark, sf, "planted").join(blocks.select("item_id"), "item_id").persist()
    hit = tb.spiked(clean).persist()
    rows = []
    for kind in ("spearman", "pearson", "l1"):
        lists = []
        for s in (clean, hit):
            if kind == "l1":
                d = si.minkowski(s, 1).where("overlap >= 6").select("p", "q", "d")
            else:
                d = si.to_distance((si.spearman if kind == "spearman" else si.pearson)(s, min_overlap=6), min_overlap=6)
            lists.append(si.top_k(d))
        rows.append((kind, float(_mean(si.overlap(lists[1], lists[0]))[0] or 0)))
    return spark.createDataFrame(rows, "kind string, overlap double")


def cold_start(spark: SparkSession, sf: str, *, n_categories: int = 4, r: int = 3, top: int = 20) -> DataFrame:
    """Parts of md5 fold 0 have no sales. The others are grouped by relocation; a new part gets the season and level of reference items:

    learned   the group nearest to its predicted scores, in its category
    text      the `top` known parts of its category with the most similar features
    category, all   every known part of its category, or of all
    chance    a group of its category drawn by hash

    (how, error: summed absolute error over summed sales of the hidden parts, items). Nothing of the hidden sales is used.
    """
    blocks = categories(spark, sf, n_categories)
    series = view(spark, sf, "planted").join(blocks, "item_id")
    fold = rg.folds(series.select("item_id").distinct())
    new = checkpointed(fold.where("fold = 0").select("item_id").join(blocks, "item_id"))
    known = series.join(fold.where("fold <> 0").select("item_id"), "item_id", "left_semi")
    spec = g.GroupingSpec(k=0, low=5, high=60, lam=0.5, trace_every=1000)
    runs = gr.by_block(block_tiles(known.drop("block"), blocks), None, spec, items_per_group=25)
    groups = checkpointed(runs.select("block", "item_id", F.xxhash64("block", "group_id").alias("group_id")))
    x = block_features(spark, sf, blocks)
    scores = em.ppca(se.center(known.drop("block"), scale=True), r, iters=8)[0]
    scores = checkpointed(scores)
    predicted = rg.predict(x, *rg.fit("pls", rg.Moments(*rg.crossproducts(x, scores)), components=8)).join(new, "item_id")
    centre = scores.join(groups, "item_id").groupBy("block", "group_id").agg(F.array(*[F.avg(F.col("t")[i]) for i in range(r)]).alias("c"))
    gap = F.aggregate(F.zip_with("t", "c", lambda a, b: (a - b) * (a - b)), F.lit(0.0), lambda a, b: a + b)
    learned = predicted.join(centre, "block").groupBy("item_id").agg(F.min_by("group_id", F.struct(F.round(gap, 9), "group_id")).alias("key"))
    choice = groups.select("block", "group_id").distinct().groupBy("block").agg(F.sort_array(F.collect_list("group_id")).alias("g"))
    chance = new.join(choice, "block").select("item_id", F.element_at("g", (F.pmod(F.xxhash64("item_id"), F.size("g")) + 1).cast("int")).alias("key"))
    # the season of a set of reference items is the mean of value over item mean, its level the mean of item means
    mean = known.groupBy("item_id").agg(F.avg("value").alias("m")).where("m > 0")
    cells = known.join(mean, "item_id").select("item_id", "block", (F.col("period") % 12).alias("slot"), (F.col("value") / F.col("m")).alias("ratio"), "m")
    profile = lambda rows, key: rows.groupBy(key, "slot").agg(F.avg("ratio").alias("idx")).join(rows.select(key, "item_id", "m").distinct().groupBy(key).agg(F.avg("m").alias("level")), key)
    actual = series.join(new.select("item_id"), "item_id", "left_semi").select("item_id", "block", (F.col("period") % 12).alias("slot"), "value")
    of_groups = profile(cells.join(groups.select("item_id", "group_id"), "item_id"), "group_id").withColumnRenamed("group_id", "key")
    near = fe.cosine_tiles(x, top * 2).join(blocks.select(F.col("item_id").alias("other_id"), F.col("block").alias("b")), "other_id").join(new, "item_id").where("b = block").join(groups.select(F.col("item_id").alias("other_id")), "other_id", "left_semi").where(F.col("rank") <= top * 2).select(F.col("item_id").alias("key"), F.col("other_id").alias("item_id"))
    by_text = profile(cells.join(near, "item_id"), "key")
    sets = {
        "learned": actual.join(learned, "item_id").join(of_groups, ["key", "slot"], "left"),
        "text": actual.withColumn("key", F.col("item_id")).join(by_text, ["key", "slot"], "left"),
        "category": actual.withColumn("key", F.col("block")).join(profile(cells.withColumn("key", F.col("block")), "key"), ["key", "slot"], "left"),
        "all": actual.withColumn("key", F.lit(0)).join(profile(cells.withColumn("key", F.lit(0)), "key"), ["key", "slot"], "left"),
        "chance": actual.join(chance, "item_id").join(of_groups, ["key", "slot"], "left"),
    }
    fallback = cells.groupBy().agg(F.avg("m").alias("overall"))
    out = None
    for how, rows in sets.items():
        yhat = F.coalesce(F.col("idx") * F.col("level"), F.col("level"), F.col("overall"))
        row = rows.crossJoin(F.broadcast(fallback)).agg((F.sum(F.abs(yhat - F.col("value"))) / F.sum("value")).alias("error"), F.countDistinct("item_id").alias("items")).select(F.lit(how).alias("how"), "error", "items")
        out = row if out is None else out.unionByName(row)
    return out


def batched_against_block(spark: SparkSession, sf: str, k: int = 8) -> DataFrame:
    """Final within-group cost of the batched and of the block engine from the same start, squared Euclidean distances, all vectors."""
    v = points(spark, sf).select("item_id", "t")
    n = v.count()
    start = v.select("item_id", (F.col("item_id") % k).cast("int").alias("group_id"))
    final, trace = gr.batched(v, start, low=5, high=n, rounds=25)
    after = ob.cost_from_moments(v, final).agg(F.sum("cost")).first()[0]

    def run(rows: pd.DataFrame) -> pd.DataFrame:
        own = rows.sort_values("item_id")
        d = g.Points(np.stack(own.t.to_numpy()), squared=True)
        member = g.one_hot(own.item_id.to_numpy() % k, k)
        done = g.relocate(d, member, np.zeros((len(d), 12), np.int64), g.GroupingSpec(k=k, low=5, high=len(d), trace_every=10_000))
        return pd.DataFrame([("block", g.cost(d, member), g.cost(d, done.member), done.moves, done.moves)], columns=["engine", "cost_start", "cost_final", "moves", "rounds"])

    schema = "engine string, cost_start double, cost_final double, moves long, rounds long"
    return spark.createDataFrame([("batched", trace[0][1], float(after), sum(m for *_, m in trace), len(trace))], schema).unionByName(v.withColumn("block", F.lit(0)).groupBy("block").applyInPandas(run, schema))


def embedding_groups(spark: SparkSession, sf: str, k: int = 10) -> DataFrame:
    """Centroid k-means of all vectors on the ready space; objective per iteration and label purity."""
    v = points(spark, sf)
    found, trace = gr.kmeans(v, k)
    counts = found.join(v.select("item_id", "label"), "item_id").groupBy("group_id", "label").agg(F.count(F.lit(1)).alias("n"))
    purity = counts.groupBy("group_id").agg(F.max("n").alias("top"), F.sum("n").alias("n")).agg((F.sum("top") / F.sum("n")).alias("purity"))
    return purity.select(F.lit(len(trace)).cast("long").alias("iterations"), F.lit(trace[0] if trace else None).cast("double").alias("first"), F.lit(trace[-1] if trace else None).cast("double").alias("last"), "purity")


def document_groups(spark: SparkSession, sf: str) -> DataFrame:
    """Share of a document's nearest neighbours by text features that have its language."""
    docs = tb.read_table(spark, sf, "documents", "doc_id", "text", "lang")
    tokens = fe.ngrams(docs, "doc_id", "text", (1,))
    near = fe.cosine_tiles(fe.hashed(tokens, 4096), 5)
    a = docs.select(F.col("doc_id").alias("item_id"), F.col("lang").alias("a"))
    b = docs.select(F.col("doc_id").alias("other_id"), F.col("lang").alias("b"))
    return near.join(a, "item_id").join(b, "other_id").agg(F.avg((F.col("a") == F.col("b")).cast("double")).alias("same_language"), F.count(F.lit(1)).alias("pairs"))


def lsh_recall(spark: SparkSession, sf: str) -> DataFrame:
    v = points(spark, sf)
    return recall(lsh_neighbors(v, 5), nearest(v, 5))
