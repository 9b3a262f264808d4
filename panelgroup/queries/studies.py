"""Experiments and iterative methods: rows only, compared with brute force or expected directions in tests."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..functions.grouping import GroupingSpec
from ..operators import objective as ob
from ..operators import similarity as si
from ..plans import grouping as gr
from ..plans import workloads as wl
from ..sources.scratch import checkpointed
from .base import query, r6, sm


@query("grouping_result")
def _(spark, sf):
    """The flagship: suppliers' monthly series, rank correlations, far-apart start, gain-weighted relocation, cost per group."""
    s = sm(spark, sf)
    d = checkpointed(si.to_distance(si.pair_blocks(s, kind="spearman")))
    runs = gr.by_block(d.withColumn("block", F.lit("all")), s.withColumn("block", F.lit("all")), GroupingSpec(k=2, low=2, lam=0.5, trace_every=100))
    membership = runs.select("item_id", "group_id")
    return membership.join(ob.within(membership, d), "group_id").select("item_id", "group_id", *r6("cost"))


@query("initial_grouping")
def _(spark, sf):
    return gr.initial(sm(spark, sf), GroupingSpec(k=2, low=3, need=10, lam=0.9))


@query("relocate_blocks")
def _(spark, sf):
    return wl.convergence(spark, sf, methods=("relocate",), seeds=(1,), gaps=(0,), n_categories=2).drop("trace")


query("w1_curves")(lambda spark, sf: wl.curves(spark, sf))
query("w1_coherence")(lambda spark, sf: wl.coherence(spark, sf))
query("w2_neighbor_overlap")(lambda spark, sf: wl.neighbor_study(spark, sf))
query("w3_regressor_sweep")(lambda spark, sf: wl.neighbor_study(spark, sf, dims=(2, 5, 10, 20, 50), kinds=("pls", "ridge", "lasso", "pcr")))
query("w4_component_curve")(lambda spark, sf: wl.component_study(spark, sf))
query("w5_convergence_relocate")(lambda spark, sf: wl.convergence(spark, sf, methods=("relocate", "twin")))
query("w6_convergence_baselines")(lambda spark, sf: wl.convergence(spark, sf, methods=("kmedoids", "kernel", "kernel_repaired", "spectral", "random")))
query("w6_swap_methods")(lambda spark, sf: wl.convergence(spark, sf, methods=("pam", "kernighan_lin")))
query("w7_forecast_table")(lambda spark, sf: wl.forecast_study(spark, sf))
query("w8_item_errors")(lambda spark, sf: wl.item_errors(spark, sf))
query("w9_scaling")(lambda spark, sf: wl.scaling(spark, sf))
query("w10_soundness")(lambda spark, sf: wl.soundness(spark, sf))
query("w11_choose_k")(lambda spark, sf: wl.choose_k(spark, sf))
query("w12_explore")(lambda spark, sf: wl.convergence(spark, sf, methods=("relocate",), gaps=(0,), explore=0.05).drop("trace"))
query("w13_initial_ablation")(lambda spark, sf: wl.initial_ablation(spark, sf))
query("w14_outliers")(lambda spark, sf: wl.outlier_study(spark, sf))
query("w15_cold_start")(lambda spark, sf: wl.cold_start(spark, sf))
query("w16_batched_vs_block")(lambda spark, sf: wl.batched_against_block(spark, sf))
query("w17_embedding_groups")(lambda spark, sf: wl.embedding_groups(spark, sf))
query("w18_document_groups")(lambda spark, sf: wl.document_groups(spark, sf))
query("lsh_recall")(lambda spark, sf: wl.lsh_recall(spark, sf))
query("choose_r")(lambda spark, sf: wl.choose_r(spark, sf))


@query("trials_best_kept")
def _(spark, sf):
    """Five starts by chance, of which the one with the least cost counts."""
    runs = gr.trials_of_series(sm(spark, sf), GroupingSpec(k=2, low=2, lam=0.5, trace_every=100), methods=("random", "relocate"), trials=5)
    return runs.groupBy("method").agg(F.min(F.element_at("trace", -1)).alias("final"), F.countDistinct("item_id").alias("items"))
