"""The experiment workloads. A sweep's settings are rows; its programmes run as one Spark job, each (root, setting) a task of its own."""

from __future__ import annotations

import time
from collections.abc import Callable

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .functions import hexgrid
from .operators import audit, constraints, cost, forest, lp, precision, priors, robust, tree
from .session import map_groups
from .sources import tables


def setup(spark: SparkSession, sf_dir: str, level: int = 2, region: str | None = "D1", targets: int = 49, seed: int = 0, roots: list[int] | None = None) -> tuple[DataFrame, DataFrame, DataFrame]:
    """nodes, prior, targets of the subtrees of a level."""
    t = tree.hex_tree(spark)
    nodes = tree.leaves_under(t, level)
    if roots is not None:
        nodes = nodes.where(F.col("root_id").isin(roots))
    checkins = tables.checkins(spark, sf_dir)
    if region:
        checkins = checkins.where(F.col("region") == region)
    prior = priors.in_root(priors.leaf_prior(checkins, tree.leaves_under(t, 0).select("leaf")), level)
    return nodes, prior, tables.sampled_targets(spark, targets, seed=seed)


def first_k(spark: SparkSession, sf_dir: str, ks: list[int], region: str = "D1") -> tuple[DataFrame, DataFrame]:
    """nodes and prior of the first k leaves in path order; the root's id is k."""
    nodes = None
    for k in ks:
        part = tree.first_leaves(spark, k).withColumn("root_id", F.lit(k).cast("long"))
        nodes = part if nodes is None else nodes.unionByName(part)
    checkins = tables.checkins(spark, sf_dir).where(F.col("region") == region)
    p = priors.leaf_prior(checkins, tree.leaves_under(tree.hex_tree(spark), 0).select("leaf"))
    rooted = nodes.select("root_id", "leaf").join(p, "leaf")
    total = rooted.groupBy("root_id").agg(F.sum("p").alias("total"), F.count(F.lit(1)).alias("k"))
    return nodes, rooted.join(total, "root_id").select("root_id", "leaf", "n", "p", F.when(F.col("total") > 0, F.col("p") / F.col("total")).otherwise(1 / F.col("k")).alias("p_in"))


def settings(spark: SparkSession, **columns: list) -> DataFrame:
    """All combinations as rows."""
    index = pd.MultiIndex.from_product(columns.values(), names=list(columns))
    return spark.createDataFrame(index.to_frame(index=False))


def convergence(spark: SparkSession, sf_dir: str, deltas: tuple = (2, 4), runs: int = 10, iters: int = 10, eps: float = 15.0, root: int = 0) -> DataFrame:
    """delta, run, pass, loss, step (change of the loss): runs differ in their targets."""
    out = None
    for run in range(runs):
        nodes, prior, targets = setup(spark, sf_dir, seed=run, roots=[root])
        part = forest.trace(nodes, prior, targets, settings(spark, delta=list(deltas), eps=[eps]), iters=iters).withColumn("run", F.lit(run))
        out = part if out is None else out.unionByName(part)
    return out.select("delta", "run", "pass", "loss", (F.col("loss") - F.lag("loss").over(Window.partitionBy("delta", "run").orderBy("pass"))).alias("step"), "violated", "solver")


def _timed(pdf: pd.DataFrame, **options) -> tuple:
    began = time.perf_counter()
    row, leaves, z, passes = forest._solve(pdf, **options)
    return row, leaves, z, passes, time.perf_counter() - began


def time_and_loss(spark: SparkSession, sf_dir: str, deltas: tuple = tuple(range(1, 8)), ks: tuple = (49,), approx: tuple = ("graph", "none"), eps: float = 15.0, iters: int = 10) -> DataFrame:
    """k, delta, approx, seconds, loss: generation with and without the graph."""
    nodes, prior = first_k(spark, sf_dir, list(ks))

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        row, leaves, _, passes, seconds = _timed(pdf, iters=iters)
        return pd.DataFrame({"k": [len(leaves)], "delta": [int(row["delta"])], "approx": [row["approx"]], "seconds": [seconds], "loss": [passes[-1]["loss"]]})

    rows = forest.inputs(nodes, prior, tables.sampled_targets(spark), settings(spark, delta=list(deltas), eps=[eps], approx=list(approx)))
    return map_groups(rows, ["root_id", "delta", "eps", "approx"], run, "k int, delta int, approx string, seconds double, loss double")


def rows_vs_k(spark: SparkSession, ks: tuple = tuple(range(7, 50, 7)), cells: DataFrame | None = None) -> DataFrame:
    """k, rows_full, rows_graph, saved for the first k of the cells (leaf, q, r) in path order, or of all leaves. Where there are fewer, k says how many."""
    if cells is None:
        cells = tree.leaves_under(tree.hex_tree(spark), 0)
    ranked = cells.select("leaf", "q", "r", F.row_number().over(Window.orderBy("leaf")).alias("at"))
    nodes = ranked.select("leaf", "q", "r", "at", F.explode(F.array(*[F.lit(k).cast("long") for k in ks])).alias("root_id")).where("at <= root_id")
    a, b = constraints.count(nodes, "none").withColumnRenamed("rows_n", "rows_full"), constraints.count(nodes, "graph").select("root_id", F.col("rows_n").alias("rows_graph"))
    return a.join(b, "root_id").select(F.col("cells").alias("k"), "rows_full", "rows_graph", (1 - F.col("rows_graph") / F.col("rows_full")).alias("saved"))


def loss_vs_eps(spark: SparkSession, sf_dir: str, epss: tuple = (15.0, 16.0, 17.0, 18.0, 19.0, 20.0), deltas: tuple = (0, 1, 2, 3, 4), regions: tuple = ("D1", "D2"), iters: int = 10, root: int = 0, level: int = 2) -> DataFrame:
    """region, eps, delta, loss. delta 0 is the matrix without robustness."""
    out = None
    for region in regions:
        nodes, prior, targets = setup(spark, sf_dir, level=level, region=region, roots=[root])
        t = forest.trace(nodes, prior, targets, settings(spark, delta=list(deltas), eps=list(epss)), iters=iters)
        part = t.groupBy("delta", "eps").agg(F.max_by("loss", "pass").alias("loss")).withColumn("region", F.lit(region))
        out = part if out is None else out.unionByName(part)
    return out.select("region", "eps", "delta", "loss")


def violations_vs_pruned(spark: SparkSession, sf_dir: str, ks: tuple = (49, 70), ns: tuple = tuple(range(1, 11)), draws: int = 500, deltas: tuple = (0, 2, 4), eps: float = 15.0, iters: int = 10, approx: str = "graph") -> DataFrame:
    """k, delta, pruned, checked, violated, percent, loss: constraints broken after n random cells are pruned, and the loss of what is left. The matrix is
    solved once for each (k, delta) and its draws are counted beside it."""
    nodes, prior = first_k(spark, sf_dir, list(ks))

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        row, leaves, z, _ = forest._solve(pdf, iters=iters)
        place = hexgrid.axial_np(leaves)
        p = np.array([c["p_in"] for c in row["cells"]], dtype=float)
        goal, w = hexgrid.axial_np([g["node_id"] for g in row["goals"]]), np.array([g["w"] for g in row["goals"]])
        x = float(row["eps"]) * hexgrid.euclid_np(place, place)
        c = cost.cost_np(place, np.ones(len(p)), goal, w)
        out = []
        for n in ns:
            bad = total = 0
            loss = 0.0
            for draw in range(draws):
                key = ((np.arange(len(leaves)) + 1) * (2 * draw + 1) * 7919 + draw * 104729) % 1000003
                gone = np.argsort(key, kind="stable")[:n]
                stay = np.setdiff1d(np.arange(len(leaves)), gone)
                left = audit.pruned_np(z, gone)
                m = len(stay)
                bad += audit.violated_np(left, x[np.ix_(stay, stay)])
                total += m * (m - 1) * m
                share = p[stay] / p[stay].sum() if p[stay].sum() > 0 else np.full(m, 1 / m)
                loss += float((share[:, None] * left * c[np.ix_(stay, stay)]).sum())
            out.append((len(leaves), int(row["delta"]), n, total, bad, 100 * bad / total, loss / draws))
        return pd.DataFrame(out, columns=["k", "delta", "pruned", "checked", "violated", "percent", "loss"])

    rows = forest.inputs(nodes, prior, tables.sampled_targets(spark), settings(spark, delta=list(deltas), eps=[eps], approx=[approx]))
    return map_groups(rows, ["root_id", "delta", "eps", "approx"], run, "k int, delta int, pruned int, checked long, violated long, percent double, loss double")


def _with(step: int, work: Callable) -> Callable:
    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        return work(step, pdf)

    return run


def loss_by_level(spark: SparkSession, sf_dir: str, epss: tuple = (15.0, 20.0), deltas: tuple = (0, 2), levels: tuple = ((1, 0), (2, 1)), iters: int = 4) -> DataFrame:
    """privacy_l, precision_l, eps, delta, loss: a wide range reported coarsely against a narrow one reported finely, over one root of the wide level. The
    wide range's loss is that of its reduced matrix; the narrow one's the sum over its subtrees by their prior."""
    out = None
    for privacy_l, precision_l in levels:
        wide = max(a for a, _ in levels)
        span = [0] if privacy_l == wide else list(range(7 ** (wide - privacy_l)))
        nodes, prior, targets = setup(spark, sf_dir, level=privacy_l, roots=span)

        step = 7**precision_l

        def coarse_loss(step: int, pdf: pd.DataFrame) -> pd.DataFrame:
            row, leaves, z, _ = forest._solve(pdf, iters=iters)
            p = np.array([c["p_in"] for c in row["cells"]], dtype=float)
            mass = float(np.nansum([c["p_in"] for c in row["cells"]]))
            up = leaves // step
            names, at = np.unique(up, return_inverse=True)
            member = np.zeros((len(names), len(leaves)))
            member[at, np.arange(len(leaves))] = 1
            weight = member * p
            total = weight.sum(1, keepdims=True)
            rows_w = np.where(total > 0, weight / np.where(total > 0, total, 1), member / member.sum(1, keepdims=True))
            coarse = rows_w @ z @ member.T
            place = hexgrid.axial_np(names * step)
            own = hexgrid.axial_np(leaves)
            goal, w = hexgrid.axial_np([g["node_id"] for g in row["goals"]]), np.array([g["w"] for g in row["goals"]])
            d_own, d_up = hexgrid.euclid_np(own, goal), hexgrid.euclid_np(place, goal)
            u = (np.abs(d_own[:, None, :] - d_up[None]) * w).sum(2)
            loss = float((p[:, None] * coarse[at] * u).sum())
            return pd.DataFrame({"root_id": [row["root_id"]], "delta": [int(row["delta"])], "eps": [float(row["eps"])], "loss": [loss], "mass": [mass]})

        part = map_groups(forest.inputs(nodes, prior, targets, settings(spark, delta=list(deltas), eps=list(epss))), ["root_id", "delta", "eps"], _with(step, coarse_loss), "root_id long, delta int, eps double, loss double, mass double")
        share = prior.groupBy("root_id").agg(F.sum("p").alias("share"))
        part = part.join(share, "root_id").groupBy("delta", "eps").agg((F.sum(F.col("loss") * F.col("share")) / F.sum("share")).alias("loss")).withColumns({"privacy_l": F.lit(privacy_l), "precision_l": F.lit(precision_l)})
        out = part if out is None else out.unionByName(part)
    return out.select("privacy_l", "precision_l", "eps", "delta", "loss")


def reduce_vs_recalc(spark: SparkSession, sf_dir: str, ks: tuple = tuple(range(28, 71, 7)), deltas: tuple = tuple(range(1, 8)), eps: float = 15.0, iters: int = 10) -> DataFrame:
    """k, delta, solve_s, reduce_s, recalc_s: a coarse matrix by aggregation against the programme at the coarse level."""
    nodes, prior = first_k(spark, sf_dir, list(ks))

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        row, leaves, z, _, seconds = _timed(pdf, iters=iters)
        p = np.array([c["p_in"] for c in row["cells"]], dtype=float)
        member = (leaves[None] // 7 == np.unique(leaves // 7)[:, None]).astype(float)
        began = time.perf_counter()
        weight = member * p
        coarse = (weight / np.maximum(weight.sum(1, keepdims=True), 1e-300)) @ z @ member.T
        reduce_s = time.perf_counter() - began
        names = np.unique(leaves // 7)
        goal, w = hexgrid.axial_np([g["node_id"] for g in row["goals"]]), np.array([g["w"] for g in row["goals"]])
        began = time.perf_counter()
        robust.robust_matrix(hexgrid.axial_np(names * 7), member @ p, goal, w, min(int(row["delta"]), len(names) - 1), float(row["eps"]), iters=iters, approx="none")
        return pd.DataFrame({"k": [len(leaves)], "delta": [int(row["delta"])], "solve_s": [seconds], "reduce_s": [reduce_s], "recalc_s": [time.perf_counter() - began], "row_error": [float(np.abs(coarse.sum(1) - 1).max())]})

    rows = forest.inputs(nodes, prior, tables.sampled_targets(spark), settings(spark, delta=list(deltas), eps=[eps]))
    return map_groups(rows, ["root_id", "delta", "eps"], run, "k int, delta int, solve_s double, reduce_s double, recalc_s double, row_error double")
