"""Audits: does a matrix hold what it promises, and what can an adversary make of it."""

from __future__ import annotations

import itertools

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..session import map_groups

#: Relative tolerance: an absolute one would hide violations among small entries.
TOLERANCE = 1e-6


def row_sums(matrix: DataFrame) -> DataFrame:
    return matrix.groupBy("root_id", "i").agg(F.sum("z").alias("total"))


def violations(matrix: DataFrame, distances: DataFrame, eps: float, tolerance: float = TOLERANCE) -> DataFrame:
    """root_id, checked, violated: ordered pairs of rows x columns. Rows meet by column within a root; for matrices of audit size."""
    a = matrix.select("root_id", "i", F.col("j").alias("l"), F.col("z").alias("zi"))
    b = matrix.select("root_id", F.col("i").alias("j"), F.col("j").alias("l"), F.col("z").alias("zj"))
    pairs = a.join(b, ["root_id", "l"]).where("i <> j").join(distances.select("root_id", "i", "j", "d_km"), ["root_id", "i", "j"])
    broken = F.col("zi") > F.exp(F.lit(eps) * F.col("d_km")) * F.col("zj") * (1 + tolerance)
    return pairs.groupBy("root_id").agg(F.count(F.lit(1)).alias("checked"), F.count_if(broken).alias("violated"))


def posterior(matrix: DataFrame, prior: DataFrame) -> DataFrame:
    """root_id, i, l, post: the share of i among those who report l."""
    w = Window.partitionBy("root_id", "l")
    joint = matrix.join(prior.select("root_id", F.col("leaf").alias("i"), "p_in"), ["root_id", "i"]).select("root_id", "i", F.col("j").alias("l"), "p_in", (F.col("p_in") * F.col("z")).alias("pz"))
    return joint.select("root_id", "i", "l", "p_in", F.when(F.sum("pz").over(w) > 0, F.col("pz") / F.sum("pz").over(w)).alias("post"))


def posterior_violations(matrix: DataFrame, prior: DataFrame, distances: DataFrame, eps: float, tolerance: float = TOLERANCE) -> DataFrame:
    """As violations(), in posterior odds against prior odds, for cells with a prior."""
    post = posterior(matrix, prior).where("p_in > 0")
    a = post.select("root_id", "i", "l", F.col("post").alias("a"), F.col("p_in").alias("pa"))
    b = post.select("root_id", F.col("i").alias("j"), "l", F.col("post").alias("b"), F.col("p_in").alias("pb"))
    pairs = a.join(b, ["root_id", "l"]).where("i <> j").join(distances.select("root_id", "i", "j", "d_km"), ["root_id", "i", "j"])
    broken = F.col("a") * F.col("pb") > F.exp(F.lit(eps) * F.col("d_km")) * F.col("b") * F.col("pa") * (1 + tolerance)
    return pairs.groupBy("root_id").agg(F.count(F.lit(1)).alias("checked"), F.count_if(broken).alias("violated"))


def max_eps(matrix: DataFrame, distances: DataFrame) -> DataFrame:
    """root_id, eps_max: the budget that the matrix really needs; infinite where an entry is zero beside a positive one."""
    a = matrix.select("root_id", "i", F.col("j").alias("l"), F.col("z").alias("zi"))
    b = matrix.select("root_id", F.col("i").alias("j"), F.col("j").alias("l"), F.col("z").alias("zj"))
    pairs = a.join(b, ["root_id", "l"]).where("i <> j and zi > 0").join(distances.select("root_id", "i", "j", "d_km"), ["root_id", "i", "j"])
    ratio = F.when(F.col("zj") > 0, F.log(F.col("zi") / F.nullif(F.col("zj"), F.lit(0.0))) / F.col("d_km")).otherwise(F.lit(float("inf")))
    return pairs.groupBy("root_id").agg(F.max(ratio).alias("eps_max"))


def adversary(matrix: DataFrame, prior: DataFrame, distances: DataFrame) -> DataFrame:
    """root_id, error_prior, error_post: expected distance between the true cell and the best guess, before and after the report is seen."""
    joint = matrix.join(prior.select("root_id", F.col("leaf").alias("i"), "p_in"), ["root_id", "i"]).select("root_id", "i", F.col("j").alias("l"), (F.col("p_in") * F.col("z")).alias("pz"))
    d = distances.select("root_id", "i", F.col("j").alias("guess"), "d_km")
    by_guess = joint.join(d, ["root_id", "i"]).groupBy("root_id", "l", "guess").agg(F.sum(F.col("pz") * F.col("d_km")).alias("err"))
    after = by_guess.groupBy("root_id", "l").agg(F.min("err").alias("err")).groupBy("root_id").agg(F.sum("err").alias("error_post"))
    before = prior.select("root_id", F.col("leaf").alias("i"), "p_in").join(d, ["root_id", "i"]).groupBy("root_id", "guess").agg(F.sum(F.col("p_in") * F.col("d_km")).alias("err")).groupBy("root_id").agg(F.min("err").alias("error_prior"))
    return before.join(after, "root_id")


def policy_violations(kept: DataFrame, failing: DataFrame) -> DataFrame:
    """Cells that a user may still report although a preference rules them out."""
    return kept.join(failing, ["user_id", "leaf"], "left_semi")


# ---------------------------------------------------------------- kernels


def pruned_np(z: np.ndarray, out: np.ndarray) -> np.ndarray:
    stay = np.ones(len(z), dtype=bool)
    stay[out] = False
    left = z[np.ix_(stay, stay)]
    return left / np.maximum(left.sum(1, keepdims=True), 1e-300)


def violated_np(z: np.ndarray, x: np.ndarray, tolerance: float = TOLERANCE) -> int:
    """How many (i, j, column) break z_i <= exp(x_ij) z_j; in blocks of columns, so that memory stays at pairs x block."""
    n, bad = len(z), 0
    limit = np.exp(x) * (1 + tolerance)
    np.fill_diagonal(limit, np.inf)
    for a in range(0, n, 32):
        part = z[:, a : a + 32]
        bad += int((part[:, None, :] > limit[..., None] * part[None]).sum())
    return bad


def is_prunable_np(z: np.ndarray, x: np.ndarray, delta: int, mode: str = "exhaustive", draws: int = 500, seed: int = 0) -> tuple[int, int]:
    """(sets tried, sets after which a constraint is broken), over all sets of up to delta cells or over drawn ones."""
    n = len(z)
    if mode == "exhaustive":
        sets = [s for k in range(delta + 1) for s in itertools.combinations(range(n), k)]
    else:
        rng = np.random.default_rng(seed)
        sets = [tuple(rng.choice(n, size=delta, replace=False)) for _ in range(draws)]
    bad = 0
    for s in sets:
        stay = np.setdiff1d(np.arange(n), s)
        bad += violated_np(pruned_np(z, np.array(s, dtype=int)), x[np.ix_(stay, stay)]) > 0
    return len(sets), bad


def is_prunable(matrix: DataFrame, distances: DataFrame, eps: float, delta: int, mode: str = "exhaustive", draws: int = 500) -> DataFrame:
    """root_id, sets, broken: one root in one task."""
    rows = matrix.join(distances.select("root_id", "i", "j", "d_km"), ["root_id", "i", "j"])

    def check(pdf):
        import pandas as pd

        z, d = (pdf.pivot(index="i", columns="j", values=c).to_numpy() for c in ("z", "d_km"))
        sets, broken = is_prunable_np(z, eps * d, delta, mode, draws)
        return pd.DataFrame({"root_id": [pdf["root_id"].iloc[0]], "sets": [sets], "broken": [broken]})

    return map_groups(rows, ["root_id"], check, "root_id long, sets long, broken long")
