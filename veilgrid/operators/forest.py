"""Privacy forests: for every subtree of a level its own robust matrix. Subtrees are independent, so each is one task, its whole iteration inside it."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..session import map_groups
from . import robust

MATRIX = "root_id long, delta int, eps double, i long, j long, z double"
TRACE = "root_id long, delta int, eps double, pass int, loss double, change double, violated long, over double, solver string, steps int, gap double"


def request(privacy_l: int, delta: int) -> dict:
    """All that leaves the device: the level and how many cells may go. Neither a place nor the cells themselves."""
    return {"privacy_l": int(privacy_l), "delta": int(delta)}


def inputs(nodes: DataFrame, prior: DataFrame, targets: DataFrame, settings: DataFrame) -> DataFrame:
    """One row for each (root, setting): leaves, axial places and priors as arrays, beside targets (at most one leaf level) and the setting (delta, eps, ...).

    Roots without check-ins can be left out of prior: they are then not solved."""
    rows = nodes.join(prior.select("root_id", "leaf", "p_in"), ["root_id", "leaf"]).groupBy("root_id").agg(F.sort_array(F.collect_list(F.struct("leaf", "q", "r", "p_in"))).alias("cells"))
    goal = targets.agg(F.sort_array(F.collect_list(F.struct("node_id", "w"))).alias("goals"))
    return rows.crossJoin(F.broadcast(goal)).crossJoin(F.broadcast(settings))


def _solve(pdf: pd.DataFrame, **fixed):
    row = pdf.iloc[0]
    cells, goals = row["cells"], row["goals"]
    from ..functions import hexgrid

    leaves = np.array([c["leaf"] for c in cells])
    place = np.array([(c["q"], c["r"]) for c in cells])
    prior = np.array([c["p_in"] for c in cells], dtype=float)
    target, w = hexgrid.axial_np([g["node_id"] for g in goals]), np.array([g["w"] for g in goals])
    options = {k: row[k] for k in ("iters", "approx", "how", "damping") if k in pdf.columns} | fixed
    if "iters" in options:
        options["iters"] = int(options["iters"])
    return row, leaves, *robust.robust_matrix(place, prior, target, w, int(row["delta"]), float(row["eps"]), **options)


def build(nodes: DataFrame, prior: DataFrame, targets: DataFrame, settings: DataFrame, **options) -> DataFrame:
    """The matrices of all roots under all settings (delta, eps, and any of iters, approx, how, damping), in long layout."""

    def solve(pdf: pd.DataFrame) -> pd.DataFrame:
        row, leaves, z, _ = _solve(pdf, **options)
        n = len(leaves)
        return pd.DataFrame({"root_id": row["root_id"], "delta": int(row["delta"]), "eps": float(row["eps"]), "i": np.repeat(leaves, n), "j": np.tile(leaves, n), "z": z.ravel()})

    rows = inputs(nodes, prior, targets, settings)
    return map_groups(rows, ["root_id", *settings.columns], solve, MATRIX)


def trace(nodes: DataFrame, prior: DataFrame, targets: DataFrame, settings: DataFrame, **options) -> DataFrame:
    """How each root's iteration went: one row for each pass."""

    def solve(pdf: pd.DataFrame) -> pd.DataFrame:
        row, _, _, passes = _solve(pdf, **options)
        return pd.DataFrame([{"root_id": row["root_id"], "delta": int(row["delta"]), "eps": float(row["eps"]), **p} for p in passes])

    rows = inputs(nodes, prior, targets, settings)
    return map_groups(rows, ["root_id", *settings.columns], solve, TRACE)


def store(matrices: DataFrame, path: str, privacy_l: int, buckets: int = 64) -> None:
    """Parquet by level and bucket of roots, so that a lookup reads few files."""
    matrices.withColumns({"privacy_l": F.lit(privacy_l), "root_bucket": F.pmod("root_id", F.lit(buckets))}).write.mode("overwrite").partitionBy("privacy_l", "root_bucket").parquet(path)
