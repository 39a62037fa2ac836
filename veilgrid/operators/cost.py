"""Utility and quality loss: how far off a travel distance is when it is told from the reported cell."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import hexgrid
from ..plans import choose


def pair_distance(nodes: DataFrame, metric: str = "euclid") -> DataFrame:
    """root_id, i, j, d_km for every ordered pair of leaves of a root, i = j too."""
    a = nodes.select("root_id", F.col("leaf").alias("i"), F.col("q").alias("qi"), F.col("r").alias("ri"), F.col("lat").alias("ai"), F.col("lon").alias("oi"))
    b = nodes.select("root_id", F.col("leaf").alias("j"), F.col("q").alias("qj"), F.col("r").alias("rj"), F.col("lat").alias("aj"), F.col("lon").alias("oj"))
    d = hexgrid.euclid(F.col("qi"), F.col("ri"), F.col("qj"), F.col("rj")) if metric == "euclid" else hexgrid.haversine(F.col("ai"), F.col("oi"), F.col("aj"), F.col("oj"))
    return a.join(b, "root_id").select("root_id", "i", "j", d.alias("d_km"))


def utility(d_in: Column, d_jn: Column) -> Column:
    return F.abs(d_in - d_jn)


def target_distance(nodes: DataFrame, targets: DataFrame, metric: str = "euclid", origin: tuple[float, float] = hexgrid.ORIGINS["D1"]) -> DataFrame:
    """root_id, leaf, target, w, d_km, in the plane or on the globe (haversine). Targets are a short list, broadcast where they are counted to be one."""
    t = targets.select(F.col("node_id").alias("target"), "w")
    q, r = hexgrid.axial(F.col("target"))
    t = t.withColumns({"tq": q, "tr": r})
    if metric == "haversine":
        lat, lon = hexgrid.geographic(*hexgrid.plane(F.col("tq"), F.col("tr")), origin)
        t = t.withColumns({"tlat": lat, "tlon": lon})
        d = hexgrid.haversine(F.col("lat"), F.col("lon"), F.col("tlat"), F.col("tlon"))
    elif metric == "euclid":
        d = hexgrid.euclid(F.col("q"), F.col("r"), F.col("tq"), F.col("tr"))
    else:
        raise ValueError(metric)
    return nodes.crossJoin(choose.maybe_broadcast(t)).select("root_id", "leaf", "target", "w", d.alias("d_km"))


def _pairs(distances: DataFrame) -> DataFrame:
    """root_id, i, j, a, b: each ordered pair of leaves of a root, with the distances of either to all targets as an array; K squared rows, whatever the targets."""
    by = distances.groupBy("root_id", "leaf").agg(F.sort_array(F.collect_list(F.struct("target", "w", F.col("d_km").alias("d")))).alias("t"))
    a, b = by.select("root_id", F.col("leaf").alias("i"), F.col("t").alias("a")), by.select("root_id", F.col("leaf").alias("j"), F.col("t").alias("b"))
    return a.join(b, "root_id")


def _weighed(weight) -> Column:
    return F.aggregate(F.zip_with("a", "b", lambda x, y: weight(x) * utility(x["d"], y["d"])), F.lit(0.0), lambda acc, x: acc + x)


def mean_utility(nodes: DataFrame, targets: DataFrame) -> DataFrame:
    """root_id, i, j, u: the utility of each pair, averaged over the targets alike."""
    return _pairs(target_distance(nodes, targets)).select("root_id", "i", "j", (_weighed(lambda x: F.lit(1.0)) / F.size("a")).alias("u"))


def cost_matrix(nodes: DataFrame, prior: DataFrame, targets: DataFrame, metric: str = "euclid") -> DataFrame:
    """root_id, i, j, c: prior of i times the targets' weighted utility of reporting j."""
    u = _pairs(target_distance(nodes, targets, metric)).select("root_id", "i", "j", _weighed(lambda x: x["w"]).alias("u"))
    return u.join(prior.select("root_id", F.col("leaf").alias("i"), "p_in"), ["root_id", "i"]).select("root_id", "i", "j", (F.col("p_in") * F.col("u")).alias("c"))


def quality_loss(matrix: DataFrame, cost: DataFrame) -> DataFrame:
    return matrix.join(cost, ["root_id", "i", "j"]).groupBy("root_id").agg(F.sum(F.col("z") * F.col("c")).alias("loss"))


def quality_loss_by_target(matrix: DataFrame, nodes: DataFrame, prior: DataFrame, targets: DataFrame) -> DataFrame:
    """root_id, target, loss: the expected error for each target alone."""
    d = target_distance(nodes, targets)
    a, b = d.select("root_id", F.col("leaf").alias("i"), "target", F.col("d_km").alias("di")), d.select("root_id", F.col("leaf").alias("j"), "target", F.col("d_km").alias("dj"))
    weighted = matrix.join(prior.select("root_id", F.col("leaf").alias("i"), "p_in"), ["root_id", "i"])
    return weighted.join(a, ["root_id", "i"]).join(b, ["root_id", "j", "target"]).groupBy("root_id", "target").agg(F.sum(F.col("p_in") * F.col("z") * utility(F.col("di"), F.col("dj"))).alias("loss"))


def cost_np(place: np.ndarray, prior: np.ndarray, target_place: np.ndarray, w: np.ndarray, spacing: float = hexgrid.SPACING_KM) -> np.ndarray:
    d = hexgrid.euclid_np(place, target_place, spacing)
    u = np.zeros((len(place), len(place)))
    for n in range(len(w)):
        u += w[n] * np.abs(d[:, n, None] - d[None, :, n])
    return prior[:, None] * u
