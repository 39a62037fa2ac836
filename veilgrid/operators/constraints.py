"""Which pairs of cells must be hard to tell apart: all of them, or the twelve neighbours of the graph approximation."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import hexgrid
from ..session import map_groups


def full(nodes: DataFrame, spacing: float = hexgrid.SPACING_KM) -> DataFrame:
    """root_id, i, j, w_km: every ordered pair, at its distance."""
    a = nodes.select("root_id", F.col("leaf").alias("i"), F.col("q").alias("qi"), F.col("r").alias("ri"))
    b = nodes.select("root_id", F.col("leaf").alias("j"), F.col("q").alias("qj"), F.col("r").alias("rj"))
    return a.join(b, "root_id").where("i <> j").select("root_id", "i", "j", hexgrid.euclid(F.col("qi"), F.col("ri"), F.col("qj"), F.col("rj"), spacing).alias("w_km"))


def hex_graph(nodes: DataFrame, spacing: float = hexgrid.SPACING_KM) -> DataFrame:
    """root_id, i, j, w_km: the neighbours that are in the root, each edge as long as the spacing. An equi-join on twelve offsets, not on all pairs."""
    steps = F.explode(F.array(*[F.struct(F.lit(q).alias("dq"), F.lit(r).alias("dr")) for q, r in hexgrid.BESIDE + hexgrid.ACROSS])).alias("s")
    a = nodes.select("root_id", F.col("leaf").alias("i"), "q", "r", steps).select("root_id", "i", (F.col("q") + F.col("s.dq")).alias("q"), (F.col("r") + F.col("s.dr")).alias("r"))
    b = nodes.select("root_id", F.col("leaf").alias("j"), "q", "r")
    return a.join(b, ["root_id", "q", "r"]).select("root_id", "i", "j", F.lit(spacing).alias("w_km"))


def build(nodes: DataFrame, approx: str = "graph") -> DataFrame:
    return {"graph": hex_graph, "none": full}[approx](nodes)


def count(nodes: DataFrame, approx: str = "graph") -> DataFrame:
    """root_id, cells, rows_n: inequality rows of the linear programme, one for each pair and column."""
    cells = nodes.groupBy("root_id").agg(F.count(F.lit(1)).alias("cells"))
    pairs = build(nodes, approx).groupBy("root_id").agg(F.count(F.lit(1)).alias("pairs"))
    return cells.join(pairs, "root_id", "left").select("root_id", "cells", (F.coalesce("pairs", F.lit(0)) * F.col("cells")).alias("rows_n"))


def graph_distance(edges: DataFrame) -> DataFrame:
    """root_id, i, j, g_km: shortest ways inside each root (borders and holes count), by Floyd and Warshall on one root at a time. Unreachable is null."""

    def shortest(pdf):
        import pandas as pd

        names = np.unique(np.concatenate([pdf["i"], pdf["j"]]))
        d = np.full((len(names), len(names)), np.inf)
        np.fill_diagonal(d, 0)
        d[np.searchsorted(names, pdf["i"]), np.searchsorted(names, pdf["j"])] = pdf["w_km"]
        for k in range(len(names)):
            d = np.minimum(d, d[:, k, None] + d[None, k])
        i, j = np.nonzero(np.isfinite(d))
        return pd.DataFrame({"root_id": pdf["root_id"].iloc[0], "i": names[i], "j": names[j], "g_km": d[i, j]})

    return map_groups(edges, ["root_id"], shortest, "root_id long, i long, j long, g_km double")


def lemma_check(nodes: DataFrame, edges: DataFrame | None = None) -> DataFrame:
    """root_id, pairs, failures, dilation: pairs whose graph distance is above the true one (none on whole hexagonal roots), and the greatest ratio. Where a
    leaf set has failures, their pairs must be added to the edges."""
    g = graph_distance(hex_graph(nodes) if edges is None else edges)
    d = full(nodes).withColumnRenamed("w_km", "d_km")
    both = d.join(g, ["root_id", "i", "j"], "left")
    return both.groupBy("root_id").agg(F.count(F.lit(1)).alias("pairs"), F.count_if(F.col("g_km").isNull() | (F.col("g_km") > F.col("d_km") * (1 + 1e-9))).alias("failures"), F.max(F.col("g_km") / F.col("d_km")).alias("dilation"))


def pairs_np(place: np.ndarray, approx: str = "graph", spacing: float = hexgrid.SPACING_KM) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """i, j, w of the constraint pairs of one leaf set. For the graph, pairs that the lemma fails for (holes, borders) are added at their distance.
    dilation: edges at their true length, to be used with the budget divided by the greatest ratio of ways."""
    d = hexgrid.euclid_np(place, place, spacing)
    n = len(place)
    if approx == "none":
        i, j = np.nonzero(~np.eye(n, dtype=bool))
        return i, j, d[i, j]
    step = place[:, None, :] - place[None, :, :]
    near = np.zeros((n, n), dtype=bool)
    for q, r in hexgrid.BESIDE + hexgrid.ACROSS:
        near |= (step[..., 0] == q) & (step[..., 1] == r)
    w = np.where(near, d if approx in ("dilation", "lazy") else spacing, np.inf)
    way = w.copy()
    np.fill_diagonal(way, 0)
    for k in range(n):
        way = np.minimum(way, way[:, k, None] + way[None, k])
    if approx == "graph":
        # Nearest first: an edge that is added often mends pairs farther apart as well.
        i, j = np.nonzero(np.triu(way > d * (1 + 1e-9), 1))
        for a, b in sorted(zip(i.tolist(), j.tolist(), strict=True), key=lambda p: d[p]):
            if way[a, b] > d[a, b] * (1 + 1e-9):
                w[a, b] = w[b, a] = d[a, b]
                way = np.minimum(way, np.minimum(way[:, a, None] + d[a, b] + way[None, b], way[:, b, None] + d[a, b] + way[None, a]))
    i, j = np.nonzero(np.isfinite(w))
    w = w[i, j]
    if approx == "dilation":
        off = ~np.eye(n, dtype=bool)
        w = w / max(1.0, float((way[off] / d[off]).max())) if n > 1 else w
    return i, j, w
