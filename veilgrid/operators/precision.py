"""Precision reduction: a coarser matrix by aggregation instead of another optimisation."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import hexgrid


def reduce(matrix: DataFrame, prior: DataFrame, level: int, zero: str = "uniform") -> DataFrame:
    """root_id, i, j, z over the ancestors at level: rows are averaged by prior, columns added up. One join and one aggregate.

    Priors are those of the cells that are left. An ancestor whose cells have no prior: its rows count alike ('uniform') or it goes ('drop')."""
    if zero not in ("uniform", "drop"):
        raise ValueError(zero)
    rows = matrix.join(prior.select("root_id", F.col("leaf").alias("i"), "p_in"), ["root_id", "i"])
    up = lambda c: hexgrid.ancestor(F.col(c), level)
    cells = rows.groupBy("root_id", up("i").alias("i"), up("j").alias("j")).agg(F.sum(F.col("p_in") * F.col("z")).alias("pz"), F.sum("z").alias("z"))
    weight = rows.select("root_id", "i", "p_in").distinct().groupBy("root_id", up("i").alias("i")).agg(F.sum("p_in").alias("p"), F.count(F.lit(1)).alias("n"))
    joined = cells.join(weight, ["root_id", "i"])
    if zero == "drop":
        joined = joined.where("p > 0")
    return joined.select("root_id", "i", "j", F.when(F.col("p") > 0, F.col("pz") / F.col("p")).otherwise(F.col("z") / F.col("n")).alias("z"))
