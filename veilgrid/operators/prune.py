"""Matrix pruning: cells leave, and each remaining row is scaled up to one again."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window



def prune(matrix: DataFrame, pruned: DataFrame, on_empty: str = "error") -> DataFrame:
    """matrix (root_id, i, j, z, and any columns of pruned besides root_id and leaf, as a draw number) without the rows and columns of pruned.

    A row all of whose mass goes: on_empty 'error' stops the query, 'uniform' spreads it over what is left."""
    if on_empty not in ("error", "uniform"):
        raise ValueError(on_empty)
    extra = [c for c in pruned.columns if c not in ("root_id", "leaf")]
    if extra:
        matrix = matrix.join(F.broadcast(pruned.select("root_id", *extra).distinct()), "root_id")
    keys = ["root_id", *extra]
    left = matrix.join(pruned.withColumnRenamed("leaf", "i"), [*keys, "i"], "left_anti").join(pruned.withColumnRenamed("leaf", "j"), [*keys, "j"], "left_anti")
    row = Window.partitionBy(*keys, "i")
    mass, cells = F.sum("z").over(row), F.count(F.lit(1)).over(row)
    empty = F.raise_error(F.lit("pruning takes all of a row's mass")).cast("double") if on_empty == "error" else F.lit(1.0) / F.col("_cells")
    return left.withColumns({"_mass": mass, "_cells": cells}).select(*keys, "i", "j", F.when(F.col("_mass") > 0, F.col("z") / F.col("_mass")).otherwise(empty).alias("z"))


def expand_to_leaves(pruned: DataFrame, level: int) -> DataFrame:
    """Inner nodes to prune (root_id, node_id at a level) as the leaves below them."""
    return pruned.select("root_id", F.explode(F.sequence(F.col("node_id") * 7**level, (F.col("node_id") + 1) * 7**level - 1)).alias("leaf"))


def draws(leaves: DataFrame, n_draws: int, sizes: list[int], spark=None) -> DataFrame:
    """root_id, n, draw, leaf: for every size n and draw, n leaves of each root in an order that the draw shuffles; integer arithmetic that SQL repeats."""
    s = spark or leaves.sparkSession
    order = ((F.col("leaf") + 1) * (2 * F.col("draw") + 1) * 7919 + F.col("draw") * 104729) % 1000003
    ranked = leaves.select("root_id", "leaf").crossJoin(F.broadcast(s.range(n_draws).select(F.col("id").alias("draw")))).withColumn("rank", F.row_number().over(Window.partitionBy("root_id", "draw").orderBy(order, "leaf")))
    return ranked.crossJoin(F.broadcast(s.createDataFrame([(n,) for n in sizes], "n int"))).where("rank <= n").select("root_id", "n", "draw", "leaf")


