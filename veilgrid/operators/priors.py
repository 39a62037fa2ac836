"""Priors: shares of check-ins by cell, rolled up the tree."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..functions import hexgrid


def leaf_prior(checkins: DataFrame, leaves: DataFrame, smoothing: float = 0.0, by: list[str] | None = None) -> DataFrame:
    """leaf, n, p (and the columns `by`, each with its own total): counts over all leaves, those without check-ins too. Only partial counts are shuffled.

    smoothing is added to every count; without it, a scope without check-ins has p null."""
    by = by or []
    counts = checkins.groupBy(*by, "leaf").agg(F.count(F.lit(1)).alias("n"))
    frame = leaves.select("leaf")
    if by:
        frame = frame.crossJoin(F.broadcast(counts.select(*by).distinct()))
    filled = frame.join(counts, [*by, "leaf"], "left").select(*by, "leaf", F.coalesce("n", F.lit(0)).alias("n"))
    total = filled.groupBy(*by).agg(F.sum(F.col("n") + smoothing).alias("total"))
    joined = filled.join(F.broadcast(total), by) if by else filled.crossJoin(F.broadcast(total))
    return joined.select(*by, "leaf", "n", F.when(F.col("total") > 0, (F.col("n") + smoothing) / F.col("total")).alias("p"))


def rollup_prior(prior: DataFrame, height: int = hexgrid.HEIGHT) -> DataFrame:
    """level, node_id, n, p at every level from the leaves' prior: one expansion and one partial aggregate, not one job for each level."""
    levels = F.explode(F.array(*[F.struct(F.lit(k).alias("level"), hexgrid.ancestor(F.col("leaf"), k).alias("node_id")) for k in range(height + 1)]))
    return prior.select(levels.alias("at"), "n", "p").groupBy("at.level", "at.node_id").agg(F.sum("n").alias("n"), F.sum("p").alias("p"))


def in_root(prior: DataFrame, level: int) -> DataFrame:
    """root_id, leaf, n, p, p_in: p_in is the prior within the subtree; where a subtree has none, its leaves are alike."""
    w = Window.partitionBy("root_id")
    rooted = prior.select(hexgrid.ancestor(F.col("leaf"), level).alias("root_id"), "leaf", "n", "p")
    return rooted.withColumn("p_in", F.when(F.sum("p").over(w) > 0, F.col("p") / F.sum("p").over(w)).otherwise(F.lit(1.0) / F.count(F.lit(1)).over(w)))
