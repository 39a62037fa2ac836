"""Location trees: generated hexagonal ones and given ones, levels, descendants, checks."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import hexgrid


def hex_tree(spark: SparkSession, height: int = hexgrid.HEIGHT, spacing: float = hexgrid.SPACING_KM, origin: tuple[float, float] = hexgrid.ORIGINS["D1"]) -> DataFrame:
    """All nodes: level, node_id, parent_id, q, r, x_km, y_km, lat, lon. A node's centre is that of its centre leaf."""
    levels = None
    for level in range(height + 1):
        part = spark.range(7 ** (height - level)).select(F.lit(level).alias("level"), F.col("id").alias("node_id"), F.when(F.lit(level < height), hexgrid.ancestor(F.col("id"), 1)).alias("parent_id"), (F.col("id") * 7**level).alias("leaf"))
        levels = part if levels is None else levels.unionByName(part)
    return _placed(levels, height, spacing, origin)


def over_leaves(leaves: DataFrame, height: int = hexgrid.HEIGHT, spacing: float = hexgrid.SPACING_KM, origin: tuple[float, float] = hexgrid.ORIGINS["D1"]) -> DataFrame:
    """The nodes of hex_tree() that have one of the leaves (leaf, any number of times, nulls left out) below them, or are one."""
    level = F.explode(F.array(*[F.lit(k) for k in range(height + 1)])).alias("level")
    width = F.pow(F.lit(7), F.col("level")).cast("long")
    nodes = leaves.where("leaf is not null").select("leaf").distinct().select("leaf", level).select("level", F.floor(F.col("leaf") / width).cast("long").alias("node_id")).distinct()
    parent = F.when(F.col("level") < height, hexgrid.ancestor(F.col("node_id"), 1))
    return _placed(nodes.select("level", "node_id", parent.alias("parent_id"), (F.col("node_id") * width).alias("leaf")), height, spacing, origin)


def _placed(levels: DataFrame, height: int, spacing: float, origin: tuple[float, float]) -> DataFrame:
    """level, node_id, parent_id, leaf (the centre one) with their places."""
    q, r = hexgrid.axial(F.col("leaf"), height)
    placed = levels.withColumns({"q": q, "r": r})
    x, y = hexgrid.plane(F.col("q"), F.col("r"), spacing)
    lat, lon = hexgrid.geographic(F.col("x_km"), F.col("y_km"), origin)
    return placed.withColumns({"x_km": x, "y_km": y}).select("level", "node_id", "parent_id", "q", "r", "x_km", "y_km", lat.alias("lat"), lon.alias("lon"))


def square_tree(spark: SparkSession, height: int = hexgrid.HEIGHT, side: int = 3, spacing: float = hexgrid.SPACING_KM) -> DataFrame:
    """A square grid of side x side children, for comparison: neighbours lie at two distances there."""
    levels = None
    for level in range(height + 1):
        x, y = F.lit(0), F.lit(0)
        for k in range(height - level):
            digit = F.pmod(F.floor(F.col("id") / side ** (2 * k)).cast("long"), F.lit(side * side))
            x, y = x + digit % side * side ** (k + level), y + F.floor(digit / side) * side ** (k + level)
        half = (side**level - 1) / 2
        part = spark.range(side ** (2 * (height - level))).select(F.lit(level).alias("level"), F.col("id").alias("node_id"), F.when(F.lit(level < height), F.floor(F.col("id") / side**2).cast("long")).alias("parent_id"), ((x + half) * spacing).alias("x_km"), ((y + half) * spacing).alias("y_km"))
        levels = part if levels is None else levels.unionByName(part)
    return levels


def from_edges(edges: DataFrame) -> DataFrame:
    """node_id, parent_id (null at the root) -> level, node_id, parent_id, root distance by one equi-join for each level; as many as the tree is high."""
    reached = edges.where("parent_id is null").select("node_id", "parent_id", F.lit(0).alias("depth"))
    out, depth = reached, 0
    while True:
        depth += 1
        reached = edges.join(reached.select(F.col("node_id").alias("parent_id")), "parent_id").select("node_id", "parent_id", F.lit(depth).alias("depth"))
        if reached.isEmpty():
            break
        out = out.unionByName(reached)
    height = depth - 1
    return out.select((F.lit(height) - F.col("depth")).alias("level"), "node_id", "parent_id")


def validate(tree: DataFrame) -> DataFrame:
    """rule, n: how often each rule of a location tree is broken. Rooted, every parent there, levels rise by one, no node twice, balanced."""
    top = tree.agg(F.max("level").alias("top"))
    parents = tree.select(F.col("level").alias("parent_level"), F.col("node_id").alias("parent_id"))
    rooted = tree.where("parent_id is null").agg(F.lit("one_root").alias("rule"), F.abs(F.count(F.lit(1)) - 1).alias("n"))
    orphans = tree.where("parent_id is not null").join(parents, (tree.parent_id == parents.parent_id) & (tree.level + 1 == parents.parent_level), "left_anti").agg(F.lit("parent_there").alias("rule"), F.count(F.lit(1)).alias("n"))
    twice = tree.groupBy("level", "node_id").count().where("count > 1").agg(F.lit("disjoint").alias("rule"), F.count(F.lit(1)).alias("n"))
    childless = tree.where("level > 0").join(tree.where("parent_id is not null").select(F.col("parent_id").alias("node_id"), (F.col("level") + 1).alias("level")).distinct(), ["level", "node_id"], "left_anti").agg(F.lit("balanced").alias("rule"), F.count(F.lit(1)).alias("n"))
    root_level = tree.where("parent_id is null").crossJoin(F.broadcast(top)).where("level <> top").agg(F.lit("root_on_top").alias("rule"), F.count(F.lit(1)).alias("n"))
    return rooted.unionByName(orphans).unionByName(twice).unionByName(childless).unionByName(root_level)


def nodes_at(tree: DataFrame, level: int) -> DataFrame:
    return tree.where(F.col("level") == level)


def children(tree: DataFrame, level: int, node_id: int) -> DataFrame:
    return tree.where((F.col("level") == level - 1) & ancestor_range(F.col("node_id"), node_id, 1))


def ancestor_range(node: Column, ancestor_id: int, levels: int) -> Column:
    """node lies under the ancestor, as a range that file statistics can prune by."""
    return (node >= ancestor_id * 7**levels) & (node < (ancestor_id + 1) * 7**levels)


def leaves_under(tree: DataFrame, level: int) -> DataFrame:
    """root_id, leaf, q, r, x_km, y_km for the subtrees of a level: all leaves of every node there."""
    return tree.where("level = 0").select(hexgrid.ancestor(F.col("node_id"), level).alias("root_id"), F.col("node_id").alias("leaf"), "q", "r", "x_km", "y_km", "lat", "lon")


def subtree(tree: DataFrame, level: int, node_id: int) -> DataFrame:
    """The node and all below it."""
    keep = None
    for below in range(level + 1):
        rule = (F.col("level") == level - below) & ancestor_range(F.col("node_id"), node_id, below)
        keep = rule if keep is None else keep | rule
    return tree.where(keep)


def first_leaves(spark: SparkSession, k: int) -> DataFrame:
    """The first k leaves in path order, as one root, for sizes that are no full subtree."""
    q, r = hexgrid.axial(F.col("id"))
    x, y = hexgrid.plane(F.col("q"), F.col("r"))
    lat, lon = hexgrid.geographic(F.col("x_km"), F.col("y_km"), hexgrid.ORIGINS["D1"])
    return spark.range(k).select(F.lit(0).cast("long").alias("root_id"), F.col("id").alias("leaf"), q.alias("q"), r.alias("r")).withColumns({"x_km": x, "y_km": y}).withColumns({"lat": lat, "lon": lon})
