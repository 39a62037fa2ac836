"""SQL functions: bodies that inline into plans, and table functions."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql.functions import pandas_udf, udtf

from ..session import ship
from . import hexgrid


def top_mass(delta: int):
    """The delta greatest entries of a group added up, as an aggregate for SQL and groupBy; packed rows have a native form (slice of a sorted array)."""

    @pandas_udf("double")
    def top(z: pd.Series) -> float:
        return float(z.nlargest(delta).sum())

    return top


def register(spark: SparkSession) -> None:
    """hex_ancestor, hex_distance_km, haversine_km as SQL bodies; hex_disk and tree_leaves as table functions."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION hex_ancestor(node BIGINT, levels INT) RETURNS BIGINT RETURN CAST(FLOOR(node / POWER(7, levels)) AS BIGINT)")
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION hex_distance_km(q1 INT, r1 INT, q2 INT, r2 INT) RETURNS DOUBLE RETURN {hexgrid.SPACING_KM}D * SQRT(CAST((q1 - q2) * (q1 - q2) + (q1 - q2) * (r1 - r2) + (r1 - r2) * (r1 - r2) AS DOUBLE))")
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION haversine_km(a1 DOUBLE, o1 DOUBLE, a2 DOUBLE, o2 DOUBLE) RETURNS DOUBLE RETURN {2 * hexgrid.EARTH_KM}D * ASIN(SQRT(POWER(SIN(RADIANS(a2 - a1) / 2), 2) + COS(RADIANS(a1)) * COS(RADIANS(a2)) * POWER(SIN(RADIANS(o2 - o1) / 2), 2)))")
    ship(spark)
    spark.udf.register("top_mass_2", top_mass(2))
    spark.udtf.register("hex_disk", HexDisk)
    spark.udtf.register("tree_leaves", TreeLeaves)


@udtf(returnType="q int, r int, ring int")
class HexDisk:
    """All cells up to a radius around a cell."""

    def eval(self, q: int, r: int, radius: int):
        for dq in range(-radius, radius + 1):
            for dr in range(max(-radius, -dq - radius), min(radius, -dq + radius) + 1):
                yield q + dq, r + dr, max(abs(dq), abs(dr), abs(dq + dr))


@udtf(returnType="leaf bigint")
class TreeLeaves:
    """The leaves below a node of a level."""

    def eval(self, node: int, level: int):
        for leaf in range(node * 7**level, (node + 1) * 7**level):
            yield (leaf,)
