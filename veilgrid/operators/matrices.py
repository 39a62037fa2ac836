"""Closed-form obfuscation matrices, and the two layouts of any matrix: long (root_id, i, j, z) and packed (root_id, i, cols, z, cdf)."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..session import map_arrow
from . import cost


def exponential(nodes: DataFrame, eps: float, metric: str = "euclid") -> DataFrame:
    """z falls with exp(-eps * d / 2), each row normalised: private by the triangle inequality, and a comparison for the optimised ones."""
    w = Window.partitionBy("root_id", "i")
    raw = cost.pair_distance(nodes, metric).withColumn("k", F.exp(F.lit(-eps / 2) * F.col("d_km")))
    return raw.select("root_id", "i", "j", (F.col("k") / F.sum("k").over(w)).alias("z"))


def uniform(nodes: DataFrame) -> DataFrame:
    w = Window.partitionBy("root_id", "i")
    return cost.pair_distance(nodes).select("root_id", "i", "j", (F.lit(1.0) / F.count(F.lit(1)).over(w)).alias("z"))


def identity(nodes: DataFrame) -> DataFrame:
    return cost.pair_distance(nodes).select("root_id", "i", "j", F.when(F.col("i") == F.col("j"), 1.0).otherwise(0.0).alias("z"))


def pack(matrix: DataFrame) -> DataFrame:
    """One row for each (root_id, i): cols ascending, z beside, and the running sum for sampling."""
    rows = matrix.groupBy("root_id", "i").agg(F.sort_array(F.collect_list(F.struct("j", "z"))).alias("cells"))
    z = F.col("cells.z")
    return rows.select("root_id", "i", F.col("cells.j").alias("cols"), z.alias("z"), cumulative(z).alias("cdf"))


def cumulative(z: Column) -> Column:
    """Running sums of an array, in one fold."""
    start = F.struct(F.lit(0.0).alias("sum"), F.array().cast("array<double>").alias("out"))
    return F.aggregate(z, start, lambda acc, x: F.struct((acc["sum"] + x).alias("sum"), F.concat(acc["out"], F.array(acc["sum"] + x)).alias("out")), lambda acc: acc["out"])


def unpack(packed: DataFrame) -> DataFrame:
    return packed.select("root_id", "i", F.explode(F.arrays_zip("cols", "z")).alias("c")).select("root_id", "i", F.col("c.cols").alias("j"), F.col("c.z").alias("z"))


def laplace_latlon(points: DataFrame, eps: float, u1: Column, u2: Column) -> DataFrame:
    """points (lat, lon) with independent Laplace noise on both axes (eps for each km, by inverse distribution), the older practice to compare with."""

    def noise(u: Column) -> Column:
        centred = u - F.lit(0.5)
        return -F.signum(centred) * F.log1p(-2 * F.abs(centred) + 1e-15) / F.lit(eps)

    dy, dx = noise(u1), noise(u2)
    return points.withColumns({"lat_noised": F.col("lat") + dy / 111.32, "lon_noised": F.col("lon") + dx / (111.32 * F.cos(F.radians("lat")))})


#: Vectors of a block, about; rows of a block that one step compares with another block.
BLOCK, STEP = 256, 32


def metric_tops(vectors: DataFrame) -> DataFrame:
    """vectors (label, vec_id, embedding) -> root_id, i, top: the greatest entry of each row of the matrix exp(-d) over all vectors of a label, normalised by
    row. Blocks of a label meet in pairs; a task gives sums and maxima of rows only. A vector that is null has top null and counts for no other."""
    v = vectors.where("label is not null").select("label", "vec_id", F.col("embedding").cast("array<double>").alias("e"))
    count = v.groupBy("label").agg(F.ceil(F.count(F.lit(1)) / BLOCK).alias("blocks"))
    v = v.join(F.broadcast(count), "label").withColumn("block", F.pmod(F.xxhash64("vec_id"), "blocks"))
    a = v.groupBy("label", "block").agg(F.collect_list(F.struct("vec_id", "e")).alias("a"))
    b = v.where("e is not null").groupBy("label", "block").agg(F.collect_list("e").alias("b")).drop("block")
    pairs = a.join(b, "label").select("label", "a", "b")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for k in range(batch.num_rows):
                label, rows, others = (batch.column(c)[k].as_py() for c in range(3))
                held = [r for r in rows if r["e"] is not None]
                y = np.array(others, dtype=float)
                total, top = np.zeros(len(held)), np.zeros(len(held))
                for i in range(0, len(held), STEP):
                    x = np.array([r["e"] for r in held[i : i + STEP]], dtype=float)
                    near = np.exp(-np.sqrt(((x[:, None, :] - y[None, :, :]) ** 2).sum(axis=2)))
                    total[i : i + STEP], top[i : i + STEP] = near.sum(axis=1), near.max(axis=1)
                ids = [r["vec_id"] for r in held]
                yield pa.RecordBatch.from_arrays([pa.array([label] * len(ids), pa.int64()), pa.array(ids, pa.int64()), pa.array(total), pa.array(top)], ["root_id", "i", "total", "top"])

    part = map_arrow(pairs.repartition(F.col("label"), F.xxhash64("a"), F.xxhash64("b")), run, "root_id long, i long, total double, top double")
    sums = part.groupBy("root_id", "i").agg(F.round(F.max("top") / F.sum("total"), 6).alias("top"))
    every = v.select(F.col("label").cast("long").alias("root_id"), F.col("vec_id").alias("i")).distinct()
    return every.alias("v").join(sums.alias("s"), (F.col("v.root_id") == F.col("s.root_id")) & F.col("v.i").eqNullSafe(F.col("s.i")), "left").select("v.root_id", "v.i", "s.top")
