"""Hexagonal grid arithmetic, as column expressions (and the same in numpy for kernels).

A leaf id is a base-7 path: digit 0 is the centre child, 1 to 6 its neighbours, the lowest digit the finest. A child's centre is the parent's, rotated
and scaled by a norm-7 matrix, plus a unit step; two matrices take turns by depth so that the grid does not drift round."""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Axial steps of the digits, the two norm-7 matrices, and per matrix the weight of r in the residue (q + weight * r) mod 7.
STEPS = [(0, 0), (1, 0), (0, 1), (-1, 1), (-1, 0), (0, -1), (1, -1)]
NORM7 = [((2, -1), (1, 3)), ((3, 1), (-1, 2))]
RESIDUE = [5, 3]
#: Offsets of the twelve neighbours of the graph approximation: six beside, six across a corner.
BESIDE = STEPS[1:]
ACROSS = [(1, 1), (-1, 2), (-2, 1), (-1, -1), (1, -2), (2, -1)]
EARTH_KM = 6371.0088
KM_PER_DEGREE = 111.32
SPACING_KM = 0.30
HEIGHT = 3
#: Where the two regions' roots are centred (latitude, longitude).
ORIGINS = {"D1": (37.77, -122.42), "D2": (40.71, -74.01)}


def _scaling(depth: int) -> np.ndarray:
    out = np.eye(2, dtype=np.int64)
    for k in range(depth):
        out = out @ np.array(NORM7[k % 2])
    return out


def digit_offsets(height: int = HEIGHT) -> list[tuple[list[int], list[int]]]:
    """For each digit place, what each digit adds to q and to r."""
    return [tuple((_scaling(k) @ np.array(STEPS).T)[axis].tolist() for axis in (0, 1)) for k in range(height)]


def axial(leaf: Column, height: int = HEIGHT) -> tuple[Column, Column]:
    """q and r of a leaf's centre."""
    out = []
    for axis in (0, 1):
        total = F.lit(0)
        for k, offsets in enumerate(digit_offsets(height)):
            digit = F.pmod(F.floor(leaf / 7**k).cast("long"), F.lit(7))
            total = total + F.element_at(F.array(*[F.lit(x) for x in offsets[axis]]), (digit + 1).cast("int"))
        out.append(total.cast("int"))
    return tuple(out)


def axial_np(leaves: np.ndarray, height: int = HEIGHT) -> np.ndarray:
    leaves = np.asarray(leaves, dtype=np.int64)
    out = np.zeros((len(leaves), 2), dtype=np.int64)
    for k, offsets in enumerate(digit_offsets(height)):
        out += np.array(offsets).T[leaves // 7**k % 7]
    return out


def ancestor(node: Column, levels: int) -> Column:
    return F.floor(node / 7**levels).cast("long")


def plane(q: Column, r: Column, spacing: float = SPACING_KM) -> tuple[Column, Column]:
    """Kilometres east and north of the origin."""
    return spacing * (q + r / F.lit(2.0)), F.lit(spacing * math.sqrt(3.0) / 2) * r


def geographic(x_km: Column, y_km: Column, origin: tuple[float, float]) -> tuple[Column, Column]:
    lat0, lon0 = origin
    return F.lit(lat0) + y_km / KM_PER_DEGREE, F.lit(lon0) + x_km / (KM_PER_DEGREE * math.cos(math.radians(lat0)))


def assign_leaf(df: DataFrame, lat: str = "lat", lon: str = "lon", origin: tuple[Column, Column] | tuple[float, float] = ORIGINS["D1"], out: str = "leaf", height: int = HEIGHT, spacing: float = SPACING_KM) -> DataFrame:
    """df with the leaf whose cell holds its point: to the plane, to fractional axial, cube rounding, then one lattice division for each digit. Each step is a
    column of its own, as every one is used several times. Null where coordinates are; a point outside the tree has no leaf either. origin may be columns."""
    keep = df.columns
    lat0, lon0 = (c if isinstance(c, Column) else F.lit(c) for c in origin)
    df = df.withColumns({"_y": (F.col(lat) - lat0) * KM_PER_DEGREE, "_x": (F.col(lon) - lon0) * (F.cos(F.radians(lat0)) * KM_PER_DEGREE)})
    df = df.withColumn("_fr", F.col("_y") / (spacing * math.sqrt(3.0) / 2)).withColumn("_fq", F.col("_x") / spacing - F.col("_fr") / 2)
    df = df.withColumns({"_rq": F.round("_fq"), "_rr": F.round("_fr"), "_rs": F.round(-F.col("_fq") - F.col("_fr"))})
    df = df.withColumns({"_dq": F.abs(F.col("_rq") - F.col("_fq")), "_dr": F.abs(F.col("_rr") - F.col("_fr")), "_ds": F.abs(F.col("_rs") + F.col("_fq") + F.col("_fr"))})
    dq, dr, ds = F.col("_dq"), F.col("_dr"), F.col("_ds")
    q = F.when((dq > dr) & (dq > ds), -F.col("_rr") - F.col("_rs")).otherwise(F.col("_rq")).cast("long")
    r = F.when((dq > dr) & (dq > ds), F.col("_rr")).otherwise(F.when(dr > ds, -F.col("_rq") - F.col("_rs")).otherwise(F.col("_rr"))).cast("long")
    df = df.withColumns({"_q": q, "_r": r, "_leaf": F.lit(0).cast("long")})
    for k in range(height):
        (a, b), (c, d) = NORM7[k % 2]
        weight = RESIDUE[k % 2]
        by_residue = {(s[0] + weight * s[1]) % 7: i for i, s in enumerate(STEPS)}
        df = df.withColumn("_d", F.element_at(F.array(*[F.lit(by_residue[m]) for m in range(7)]), (F.pmod(F.col("_q") + weight * F.col("_r"), F.lit(7)) + 1).cast("int")))
        df = df.withColumns({"_q0": F.col("_q") - F.element_at(F.array(*[F.lit(s[0]) for s in STEPS]), F.col("_d") + 1), "_r0": F.col("_r") - F.element_at(F.array(*[F.lit(s[1]) for s in STEPS]), F.col("_d") + 1)})
        df = df.withColumns({"_q": F.floor((d * F.col("_q0") - b * F.col("_r0")) / 7).cast("long"), "_r": F.floor((-c * F.col("_q0") + a * F.col("_r0")) / 7).cast("long"), "_leaf": F.col("_leaf") + F.col("_d").cast("long") * 7**k})
    return df.select(*[c for c in keep if c != out], F.when((F.col("_q") == 0) & (F.col("_r") == 0), F.col("_leaf")).alias(out))


def euclid(q1: Column, r1: Column, q2: Column, r2: Column, spacing: float = SPACING_KM) -> Column:
    dq, dr = q1 - q2, r1 - r2
    return F.lit(spacing) * F.sqrt((dq * dq + dq * dr + dr * dr).cast("double"))


def euclid_np(a: np.ndarray, b: np.ndarray, spacing: float = SPACING_KM) -> np.ndarray:
    d = a[:, None, :] - b[None, :, :]
    return spacing * np.sqrt((d[..., 0] ** 2 + d[..., 0] * d[..., 1] + d[..., 1] ** 2).astype(float))


def haversine(lat1: Column, lon1: Column, lat2: Column, lon2: Column) -> Column:
    a = F.pow(F.sin(F.radians(lat2 - lat1) / 2), 2) + F.cos(F.radians(lat1)) * F.cos(F.radians(lat2)) * F.pow(F.sin(F.radians(lon2 - lon1) / 2), 2)
    return F.lit(2 * EARTH_KM) * F.asin(F.sqrt(a))


def hops(q1: Column, r1: Column, q2: Column, r2: Column) -> Column:
    """Steps between cells on the twelve-neighbour lattice without borders. A step across a corner is worth two beside, so of the two axes that a
    shortest way uses, pairs of their steps merge."""
    dq, dr = q1 - q2, r1 - r2
    ds = -dq - dr
    near = F.greatest(F.abs(dq), F.abs(dr), F.abs(ds))
    middle = F.abs(dq) + F.abs(dr) + F.abs(ds) - near - F.least(F.abs(dq), F.abs(dr), F.abs(ds))
    return middle.cast("int")
