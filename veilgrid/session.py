"""Executors need this package: it is zipped once for each Spark application and handed to them by Spark itself."""

from __future__ import annotations

import ctypes
import os
import tempfile
import zipfile
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, GroupedData, SparkSession

_SHIPPED: set[str] = set()


def ship(spark: SparkSession) -> None:
    app = spark.sparkContext.applicationId
    if app in _SHIPPED:
        return
    top = os.path.dirname(os.path.abspath(__file__))
    path = os.path.join(tempfile.mkdtemp(prefix="veilgrid-code-"), "veilgrid_code.zip")
    with zipfile.ZipFile(path, "w") as z:
        for folder, _, names in os.walk(top):
            for name in sorted(names):
                if name.endswith(".py"):
                    file = os.path.join(folder, name)
                    z.write(file, os.path.join("veilgrid", os.path.relpath(file, top)))
    spark.sparkContext.addPyFile(path)
    _SHIPPED.add(app)


def trim() -> None:
    """Give freed memory back to the system, Arrow's own included: an idle Python worker otherwise keeps what its last task needed."""
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL("libc.so.6").malloc_trim(0)
    except (OSError, AttributeError):  # another C library
        pass


def giving_back(run: Callable) -> Callable:
    """run, and then what it held goes back to the system. Within run that is too early: its own variables still hold its last batch and tables."""

    def whole(batches: Iterator) -> Iterator:
        yield from run(batches)
        trim()

    return whole


def map_arrow(df: DataFrame, run: Callable, schema) -> DataFrame:
    """mapInArrow with this package on the executors, whose workers keep no memory of it."""
    ship(df.sparkSession)
    return df.mapInArrow(giving_back(run), schema)


def map_groups(df: DataFrame, keys: list, run: Callable, schema) -> DataFrame:
    """applyInPandas by key with this package on the executors."""
    ship(df.sparkSession)
    grouped: GroupedData = df.groupBy(*keys)
    return grouped.applyInPandas(run, schema)
