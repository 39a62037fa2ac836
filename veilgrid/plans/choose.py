"""Which way to take by size: what Catalyst cannot tell from a plan alone."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Rows that may be broadcast, rows of a matrix that the SQL audit may pair with each other, and cells of a leaf set that one task solves.
BROADCAST_ROWS, AUDIT_CELLS, ONE_TASK_CELLS = 1_000_000, 100, 400


def maybe_broadcast(df: DataFrame, rows: int = BROADCAST_ROWS) -> DataFrame:
    """df, broadcast if it is counted to be small enough; the count stops at the bound."""
    return F.broadcast(df) if df.limit(rows + 1).count() <= rows else df


def audit_way(cells: int) -> str:
    """'sql' pairs rows in a join (K cubed of them), 'task' counts inside one task for each root."""
    return "sql" if cells <= AUDIT_CELLS else "task"


def solve_way(cells: int) -> str:
    return "task" if cells <= ONE_TASK_CELLS else "columns"


def salted(df: DataFrame, key: str, salts: int, by: str) -> DataFrame:
    """df with a salt from another column, so that a hot key is spread over tasks; its partner must be exploded over the same salts."""
    return df.withColumn("salt", F.pmod(F.xxhash64(by), F.lit(salts)))
