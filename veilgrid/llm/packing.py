"""Packing into optimal length buckets.

Pieces are padded to their bucket's boundary. A dynamic programme over the global histogram of lengths finds the boundaries that waste least; inside
each bucket, batches hold as many pieces as the token budget allows at that length."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from . import common

#: Longest piece of a document, buckets, and padded tokens of a batch. Tokens are words here; any length column can be given.
WINDOW, BUCKETS, BUDGET = 2048, 16, 16384
#: Pieces that one task ranks, about.
RANKED = 50_000


def boundaries(lengths: np.ndarray, counts: np.ndarray, buckets: int) -> list[int]:
    """Upper ends of at most `buckets` buckets that cover all lengths with the least padding; exact, in blocks of columns."""
    lengths, counts = np.asarray(lengths, dtype=np.int64), np.asarray(counts, dtype=np.int64)
    order = np.argsort(lengths)
    lengths, counts = lengths[order], counts[order]
    n = len(lengths)
    if not n:
        return []
    if n <= buckets:
        return lengths.tolist()
    c, s = np.concatenate([[0], np.cumsum(counts)]), np.concatenate([[0], np.cumsum(counts * lengths)])
    best = np.full(n + 1, np.iinfo(np.int64).max // 4, dtype=np.int64)
    best[0] = 0
    choice = np.zeros((buckets, n + 1), dtype=np.int32)
    for k in range(buckets):
        new = best.copy()
        choice[k] = -1
        for a in range(1, n + 1, 256):
            j = np.arange(a, min(n + 1, a + 256))
            i = np.arange(0, j[-1])
            value = best[i][:, None] + lengths[j - 1][None] * (c[j][None] - c[i][:, None]) - (s[j][None] - s[i][:, None])
            value = np.where(i[:, None] < j[None], value, np.iinfo(np.int64).max)
            at = value.argmin(0)
            low = value[at, np.arange(len(j))]
            less = low < new[j]
            new[j] = np.where(less, low, new[j])
            choice[k, j] = np.where(less, at, -1)
        best = new
    out, j, k = [], n, buckets - 1
    while j:
        while choice[k, j] < 0:
            k -= 1
        out.append(int(lengths[j - 1]))
        j, k = int(choice[k, j]), k - 1
    return out[::-1]


def pieces(docs: DataFrame, length: F.Column, window: int = WINDOW) -> DataFrame:
    """doc_id, piece, start, n_tokens: documents cut at the window; an empty one has one piece without tokens."""
    rows = docs.select(F.col("doc_id"), F.coalesce(length, F.lit(0)).cast("long").alias("n"), F.xxhash64("text").alias("h"))
    rows = rows.withColumn("piece", F.explode(F.sequence(F.lit(0).cast("long"), F.greatest(F.lit(0).cast("long"), F.floor((F.col("n") - 1) / window).cast("long")))))
    return rows.select("doc_id", "h", "piece", (F.col("piece") * window).alias("start"), F.least(F.lit(window).cast("long"), F.col("n") - F.col("piece") * window).alias("n_tokens"))


def pack(spark: SparkSession, docs: DataFrame, length: F.Column | None = None, window: int = WINDOW, buckets: int = BUCKETS, budget: int = BUDGET) -> DataFrame:
    """One row for each piece: doc_id, piece, start, n_tokens, bucket (its boundary), batch (in its bucket), slot (in its batch).

    The driver sees the histogram only, window + 1 entries at most. Ranks inside a bucket are prefix sums over salts, so a bucket that holds most pieces
    is spread over many tasks. Null texts are empty; rows that are equal in all take neighbouring slots in either order."""
    length = F.regexp_count("text", F.lit(r"[^\x20\x09-\x0D]+")) if length is None else length
    cut, _ = common.stored(spark, pieces(docs, length, window), "pieces")
    histogram = cut.groupBy("n_tokens").agg(F.count(F.lit(1)).alias("n")).collect()
    ends = boundaries(np.array([r.n_tokens for r in histogram]), np.array([r.n for r in histogram]), buckets)
    if not ends:
        return cut.select("doc_id", "piece", "start", "n_tokens", F.lit(0).cast("long").alias("bucket"), F.lit(0).cast("long").alias("batch"), F.lit(0).cast("long").alias("slot"))
    salts = max(1, sum(r.n for r in histogram) // RANKED)
    end = F.element_at(F.filter(F.array(*[F.lit(e).cast("long") for e in ends]), lambda e: e >= F.col("n_tokens")), 1)
    rows = cut.withColumns({"bucket": end, "salt": F.pmod(F.xxhash64("doc_id", "piece", "h"), F.lit(salts))})
    sizes = rows.groupBy("bucket", "salt").agg(F.count(F.lit(1)).alias("n"))
    before = sizes.select("bucket", "salt", F.coalesce(F.sum("n").over(Window.partitionBy("bucket").orderBy("salt").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("before"))
    ranked = rows.withColumn("rank", F.row_number().over(Window.partitionBy("bucket", "salt").orderBy("doc_id", "piece", "h")) - 1).join(before, ["bucket", "salt"])
    place = F.col("rank") + F.col("before")
    room = F.greatest(F.lit(1).cast("long"), F.floor(F.lit(budget) / F.greatest(F.lit(1).cast("long"), F.col("bucket"))).cast("long"))
    return ranked.select("doc_id", "piece", "start", "n_tokens", "bucket", F.floor(place / room).cast("long").alias("batch"), F.pmod(place, room).cast("long").alias("slot"))


def op6_length_buckets(spark: SparkSession, sf_dir: str) -> DataFrame:
    """pack() over the whole of documents; null texts and equal rows as there."""
    return pack(spark, common.read(spark, sf_dir, "documents"))


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """pack() of what is left; null texts and equal rows as there."""
    return pack(spark, docs)
