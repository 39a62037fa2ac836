"""The corpus pipeline: language ID, quality rules, n-gram Jaccard join, substring dedup, packing.

Each stage takes what its predecessor kept, as a table: documents without a language go, documents that fail the quality rules go, one document of each
group of near copies stays, passages that an earlier document has are cut, and what is left is packed into length buckets."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from veilgrid.llm import common, jaccard, language, packing, passages, quality

STAGES: list[tuple[str, Callable[[SparkSession, DataFrame, str], DataFrame]]] = [
    ("language", language.stage),
    ("quality", quality.stage),
    ("near_duplicates", jaccard.stage),
    ("passages", passages.stage),
    ("packing", packing.stage),
]
#: Mixtures, Viterbi decoding, similarity joins and chaining are beyond SQL. Tests compare groups, chains, decoding and bucket boundaries with brute force, the
#: early filters with all that they may not lose, and languages with held-out ones.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = common.read(spark, sf_dir, "documents")
    for name, stage in STAGES:
        docs, _ = common.stored(spark, stage(spark, docs, sf_dir), name)
    return docs
