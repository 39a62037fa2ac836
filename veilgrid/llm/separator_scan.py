"""Token counts of flat, unindexed token files: find end-of-document ids block by block, then stitch the blocks with a prefix scan.

A block's summary is small (how many ends, ids up to the first, ids after the last). A scan over summaries, first inside each file and then over
files, tells every block the number of documents before it and the length of the document it begins in; then each block's documents are final."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..session import map_arrow
from . import common, store, token_files

BLOCK_IDS = 1 << 20
#: Runs that a worker remembers while it writes the files.
REMEMBERED = 150_000


def scan(spark: SparkSession, files: DataFrame, end_id: int, block_ids: int = BLOCK_IDS) -> DataFrame:
    """files (shard, ids_file, n_ids, width), one logical stream by shard -> doc_no, shard, start, n_tokens, ended.

    n_tokens leaves the end id out; start counts ids from the stream's begin. A document may cross blocks and files; ids after the last end
    are a document with ended = false. Two ends in a row enclose an empty document. No files or no ids give no rows."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row in batch.to_pylist():
                with store.reading(row["ids_file"]) as f:
                    f.seek(row["at"] * row["width"])
                    ids = np.frombuffer(f.read(row["n"] * row["width"]), dtype=f"<u{row['width']}")
                ends = np.flatnonzero(ids == end_id)
                yield pa.RecordBatch.from_arrays([pa.array([row["shard"]], pa.int64()), pa.array([row["at"]], pa.int64()), pa.array([len(ids)], pa.int64()), pa.array([ends.tolist()], pa.list_(pa.int64()))], ["shard", "at", "n", "ends"])

    blocks = files.where("n_ids > 0").select("shard", "ids_file", "width", "n_ids", F.explode(F.sequence(F.lit(0).cast("long"), F.col("n_ids") - 1, F.lit(block_ids).cast("long"))).alias("at")).withColumn("n", F.least(F.lit(block_ids).cast("long"), F.col("n_ids") - F.col("at")))
    found, _ = common.stored(spark, map_arrow(blocks.repartition(common.parts(spark), "shard", "at"), run, "shard long, at long, n long, ends array<long>"), "ends")
    block = found.select("shard", "at", "n", F.size("ends").cast("long").alias("k"), (F.col("at") + F.try_element_at("ends", F.lit(-1)) + 1).alias("last"))
    whole = block.groupBy("shard").agg(F.sum("n").alias("n"), F.sum("k").alias("k"), F.max("last").alias("last"))
    before = Window.orderBy("shard").rowsBetween(Window.unboundedPreceding, -1)
    base = F.coalesce(F.sum("n").over(before), F.lit(0))
    whole = whole.withColumns({"base": base, "docs_before": F.coalesce(F.sum("k").over(before), F.lit(0)), "goes_on": F.lead("shard").over(Window.orderBy("shard")).isNotNull()})
    whole = whole.withColumn("open_from", F.coalesce(F.max(F.col("base") + F.col("last")).over(before), F.lit(0))).select("shard", F.col("n").alias("shard_n"), "base", "docs_before", "goes_on", F.col("open_from").alias("shard_open"))
    inside = Window.partitionBy("shard").orderBy("at").rowsBetween(Window.unboundedPreceding, -1)
    block = block.select("shard", "at", F.coalesce(F.sum("k").over(inside), F.lit(0)).alias("k_before"), F.max("last").over(inside).alias("last_before"))
    placed = block.join(whole, "shard").select("shard", "at", "base", F.col("k_before") + F.col("docs_before").alias("x"), F.coalesce(F.col("base") + F.col("last_before"), "shard_open").alias("open_from"), "shard_n", "goes_on")
    placed = placed.toDF("shard", "at", "base", "first_no", "open_from", "shard_n", "goes_on")
    joined = found.join(placed, ["shard", "at"])
    at = F.col("base") + F.col("at")
    # Ends in stream positions; a document begins where the one before it ended.
    ends = F.transform("ends", lambda e: at + e)
    last_tail = (~F.col("goes_on")) & (F.col("at") + F.col("n") == F.col("shard_n"))
    joined = joined.select("shard", "first_no", "open_from", ends.alias("ends"), F.when(last_tail, at + F.col("n")).alias("stream_end"))
    docs = joined.select("shard", "first_no", "ends", "open_from", F.posexplode("ends").alias("i", "end")).select("shard", (F.col("first_no") + F.col("i")).cast("long").alias("doc_no"), F.when(F.col("i") == 0, F.col("open_from")).otherwise(F.expr("ends[i - 1] + 1")).cast("long").alias("start"), F.col("end").cast("long").alias("end"), F.lit(True).alias("ended"))
    begun = F.coalesce(F.try_element_at("ends", F.lit(-1)) + 1, "open_from")
    rest = joined.where(F.col("stream_end") > begun).select("shard", (F.col("first_no") + F.size("ends")).cast("long").alias("doc_no"), begun.cast("long").alias("start"), F.col("stream_end").cast("long").alias("end"), F.lit(False).alias("ended"))
    return docs.unionByName(rest).select("doc_no", "shard", "start", (F.col("end") - F.col("start")).alias("n_tokens"), "ended")


def count_tokens(spark: SparkSession, docs: DataFrame, path: str, end_id: int, folder: str, block_ids: int = BLOCK_IDS) -> DataFrame:
    """doc_id, n_tokens (without the end id) of every row of docs, by a scan of flat files of their ids. A null text is an empty document; rows with equal
    or null doc_id have a row each. The nth document that ends in a file is the nth that was written to it."""
    files = token_files.write(spark, docs, path, end_id, folder, special_as_text=True, indexed=False, ordered=False, remembered=REMEMBERED)
    before = files.select("shard", F.coalesce(F.sum("n_docs").over(Window.orderBy("shard").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("before"))
    keys = files.select("shard", F.posexplode("keys").alias("at", "doc_id"))
    found = scan(spark, files.drop("keys"), end_id, block_ids).join(before, "shard").select("shard", (F.col("doc_no") - F.col("before")).cast("int").alias("at"), "n_tokens")
    return found.join(keys, ["shard", "at"]).select("doc_id", "n_tokens")


def op10_separator_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    """doc_id and n_tokens of each document, from flat files of ids that end each document with the tokenizer's end-of-text id."""
    from veilgrid import _tokenizer_assets

    end = 49407  # the tokenizer's end-of-text id
    return count_tokens(spark, common.read(spark, sf_dir, "documents"), _tokenizer_assets.path("word_bpe_49k.json"), end, common.scratch(spark, "flat"))
