"""The training-data queries for the driver, and SQL for those that SQL can express on whole tables."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from . import bpe_automaton, jaccard, language, packing, passages, quality, separator_scan, token_files, vectors, warc

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {f.__name__: f for f in (
    bpe_automaton.op1_bpe_automaton,
    vectors.op2_vector_graph,
    language.op3_language_mixture,
    passages.op4_passage_chains,
    warc.op5_warc_dictionary,
    packing.op6_length_buckets,
    quality.op7_quality_rules,
    token_files.op8_token_files,
    jaccard.op9_jaccard_tree,
    separator_scan.op10_separator_scan,
)}

ORACLES: dict[str, str] = {"op2_vector_graph": vectors.OP2_SQL, "op5_warc_dictionary": warc.OP5_SQL}
