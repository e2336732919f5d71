"""Registered queries of the corpus operators and their DuckDB oracles."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

import corpus_pipeline
from trimatch.llm import block_labeller, chat_format, exact_dedup, line_dedup, mixing, packing, quality, simhash, url_filter, winnowing

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_document_fingerprints": winnowing.op1_document_fingerprints,
    "op2_url_filter": url_filter.op2_url_filter,
    "op3_mixing": mixing.op3_mixing,
    "op4_html_extraction": block_labeller.op4_html_extraction,
    "op5_packing": packing.op5_packing,
    "op6_quality_classifier": quality.op6_quality_classifier,
    "op7_chat_format": chat_format.op7_chat_format,
    "op8_exact_dedup": exact_dedup.op8_exact_dedup,
    "op9_simhash_near_dedup": simhash.op9_simhash_near_dedup,
    "op10_line_dedup": line_dedup.op10_line_dedup,
    "pipeline": corpus_pipeline.run,
}

ORACLES: dict[str, str] = {
    "op2_url_filter": url_filter.ORACLE,
    "op3_mixing": mixing.ORACLE,
    "op7_chat_format": chat_format.ORACLE,
    "op8_exact_dedup": exact_dedup.ORACLE,
}
