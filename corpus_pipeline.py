"""Corpus pipeline: from documents to packed sequences.

Stages, in order: the quality classifier drops the documents that it rejects; exact dedup keeps one document of each group of
equal texts; near-dedup (covering SimHash, links checked by exact set similarity) keeps one of each group of near copies; mixing samples documents so that sources and languages
come nearer to their targets; packing cuts what is left into sequences. Each stage works on all that its predecessor kept."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from trimatch.llm import exact_dedup, mixing, packing, quality, simhash_copies
from trimatch.plans.storage import Workspace

#: Near copies: texts whose sets of five-word shingles have a Jaccard similarity of at least 4 / 5.
NEAR = {"words": 5, "num": 4, "den": 5}


def good_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return quality.drop_poor(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))


def one_of_equals(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return exact_dedup.drop_copies(docs)


def one_of_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return simhash_copies.drop_near_copies(docs, **NEAR)


def mixed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return mixing.sample_mixture(docs)


def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return packing.pack(docs)


STAGES = [
    ("quality classifier", good_quality),
    ("exact dedup", one_of_equals),
    ("simhash near-dedup", one_of_near_copies),
    ("mixing to target weights", mixed),
    ("packing", packed),
]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    ws = Workspace(spark, "pipeline")
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for k, (_, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if k < len(STAGES) - 1:
            docs = ws.save(docs, f"stage-{k}")
    return docs


#: A fitted classifier and byte-pair encoding are beyond SQL; tests hold run() against a plain version.
ORACLE_SQL = None
