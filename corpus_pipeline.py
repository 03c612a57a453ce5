"""Corpus pipeline: toxicity, near-duplicates, repeated byte passages, mixing, packing.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame; ``run`` writes every stage as
Parquet to the shared folder and reads it back as the next stage's documents.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from blockinv.llm import common, mixing, packing, simhash, suffix, toxicity

STAGES = [
    ("toxicity", toxicity.stage),
    ("simhash_near_dedup", simhash.stage),
    ("suffix_array_dedup", suffix.stage),
    ("mixing", mixing.stage),
    ("packing", packing.stage),
]

#: Viterbi decoding, suffix sorting and least squares are not expressible in SQL.
ORACLE_SQL: str | None = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = common.table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        docs = common.stash(spark, stage(spark, docs, sf_dir), f"pipeline-{name}")
    return docs
