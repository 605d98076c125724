"""A training-corpus pipeline of five operators; each stage gets all that the one before kept."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from formharvest.llm import mixing, near_duplicates, packing, quality_rules, secret_scan
from formharvest.llm.common import materialise, table

STAGES = [
    ("quality rules", lambda spark, docs, sf_dir: quality_rules.stage(docs)),
    ("near duplicates", lambda spark, docs, sf_dir: near_duplicates.stage(docs)),
    ("secret scan", lambda spark, docs, sf_dir: secret_scan.stage(docs)),
    ("source mix", lambda spark, docs, sf_dir: mixing.stage(docs)),
    ("packing", lambda spark, docs, sf_dir: packing.stage(docs)),
]

#: SQL has no tokenizer and no signatures; tests compare each stage with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """STAGES applied to documents in order; what a stage returns is written and read again by the next."""
    docs = table(spark, sf_dir, "documents")
    for k, (_, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if k < len(STAGES) - 1:
            docs = materialise(docs, tag=f"stage{k}")
    return docs
