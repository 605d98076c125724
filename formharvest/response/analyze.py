"""Verdict on answers: an error where the phrases or the recurring core say so."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..config import HarvestConfig
from . import errors


def verdict(responses: DataFrame, cfg: HarvestConfig = HarvestConfig(), scope: str = "core", use=("phrase", "hash")) -> DataFrame:
    r = errors.by_phrase(responses, cfg.error_phrases, scope)
    r = errors.by_hash(r, cfg.hash_threshold, chunk=cfg.hash_chunk)
    bad = F.lit(False)
    if "phrase" in use:
        bad = bad | F.col("by_phrase")
    if "hash" in use:
        bad = bad | F.col("by_hash")
    return r.withColumn("verdict", F.when(bad, "error").otherwise("results"))
