"""Which forms are worth submitting: big enough, and every text box matched."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def decide(elements: DataFrame, matches: DataFrame, alpha: int = 3, allow_partial: bool = False) -> DataFrame:
    """(form_id, n_elements, n_unmatched, decision, reason). With allow_partial unmatched boxes are left out instead."""
    m = matches.filter("set_id is not null").select("label_norm").distinct().withColumn("hit", F.lit(1))
    e = elements.join(m, "label_norm", "left")
    miss = (F.col("domain_kind") == "infinite") & F.col("hit").isNull()
    f = e.groupBy("form_id").agg(F.count(F.lit(1)).alias("n_elements"), F.count_if(miss).alias("n_unmatched"))
    left = F.col("n_elements") - F.col("n_unmatched") if allow_partial else F.col("n_elements")
    reason = F.when(left < alpha, "too small")
    if not allow_partial:
        reason = reason.when(F.col("n_unmatched") > 0, "unmatched")
    f = f.withColumn("reason", reason)
    return f.select("form_id", "n_elements", "n_unmatched", F.when(F.col("reason").isNull(), "submit").otherwise("ignore").alias("decision"), "reason")
