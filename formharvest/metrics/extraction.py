"""How well labels and domains were read off the pages, against the truth of the synthesizer."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def label_accuracy(elements: DataFrame, truth: DataFrame, by=()) -> DataFrame:
    """Right labels over all elements, and over those that have one."""
    t = truth.select("form_id", "idx", F.col("label").alias("true_label"), *by)
    got = F.trim(F.regexp_replace(F.coalesce(F.col("label_raw"), F.lit("")), r"[:\s]+$", ""))
    j = t.join(elements.select("form_id", "idx", "label_raw"), ["form_id", "idx"], "left").withColumn("ok", (got == F.coalesce("true_label", F.lit(""))).cast("int"))
    named = F.col("true_label").isNotNull()
    return j.groupBy(*by).agg(F.count(F.lit(1)).alias("n_elements"), F.sum("ok").alias("n_right"), F.round(F.avg("ok"), 6).alias("label_acc"), F.round(F.avg(F.when(named, F.col("ok"))), 6).alias("label_acc_named"))


def domain_accuracy(elements: DataFrame, truth_domain: DataFrame, truth: DataFrame, by=()) -> DataFrame:
    """Over finite elements with equal value sets, and over single values."""
    want = truth_domain.groupBy("form_id", "idx").agg(F.collect_set("shown").alias("want"))
    base = truth.filter("domain_kind = 'finite'").select("form_id", "idx", *by)
    j = base.join(want, ["form_id", "idx"]).join(elements.select("form_id", "idx", F.col("domain.shown").alias("got")), ["form_id", "idx"], "left")
    j = j.withColumn("got", F.coalesce("got", F.array().cast("array<string>")))
    same = (F.size(F.array_except("want", "got")) == 0) & (F.size(F.array_except("got", "want")) == 0)
    return j.groupBy(*by).agg(
        F.count(F.lit(1)).alias("n_finite"),
        F.round(F.avg(same.cast("int")), 6).alias("domain_acc"),
        F.round(F.sum(F.size(F.array_intersect("want", "got"))) / F.sum(F.size("want")), 6).alias("value_acc"),
    )
