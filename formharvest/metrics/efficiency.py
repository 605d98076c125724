"""Submissions, successes and the two efficiencies, by any grouping."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F



def _hit():
    return (F.col("n_hits") > 0).cast("int")


def counts(subs: DataFrame, by=()) -> DataFrame:
    """n_total, n_success and strict efficiency."""
    return subs.groupBy(*by).agg(F.count(F.lit(1)).alias("n_total"), F.sum(_hit()).alias("n_success"), F.round(F.avg(_hit()), 6).alias("strict"))


strict = counts


def lenient(subs: DataFrame, by=()) -> DataFrame:
    """With the share of semantically right submissions (column `lenient` of submit.lenient)."""
    return subs.groupBy(*by).agg(F.count(F.lit(1)).alias("n_total"), F.sum(_hit()).alias("n_success"), F.round(F.avg(_hit()), 6).alias("strict"), F.round(F.avg(F.col("lenient").cast("int")), 6).alias("lenient"))


def rollup(subs: DataFrame, by) -> DataFrame:
    return subs.rollup(*by).agg(F.count(F.lit(1)).alias("n_total"), F.sum(_hit()).alias("n_success"), F.round(F.avg(_hit()), 6).alias("strict"))


def grouping_sets(subs: DataFrame, sets, by) -> DataFrame:
    return subs.groupingSets(sets, *by).agg(F.count(F.lit(1)).alias("n_total"), F.sum(_hit()).alias("n_success"))
