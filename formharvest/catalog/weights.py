"""Grades of values: by origin, and for wrapped sources by frequency or by rank."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

#: Grades of values that people, built-in lists and the harvest itself contribute.
BY_ORIGIN = {"explicit": 1.0, "builtin": 1.0, "crawl": 1.0}


def counts(df: DataFrame, col: str, set_id: str | None = None) -> DataFrame:
    return df.filter(F.col(col).isNotNull()).groupBy(F.col(col).cast("string").alias("value_norm")).agg(F.count(F.lit(1)).alias("n")).select(F.lit(set_id or col).alias("set_id"), "value_norm", "n")


def freq(counted: DataFrame) -> DataFrame:
    """count / largest count of the set."""
    w = Window.partitionBy("set_id")
    return counted.select("set_id", "value_norm", (F.col("n") / F.max("n").over(w)).alias("weight"))


def rank(counted: DataFrame) -> DataFrame:
    """1 - percent rank by falling count, then value: independent of scale."""
    w = Window.partitionBy("set_id").orderBy(F.desc("n"), "value_norm")
    return counted.select("set_id", "value_norm", (1 - F.percent_rank().over(w)).alias("weight"))


POLICIES = {"freq": freq, "rank": rank}
