"""Graded sets in long form (set_id, value_norm, weight) and as maps: union is the larger grade, intersection the smaller."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def membership(values: DataFrame, asked: DataFrame) -> DataFrame:
    """Grade of each asked (set_id, value_norm); 0 where the value is absent."""
    return asked.join(values.select("set_id", "value_norm", "weight"), ["set_id", "value_norm"], "left").withColumn("weight", F.coalesce("weight", F.lit(0.0)))


def union(a: DataFrame, b: DataFrame) -> DataFrame:
    """Pointwise maximum; one shuffle on (set, value) with partial maxima."""
    return a.select("set_id", "value_norm", "weight").unionByName(b.select("set_id", "value_norm", "weight")).groupBy("set_id", "value_norm").agg(F.max("weight").alias("weight"))


def intersect(a: DataFrame, b: DataFrame) -> DataFrame:
    """Pointwise minimum of the values both hold."""
    r = b.select("set_id", "value_norm", F.col("weight").alias("w2"))
    return a.join(r, ["set_id", "value_norm"]).select("set_id", "value_norm", F.least("weight", "w2").alias("weight"))


def cardinality(values: DataFrame) -> DataFrame:
    return values.groupBy("set_id").agg(F.sum("weight").alias("size"))


def subsethood(domain: DataFrame, values: DataFrame, key: str = "element_id") -> DataFrame:
    """(key, set_id, score): share of a crisp domain that a set covers. Sets that share no value don't appear."""
    size = domain.groupBy(key).agg(F.count_distinct("value_norm").alias("n"))
    hit = domain.select(key, "value_norm").distinct().join(values, "value_norm").groupBy(key, "set_id").agg(F.sum("weight").alias("s"))
    return hit.join(size, key).select(key, "set_id", (F.col("s") / F.col("n")).alias("score"))


def scale(values: DataFrame, s) -> DataFrame:
    return values.withColumn("weight", F.col("weight") * s)


def crisp(values: DataFrame) -> DataFrame:
    return values.withColumn("weight", F.lit(1.0))


def union_maps(a: Column, b: Column) -> Column:
    return F.map_zip_with(a, b, lambda k, x, y: F.greatest(x, y))


def intersect_maps(a: Column, b: Column) -> Column:
    return F.map_filter(F.map_zip_with(a, b, lambda k, x, y: F.least(F.coalesce(x, F.lit(0.0)), F.coalesce(y, F.lit(0.0)))), lambda k, v: v > 0)


def as_maps(values: DataFrame) -> DataFrame:
    return values.groupBy("set_id").agg(F.map_from_entries(F.collect_list(F.struct("value_norm", "weight"))).alias("members"))
