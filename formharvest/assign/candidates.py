"""Candidate values of each element of a form: (form_id, idx, value, weight, pos)."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def for_finite(elements: DataFrame) -> DataFrame:
    """A finite element's own domain, grade 1."""
    return elements.filter("domain_kind = 'finite'").select("form_id", "idx", F.explode("domain.norm").alias("value"), F.lit(1.0).alias("weight"))


def for_infinite(elements: DataFrame, matches: DataFrame, values: DataFrame, discount: bool = True) -> DataFrame:
    """The values of the matched set(s) with their grades; several sets count less by their distance."""
    e = elements.filter("domain_kind = 'infinite'").select("form_id", "idx", "label_norm")
    hit = e.join(matches.filter("set_id is not null"), "label_norm").join(values.select("set_id", F.col("value_norm").alias("value"), "weight"), "set_id")
    near = F.min("dist").over(Window.partitionBy("form_id", "idx"))
    grade = F.col("weight") * (1 - (F.col("dist") - near)) if discount else F.col("weight")
    return hit.withColumn("weight", grade).groupBy("form_id", "idx", "value").agg(F.max("weight").alias("weight"))


def build(elements: DataFrame, matches: DataFrame, values: DataFrame, exclude_finite_from_score: bool = False) -> DataFrame:
    """Both kinds, with positions in grade order; `scored` tells whether a value's grade counts in the score."""
    c = for_finite(elements).withColumn("scored", F.lit(not exclude_finite_from_score)).unionByName(for_infinite(elements, matches, values).withColumn("scored", F.lit(True)))
    w = Window.partitionBy("form_id", "idx").orderBy(F.desc("weight"), "value")
    return c.withColumn("pos", F.row_number().over(w))
