"""Candidate pairs of labels without a product of both sides."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def grams(c: Column, q: int = 2) -> Column:
    """Distinct q-grams of the padded text."""
    padded = F.concat(F.lit("#" * (q - 1)), c, F.lit("#" * (q - 1)))
    return F.array_distinct(F.transform(F.sequence(F.lit(1), F.length(padded) - (q - 1)), lambda i: F.substring(padded, i, F.lit(q))))


def candidates(labels: DataFrame, catalog: DataFrame, q: int = 2, words: bool = True) -> DataFrame:
    """(label_norm, cat_label) pairs that share a word or a q-gram: an equi-join on tokens, then distinct.

    Pairs that share nothing have a relative edit distance near 1 and lie beyond any useful threshold; how many matches
    this loses is measured by the label workload.
    """
    tokens = lambda c: F.array_union(grams(F.col(c), q), F.split(c, " ")) if words else grams(F.col(c), q)
    left = labels.select("label_norm", F.explode(tokens("label_norm")).alias("token")).filter("token <> ''")
    right = catalog.select(F.col("label_norm").alias("cat_label"), F.explode(tokens("label_norm")).alias("token")).filter("token <> ''")
    return left.join(right, "token").select("label_norm", "cat_label").distinct()
