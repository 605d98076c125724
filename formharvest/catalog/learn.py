"""What forms teach: finite domains enter the catalog by one of three cases."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import fuzzy


def glean(elements: DataFrame, decided: DataFrame | None = None) -> DataFrame:
    """(element_id, label_norm, value_norm) of finite elements; of submitted forms only where `decided` is given."""
    e = elements.filter("domain_kind = 'finite'")
    if decided is not None:
        e = e.join(decided.filter("decision = 'submit'").select("form_id"), "form_id", "left_semi")
    return e.select(F.concat_ws(":", "form_id", "idx").alias("element_id"), "label_norm", F.explode("domain.norm").alias("value_norm")).filter("value_norm <> ''").distinct()


def route(gleaned: DataFrame, matches: DataFrame) -> DataFrame:
    """gleaned with set_id and case: 1 label with a match, 2 label without, 3 no label."""
    m = matches.select("label_norm", "set_id")
    named = F.coalesce(F.col("label_norm"), F.lit("")) != ""
    return gleaned.join(m, "label_norm", "left").withColumn("case", F.when(~named, 3).when(F.col("set_id").isNotNull(), 1).otherwise(2))


def case1(routed: DataFrame) -> DataFrame:
    """Values for existing sets at grade 1."""
    return routed.filter("case = 1").select("set_id", "value_norm", F.lit(1.0).alias("weight")).distinct()


def case2(routed: DataFrame) -> tuple[DataFrame, DataFrame]:
    """New labels, each with a new set of grade 1; equal labels of one epoch become one row."""
    new = routed.filter("case = 2").select("label_norm", F.concat(F.lit("new:"), "label_norm").alias("set_id"), "value_norm")
    labels = new.select("label_norm", F.col("label_norm").alias("label_shown"), "set_id", F.lit("crawl").alias("origin")).distinct()
    return labels, new.select("set_id", "value_norm", F.lit(1.0).alias("weight")).distinct()


def case3(routed: DataFrame, values: DataFrame, min_support: float = 0.0) -> DataFrame:
    """Values of unlabelled elements for the set that covers them best, graded by that coverage; none at coverage 0."""
    domain = routed.filter("case = 3").select("element_id", "value_norm")
    score = fuzzy.subsethood(domain, values).filter(F.col("score") > min_support)
    best = score.groupBy("element_id").agg(F.max(F.struct(F.round("score", 9).alias("s"), F.md5("set_id").alias("k"), "set_id", "score")).alias("m")).select("element_id", "m.set_id", "m.score")
    return domain.join(best, "element_id").groupBy("set_id", "value_norm").agg(F.max("score").alias("weight"))


def deltas(elements: DataFrame, matches: DataFrame, values: DataFrame, decided: DataFrame | None = None, min_support: float = 0.0) -> tuple[DataFrame, DataFrame]:
    """(labels, values) to commit after an epoch."""
    routed = route(glean(elements, decided), matches)
    labels, fresh = case2(routed)
    delta = fuzzy.union(fuzzy.union(case1(routed), fresh), case3(routed, values, min_support))
    full = delta.select("set_id", "value_norm", F.col("value_norm").alias("value_shown"), "weight", F.lit("crawl").alias("origin"), F.lit(0).alias("epoch"))
    return labels, full
