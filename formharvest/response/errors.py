"""Is an answer an error page: by a list of phrases, or because its core keeps coming back."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..config import ERROR_PHRASES


def by_phrase(responses: DataFrame, phrases=ERROR_PHRASES, scope: str = "core") -> DataFrame:
    """responses with by_phrase. scope 'page' searches the whole page, where menus and adverts mislead."""
    text = F.lower(F.col("core_text" if scope == "core" else "html"))
    return responses.withColumn("by_phrase", F.coalesce(text.rlike("|".join(re.escape(p) for p in phrases)), F.lit(False)))


def by_hash(responses: DataFrame, threshold: int = 5, retroactive: bool = False, key: str = "form_id", order: str = "seq", chunk: int | None = None) -> DataFrame:
    """responses with by_hash: the core was seen more than `threshold` times before.

    Counts only look back; with `retroactive` every answer with a frequent core is marked. `chunk` splits a key's answers
    into runs of that many sequence numbers whose counts are added up first, so that one error page that dominates a
    form spreads over many tasks.
    """
    if retroactive:
        n = responses.groupBy(key, "core_hash").agg(F.count(F.lit(1)).alias("n"))
        return responses.join(n, [key, "core_hash"]).withColumn("by_hash", F.col("n") > threshold).drop("n")
    if chunk is None:
        w = Window.partitionBy(key, "core_hash").orderBy(order).rowsBetween(Window.unboundedPreceding, -1)
        return responses.withColumn("by_hash", F.count(F.lit(1)).over(w) > threshold)
    r = responses.withColumn("__c", F.floor(F.col(order) / chunk))
    per = r.groupBy(key, "core_hash", "__c").agg(F.count(F.lit(1)).alias("n"))
    ahead = Window.partitionBy(key, "core_hash").orderBy("__c").rowsBetween(Window.unboundedPreceding, -1)
    per = per.withColumn("ahead", F.coalesce(F.sum("n").over(ahead), F.lit(0))).drop("n")
    w = Window.partitionBy(key, "core_hash", "__c").orderBy(order).rowsBetween(Window.unboundedPreceding, -1)
    r = r.withColumn("__n", F.count(F.lit(1)).over(w)).join(per, [key, "core_hash", "__c"])
    return r.withColumn("by_hash", F.col("ahead") + F.col("__n") > threshold).drop("__c", "__n", "ahead")


def heavy_hashes(responses: DataFrame, k: int = 10, capacity: int = 10_000) -> DataFrame:
    """Approximate most frequent cores in bounded memory."""
    responses.createOrReplaceTempView("__heavy")
    top = responses.sparkSession.sql(f"SELECT explode(approx_top_k(core_hash, {k}, {capacity})) AS t FROM __heavy")
    return top.select("t.item", "t.count")
