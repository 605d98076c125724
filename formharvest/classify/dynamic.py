"""Kinds of dynamic content of pages and fetches."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

KINDS = ("static", "temporal", "client", "input")


def has_query(url: str = "url") -> Column:
    return F.col(url).rlike(r"\?[^#]")


def input_driven(pages: DataFrame) -> DataFrame:
    """Pages whose content depends on what a user entered: their address carries a query."""
    return pages.withColumn("is_input", has_query())


def temporal(snapshots: DataFrame) -> DataFrame:
    """(url, n, is_temporal): one request answered differently at different times (url, fetched_at, core_hash)."""
    w = Window.partitionBy("url").orderBy("fetched_at")
    s = snapshots.withColumn("changed", F.coalesce((F.col("core_hash") != F.lag("core_hash").over(w)), F.lit(False)))
    return s.groupBy("url").agg(F.count(F.lit(1)).alias("n"), F.bool_or("changed").alias("is_temporal"))


def client_based(fetches: DataFrame) -> DataFrame:
    """(url, bucket, is_client): clients that ask in one time bucket get different content."""
    return fetches.groupBy("url", "bucket").agg((F.count_distinct("core_hash") > 1).alias("is_client"), F.count_distinct("client_id").alias("clients"))


def kinds(pages: DataFrame) -> DataFrame:
    """pages with `kinds`, the array of the kinds that hold; static where none does."""
    flag = lambda c, k: F.when(F.coalesce(F.col(c), F.lit(False)), F.lit(k))
    found = F.array_compact(F.array(flag("is_temporal", "temporal"), flag("is_client", "client"), flag("is_input", "input")))
    return pages.withColumn("kinds", F.when(F.size(found) == 0, F.array(F.lit("static"))).otherwise(found))


def is_dynamic(pages: DataFrame) -> DataFrame:
    """Whether a program makes content at or after the request; scripts that only change the looks don't count."""
    program = F.col("url").rlike(r"(?i)\.(cgi|php|asp|jsp)\b|/cgi-bin/")
    return pages.withColumn("is_dynamic", has_query() | program | F.col("html").rlike("(?i)<(applet|object)[ >]"))
