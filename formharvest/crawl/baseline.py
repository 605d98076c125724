"""Crawlers to compare with: links only, fixed sites with a client's rights, and the source's own export."""

from __future__ import annotations

from itertools import count

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..session import stored
from .links import canonical, extract_links, host_of


def link_only(pages: DataFrame, seeds: DataFrame, max_levels: int | None = None) -> DataFrame:
    """(url, level) of the pages that links alone reach from the seeds; forms are passed by.

    One join a level over the link table, each level written to shared storage; ends when a level brings nothing new, or at
    max_levels if given.
    """
    known = pages.select(canonical(F.col("url")).alias("url")).distinct()
    links = stored(extract_links(pages).select(canonical(F.col("url")).alias("src"), "target").distinct(), "links")
    level = seeds.select(canonical(F.col("url")).alias("url")).distinct().join(known, "url", "left_semi")
    seen = stored(level.withColumn("level", F.lit(0)), "reach")
    for n in count(1) if max_levels is None else range(1, max_levels + 1):
        now = seen.filter(F.col("level") == n - 1)
        new = links.join(now, F.col("src") == F.col("url"), "left_semi").select(F.col("target").alias("url")).distinct().join(known, "url", "left_semi").join(seen, "url", "left_anti")
        new = stored(new.withColumn("level", F.lit(n)), "reach")
        if not new.head(1):
            break
        seen = seen.unionByName(new)
    return seen


def restricted(fetches: DataFrame, sites: DataFrame, client: str) -> DataFrame:
    """Pages of the given hosts as one client sees them."""
    return fetches.filter(F.col("client_id") == client).withColumn("host", host_of(F.col("url"))).join(sites.select("host"), "host", "left_semi")


def cooperative_export(view: DataFrame) -> DataFrame:
    """The whole database handed over: the upper bound of coverage."""
    return view
