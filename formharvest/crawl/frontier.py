"""The list of addresses: what is known, what was fetched, what comes next."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .links import canonical, host_of


def init(seeds: DataFrame) -> DataFrame:
    """frontier(url, host, state, depth, found_epoch) of seed addresses."""
    u = canonical(F.col("url"))
    return seeds.select(u.alias("url")).distinct().select("url", host_of(F.col("url")).alias("host"), F.lit("new").alias("state"), F.lit(0).alias("depth"), F.lit(0).alias("found_epoch"))


def unseen(links: DataFrame, frontier: DataFrame) -> DataFrame:
    """Distinct targets that the frontier doesn't hold."""
    return links.select(F.col("target").alias("url")).distinct().join(frontier.select("url"), "url", "left_anti")


def extend(frontier: DataFrame, links: DataFrame, epoch: int, depth: int) -> DataFrame:
    new = unseen(links, frontier).select("url", host_of(F.col("url")).alias("host"), F.lit("new").alias("state"), F.lit(depth).alias("depth"), F.lit(epoch).alias("found_epoch"))
    return frontier.unionByName(new)


def within_sites(frontier: DataFrame, sites: DataFrame) -> DataFrame:
    return frontier.join(sites.select("host").distinct(), "host", "left_semi")


def next_batch(frontier: DataFrame, n: int, policy: str = "fifo") -> DataFrame:
    """The next n addresses: oldest first, or one of each host in turn."""
    new = frontier.filter("state = 'new'")
    if policy == "fifo":
        return new.orderBy("found_epoch", "depth", "url").limit(n)
    w = Window.partitionBy("host").orderBy("found_epoch", "depth", "url")
    return new.withColumn("turn", F.row_number().over(w)).orderBy("turn", "host").limit(n).drop("turn")
