"""Following the links of answers: detail pages at once, or into the frontier."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import frontier as fr


def follow(answers: DataFrame, details: DataFrame, visited: DataFrame, depth: int = 1) -> DataFrame:
    """(url, depth) of pages reached from answers(url) over details(url, target), without those already visited."""
    level = answers.select("url").distinct()
    seen = visited.select("url").distinct()
    out = None
    for d in range(1, depth + 1):
        level = level.join(details, "url").select(F.col("target").alias("url")).distinct().join(seen, "url", "left_anti")
        got = level.withColumn("depth", F.lit(d))
        out = got if out is None else out.unionByName(got)
        seen = seen.unionByName(level)
    return out


def enqueue(frontier: DataFrame, links: DataFrame, epoch: int) -> DataFrame:
    """The other way: targets wait in the frontier."""
    return fr.extend(frontier, links, epoch, 1)
