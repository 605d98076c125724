"""Directory expansion: what do the seeds have in common, and what else is there."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def common_categories(seeds: DataFrame, directory: DataFrame) -> DataFrame:
    """(set_id, category_path) of the categories that hold every seed of a set: relational division in one shuffle."""
    n = seeds.groupBy("set_id").agg(F.count_distinct("seed_norm").alias("n_seeds"))
    hit = seeds.join(directory, F.col("seed_norm") == F.col("entry_norm")).groupBy("set_id", "category_path").agg(F.count_distinct("seed_norm").alias("k"))
    return hit.join(n, "set_id").filter("k = n_seeds").select("set_id", "category_path")


def pick(common: DataFrame, seed: int = 0) -> DataFrame:
    """One common category a set, by a seeded digest."""
    key = F.md5(F.concat(F.col("category_path"), F.lit(str(seed))))
    return common.groupBy("set_id").agg(F.min(F.struct(key.alias("k"), "category_path")).alias("m")).select("set_id", "m.category_path")


def top_entries(directory: DataFrame, limit: int = 50) -> DataFrame:
    w = Window.partitionBy("category_path").orderBy(F.desc("pop"), "entry_norm")
    return directory.withColumn("n", F.row_number().over(w)).filter(F.col("n") <= limit).drop("n")


def expand(seeds: DataFrame, directory: DataFrame, limit: int = 50, seed: int = 0, grade: float = 1.0) -> DataFrame:
    """(set_id, category_path, value_norm, weight): the chosen category's leading entries; nothing without a common one."""
    chosen = pick(common_categories(seeds, directory), seed)
    return chosen.join(top_entries(directory, limit), "category_path").select("set_id", "category_path", F.col("entry_norm").alias("value_norm"), F.lit(grade).alias("weight"))
