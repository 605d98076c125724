"""Built-in categories: months, weekdays, dates and times, with grade 1."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def months(spark: SparkSession) -> DataFrame:
    d = spark.sql("SELECT explode(sequence(DATE'2024-01-01', DATE'2024-12-01', INTERVAL 1 MONTH)) AS d")
    return d.select(F.lit("month").alias("set_id"), F.lower(F.date_format("d", "MMMM")).alias("value_norm"), F.lit(1.0).alias("weight"))


def weekdays(spark: SparkSession) -> DataFrame:
    d = spark.sql("SELECT explode(sequence(DATE'2024-01-01', DATE'2024-01-07', INTERVAL 1 DAY)) AS d")
    return d.select(F.lit("weekday").alias("set_id"), F.lower(F.date_format("d", "EEEE")).alias("value_norm"), F.lit(1.0).alias("weight"))


def dates(spark: SparkSession, first: str, last: str) -> DataFrame:
    d = spark.sql(f"SELECT explode(sequence(DATE'{first}', DATE'{last}', INTERVAL 1 DAY)) AS d")
    return d.select(F.lit("date").alias("set_id"), F.date_format("d", "yyyy-MM-dd").alias("value_norm"), F.lit(1.0).alias("weight"))


def times(spark: SparkSession, minutes: int = 30) -> DataFrame:
    t = spark.range(0, 24 * 60, minutes)
    return t.select(F.lit("time").alias("set_id"), F.format_string("%02d:%02d", F.floor(F.col("id") / 60), F.col("id") % 60).alias("value_norm"), F.lit(1.0).alias("weight"))


def calendar(spark: SparkSession) -> DataFrame:
    return months(spark).unionByName(weekdays(spark)).unionByName(times(spark))
