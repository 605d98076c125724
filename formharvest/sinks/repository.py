"""Harvested answers kept with the query that made them, beside static pages; known queries are answered from here."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..assign.topk import plan_hash


def write(answers: DataFrame, path: str, buckets: int = 16, mode: str = "append") -> None:
    """Parquet, partitioned by epoch and a bucket of the host; one shuffle on the partition key keeps files few."""
    df = answers.withColumn("host_bucket", F.pmod(F.xxhash64("host"), F.lit(buckets)).cast("int"))
    df.repartition("epoch", "host_bucket").write.mode(mode).partitionBy("epoch", "host_bucket").parquet(path)


def read(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.parquet(path)


def lookup(plans: DataFrame, repository: DataFrame) -> DataFrame:
    """plans with cached (bool) and what is cached; only the rest needs a submission."""
    p = plans.withColumn("plan_hash", plan_hash(F.col("picks")))
    r = repository.select("form_id", "plan_hash", F.col("n_hits").alias("cached_hits")).dropDuplicates(["form_id", "plan_hash"])
    return p.join(r, ["form_id", "plan_hash"], "left").withColumn("cached", F.col("cached_hits").isNotNull())


def write_batches(stream: DataFrame, path: str, checkpoint: str):
    """A stream of answers into the repository, a batch at a time; a batch that is run again replaces itself."""

    def put(batch: DataFrame, n: int) -> None:
        batch.withColumn("batch", F.lit(n)).write.mode("overwrite").parquet(f"{path}/batch={n}")

    return stream.writeStream.foreachBatch(put).option("checkpointLocation", checkpoint)
