"""The value catalog: labels that point at graded sets, kept as versions in shared storage."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..session import stored
from . import fuzzy

LABEL_SCHEMA = "label_norm string, label_shown string, set_id string, origin string"
VALUE_SCHEMA = "set_id string, value_norm string, value_shown string, weight double, origin string, epoch int"


@dataclass
class Catalog:
    """labels: LABEL_SCHEMA; values: VALUE_SCHEMA. Versions replace each other; nothing is changed in place."""

    labels: DataFrame
    values: DataFrame
    epoch: int = 0

    def lookup(self, asked: DataFrame) -> DataFrame:
        """Graded values behind each asked label_norm; aliases share a set."""
        return asked.join(self.labels.select("label_norm", "set_id"), "label_norm").join(self.values, "set_id")

    def add_alias(self, label_norm: str, shown: str, set_id: str) -> Catalog:
        row = self.labels.sparkSession.createDataFrame([(label_norm, shown, set_id, "alias")], LABEL_SCHEMA)
        return Catalog(self.labels.unionByName(row), self.values, self.epoch)

    def commit(self, labels: DataFrame | None, values: DataFrame | None) -> Catalog:
        """The next version: new labels where absent, values by union; only the merged result is written."""
        e = self.epoch + 1
        new_labels = self.labels
        if labels is not None:
            both = self.labels.withColumn("o", F.lit(0)).unionByName(labels.withColumn("o", F.lit(1)))
            first = Window.partitionBy("label_norm").orderBy("o", "set_id")
            new_labels = both.withColumn("n", F.row_number().over(first)).filter("n = 1").drop("n", "o")
        new_values = self.values
        if values is not None:
            both = self.values.unionByName(values.withColumn("epoch", F.lit(e)))
            new_values = both.groupBy("set_id", "value_norm").agg(
                F.max_by("value_shown", F.struct("weight", -F.col("epoch"))).alias("value_shown"),
                F.max("weight").alias("weight"),
                F.max_by("origin", F.struct("weight", -F.col("epoch"))).alias("origin"),
                F.max_by("epoch", F.struct("weight", -F.col("epoch"))).cast("int").alias("epoch"),
            )
        return Catalog(stored(new_labels, "catalog-label"), stored(new_values, "catalog-value"), e)

    def as_of(self, asked: DataFrame) -> DataFrame:
        """Values in force at each asked epoch: the newest row at or before it."""
        v = self.values.select(F.col("set_id"), "value_norm", "weight", F.col("epoch").alias("from_epoch"))
        hit = asked.join(v, "set_id").filter(F.col("from_epoch") <= F.col("epoch"))
        return hit.groupBy(*asked.columns, "value_norm").agg(F.max_by("weight", "from_epoch").alias("weight"))


def merge(a: DataFrame, b: DataFrame) -> DataFrame:
    """Full outer merge of two value tables with both grades beside the union's."""
    l = a.select("set_id", "value_norm", F.col("weight").alias("w_old"))
    r = b.select("set_id", "value_norm", F.col("weight").alias("w_new"))
    return l.join(r, ["set_id", "value_norm"], "full").withColumn("weight", F.greatest("w_old", "w_new"))


__all__ = ["Catalog", "merge", "fuzzy"]
