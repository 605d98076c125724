"""Where catalog entries come from: lists of people, and wrapped sources with one or both kinds of query."""

from __future__ import annotations

from typing import Protocol

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader

from . import directory as dirs
from .weights import POLICIES


class ValueSource(Protocol):
    """kinds: 'label' (label -> graded set), 'values' (seeds -> co-members)."""

    kinds: tuple[str, ...]

    def by_label(self, labels: DataFrame) -> DataFrame: ...

    def by_values(self, seeds: DataFrame) -> DataFrame: ...

    def expand(self, seeds: DataFrame) -> DataFrame: ...


class ColumnSource:
    """Label queries answered from counted columns: (set_id, value_norm, n) graded by a policy."""

    kinds = ("label", "values")

    def __init__(self, counted: DataFrame, labels: DataFrame, policy: str = "rank") -> None:
        self.graded, self.labels = POLICIES[policy](counted), labels

    def by_label(self, labels: DataFrame) -> DataFrame:
        return labels.join(self.labels, "label_norm").join(self.graded, "set_id").select("label_norm", "set_id", "value_norm", "weight")

    def by_values(self, seeds: DataFrame) -> DataFrame:
        """Members of every set that holds a seed."""
        sets = seeds.join(self.graded, F.col("seed_norm") == F.col("value_norm")).select(F.col("set_id")).distinct()
        return self.graded.join(sets, "set_id", "left_semi")

    def expand(self, seeds: DataFrame) -> DataFrame:
        """(set_id, value_norm, weight): for each set of seeds the members of the columns that hold all of them."""
        return dirs.expand(seeds, self.graded.select(F.col("set_id").alias("category_path"), F.col("value_norm").alias("entry_norm"), F.col("weight").alias("pop"))).select("set_id", "value_norm", "weight")


def ask_labels(sources, labels: DataFrame) -> tuple[DataFrame, DataFrame] | None:
    """(labels, values) that sources of the first kind answer for labels(label_norm) without a set; None without such a source."""
    found = None
    for s in sources:
        if "label" in s.kinds:
            got = s.by_label(labels).select("label_norm", "set_id", "value_norm", "weight")
            found = got if found is None else found.unionByName(got)
    if found is None:
        return None
    entry = found.select("label_norm", F.col("label_norm").alias("label_shown"), "set_id", F.lit("source").alias("origin")).distinct()
    return entry, found.select("set_id", "value_norm", F.col("value_norm").alias("value_shown"), "weight", F.lit("source").alias("origin"), F.lit(0).alias("epoch")).distinct()


def ask_values(sources, learned: DataFrame) -> DataFrame | None:
    """More values for the sets of learned(set_id, value_norm), from sources of the second kind; None without one."""
    seeds, found = learned.select("set_id", F.col("value_norm").alias("seed_norm")).distinct(), None
    for s in sources:
        if "values" in s.kinds:
            got = s.expand(seeds)
            found = got if found is None else found.unionByName(got)
    if found is None:
        return None
    new = found.join(learned.select("set_id", "value_norm").distinct(), ["set_id", "value_norm"], "left_anti")
    return new.groupBy("set_id", "value_norm").agg(F.max("weight").alias("weight")).select("set_id", "value_norm", F.col("value_norm").alias("value_shown"), "weight", F.lit("expanded").alias("origin"), F.lit(0).alias("epoch"))


class DirectorySource:
    """Seed queries answered by directory expansion."""

    kinds = ("values",)

    def __init__(self, directory: DataFrame, limit: int = 50, seed: int = 0) -> None:
        self.directory, self.limit, self.seed = directory, limit, seed

    def by_label(self, labels: DataFrame) -> DataFrame:
        raise NotImplementedError("a directory answers values only")

    def by_values(self, seeds: DataFrame) -> DataFrame:
        return dirs.expand(seeds, self.directory, self.limit, self.seed)

    def expand(self, seeds: DataFrame) -> DataFrame:
        return self.by_values(seeds).select("set_id", "value_norm", "weight")


def explicit(spark: SparkSession, entries) -> tuple[DataFrame, DataFrame]:
    """(labels, values) of ((label, values), ...), grade 1; a label is its own set's name."""
    labels = [(k.lower(), k, k.lower(), "explicit") for k, _ in entries]
    values = [(k.lower(), v.lower(), v, 1.0, "explicit", 0) for k, vs in entries for v in vs]
    from .store import LABEL_SCHEMA, VALUE_SCHEMA

    return spark.createDataFrame(labels, LABEL_SCHEMA), spark.createDataFrame(values, VALUE_SCHEMA)


def read_entries(spark: SparkSession, path: str, fmt: str = "csv") -> DataFrame:
    """Explicit entries (label, value) from CSV, JSON, text (label<TAB>value) or Parquet, with a fixed schema."""
    schema = "label string, value string"
    if fmt == "text":
        t = spark.read.text(path)
        return t.select(F.split("value", "\t")[0].alias("label"), F.split("value", "\t")[1].alias("value"))
    reader = spark.read.schema(schema)
    return reader.option("header", True).csv(path) if fmt == "csv" else reader.format(fmt).load(path)


def read_jdbc(spark: SparkSession, url: str, table: str, column: str, parts: int = 8, **options) -> DataFrame:
    """A directory or value list behind JDBC, read in parallel ranges of a numeric column."""
    bounds = spark.read.jdbc(url, f"(select min({column}) lo, max({column}) hi from {table}) b", properties=options).first()
    return spark.read.jdbc(url, table, column=column, lowerBound=bounds[0], upperBound=bounds[1], numPartitions=parts, properties=options)


class EntryDataSource(DataSource):
    """Python data source `value_source`: option `entries` holds 'label=v1|v2;label=...'."""

    @classmethod
    def name(cls) -> str:
        return "value_source"

    def schema(self) -> str:
        return "label string, value string"

    def reader(self, schema):
        return _EntryReader(self.options.get("entries", ""))


class _EntryReader(DataSourceReader):
    def __init__(self, entries: str) -> None:
        self.entries = entries

    def read(self, partition):
        for item in filter(None, self.entries.split(";")):
            label, _, values = item.partition("=")
            for v in values.split("|"):
                yield (label, v)
