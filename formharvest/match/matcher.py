"""Closest catalog label of each form label, within a threshold."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .blockedit import distance_table

#: Models that are expressions of Spark; the others are measured in tables of labels by catalog labels.
BUILT_IN = ("exact", "lev", "lev_norm", "jaccard", "soundex")
#: Most labels and catalog labels of one such table.
TABLE = (512, 2048)


def _distance(model: str):
    a, b = F.col("label_norm"), F.col("cat_label")
    if model == "exact":
        return F.when(a == b, 0.0).otherwise(1.0)
    if model == "lev":
        return F.levenshtein(a, b).cast("double")
    if model == "lev_norm":
        return F.levenshtein(a, b) / F.greatest(F.length(a), F.length(b), F.lit(1))
    if model == "jaccard":
        x, y = F.array_distinct(F.split(a, " ")), F.array_distinct(F.split(b, " "))
        return 1 - F.size(F.array_intersect(x, y)) / F.size(F.array_union(x, y))
    return F.when(F.soundex(a) == F.soundex(b), 0.0).otherwise(1.0)


def _chunks(df: DataFrame, size: int) -> DataFrame:
    """Rows of df's text columns as rows of lists, none longer than size."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            for i in range(0, len(b), size):
                yield pd.DataFrame({c: [b[c].iloc[i : i + size].tolist()] for c in b.columns})

    return df.mapInPandas(run, ", ".join(f"{c} array<string>" for c in df.columns))


def _measured(labels: DataFrame, cat: DataFrame, model: str, norm: str, move_cost: float, closest: float | None) -> DataFrame:
    """(label_norm, cat_label, set_id, dist) of every label with every row of the catalog, whatever the size of both.

    Both go as lists, a pair of lists is a table of distances, and these are dealt over all tasks. closest: as in `distances`.
    """
    parts = int(labels.sparkSession.conf.get("spark.sql.shuffle.partitions"))

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            for xs, ys, sets in zip(b["label_norm"], b["cat_label"], b["set_id"]):
                rows = sorted(zip(ys, sets), key=lambda r: [(x is not None, x or "") for x in r])  # ties: the first is taken
                ys, sets = np.array([y for y, _ in rows], object), np.array([x for _, x in rows], object)
                d = distance_table(xs, [y or "" for y in ys], model, norm, move_cost)
                d[:, [y is None for y in ys]] = np.nan
                if closest is None:
                    yield pd.DataFrame({"label_norm": np.repeat(xs, len(ys)), "cat_label": np.tile(ys, len(xs)), "set_id": np.tile(sets, len(xs)), "dist": d.ravel()})
                else:
                    d[np.isnan(d)] = np.inf
                    j, least = d.argmin(axis=1), d.min(axis=1)
                    near = least <= closest
                    yield pd.DataFrame({"label_norm": xs[near], "cat_label": ys[j[near]], "set_id": sets[j[near]], "dist": least[near]})

    lists = _chunks(labels.select("label_norm").repartition(parts, "label_norm"), TABLE[0]).crossJoin(_chunks(cat.select("cat_label", "set_id"), TABLE[1]))
    return lists.repartition(parts).mapInPandas(run, "label_norm string, cat_label string, set_id string, dist double")


def distances(labels: DataFrame, catalog_label: DataFrame, model: str = "word_block", norm: str = "words", move_cost: float = 0.25, closest: float | None = None) -> DataFrame:
    """(label_norm, cat_label, set_id, dist) over distinct labels; equal labels are joined first and never measured.

    Every other label meets all of the catalog. closest: of the rows a task has of a label in one table, it may give the
    first by (dist, cat_label, set_id) alone, and that only within this distance.
    """
    left = labels.select("label_norm").filter("label_norm <> ''").distinct()
    cat = catalog_label.select(F.col("label_norm").alias("cat_label"), "set_id").distinct()
    exact = left.join(cat, F.col("label_norm") == F.col("cat_label")).select("label_norm", "cat_label", "set_id", F.lit(0.0).alias("dist"))
    rest = left.join(cat, F.col("label_norm") == F.col("cat_label"), "left_anti")
    if model in BUILT_IN:
        near = rest.crossJoin(cat).select("label_norm", "cat_label", "set_id", _distance(model).alias("dist"))
    else:
        near = _measured(rest, cat, model, norm, move_cost, closest)
    return exact.unionByName(near)


def best_match(labels: DataFrame, catalog_label: DataFrame, sigma: float = 0.75, model: str = "word_block", norm: str = "words", k: int = 1, move_cost: float = 0.25) -> DataFrame:
    """(label_norm, set_id, dist): the closest label's set, null beyond sigma; k sets a label where k is over 1.

    Ties go to the smaller label, then set. One aggregation with partial minima for k = 1.
    """
    d = distances(labels, catalog_label, model, norm, move_cost, sigma if k == 1 else None).filter(F.col("dist") <= sigma)
    if k == 1:
        got = d.groupBy("label_norm").agg(F.min(F.struct("dist", "cat_label", "set_id")).alias("m")).select("label_norm", "m.set_id", "m.dist")
    else:
        per = d.groupBy("label_norm", "set_id").agg(F.min(F.struct("dist", "cat_label")).alias("m")).select("label_norm", "set_id", "m.dist", "m.cat_label")
        w = Window.partitionBy("label_norm").orderBy("dist", "cat_label", "set_id")
        got = per.withColumn("n", F.row_number().over(w)).filter(F.col("n") <= k).select("label_norm", "set_id", "dist")
    return labels.select("label_norm").distinct().join(got, "label_norm", "left")
