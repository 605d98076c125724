"""The methods callable from SQL: user functions, table functions and views."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, MapType, StringType

from ..html import dom
from ..html.forms import describe
from ..match.blockedit import distance
from ..text.porter import stem


@F.udtf(returnType="node_id int, parent_id int, pre int, post int, tag string, text string")
class DomNodes:
    """dom_nodes(html): one row a node; ancestors enclose descendants by pre and post."""

    def eval(self, html: str):
        yield from dom.rows(html or "")


@F.udtf(returnType="form_no int, idx int, kind string, name string, label_raw string, domain_kind string, n_values int")
class FormElements:
    """form_elements(html): one row an element of any form of the page."""

    def eval(self, html: str):
        for no, form in enumerate(n for n in dom.parse(html or "").walk() if n.tag == "form"):
            for e in describe(form, f"0:{no}")[0]:
                yield no, e["idx"], e["kind"], e["name"], e["label_raw"], e["domain_kind"], len(e["domain"])


@F.pandas_udf(StringType())
def porter_stem(words: pd.Series) -> pd.Series:
    return words.map(lambda w: None if w is None else stem(w))


@F.pandas_udf(DoubleType())
def block_distance(a: pd.Series, b: pd.Series) -> pd.Series:
    return pd.Series([None if x is None or y is None else distance(x, y) for x, y in zip(a, b)], dtype="float64")


@F.pandas_udf(MapType(StringType(), DoubleType()))
def fuzzy_union_agg(values: pd.Series, weights: pd.Series) -> dict:
    """Union of graded values in one group, for comparison with the built-in aggregation."""
    out: dict[str, float] = {}
    for v, w in zip(values, weights):
        out[v] = max(out.get(v, 0.0), float(w))
    return out


def register(spark: SparkSession, views: dict[str, DataFrame] | None = None) -> None:
    """Functions under their SQL names, and any frames as views (forms, elements, catalog_label, plans, ...)."""
    spark.udf.register("porter_stem", porter_stem)
    spark.udf.register("block_distance", block_distance)
    spark.udtf.register("dom_nodes", DomNodes)
    spark.udtf.register("form_elements", FormElements)
    for name, df in (views or {}).items():
        df.createOrReplaceTempView(name)
