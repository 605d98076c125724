"""Submissions as joins: a filled form is a conjunctive query on the database behind it.

The plans of all forms meet the records of all databases in one equi-join on their values, so the cost doesn't grow with
the submissions a form makes; only records that some plan asks for are counted.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..fixtures.templates import TEMPLATES, view_columns
from ..session import stored


def plan_key(*values: Column) -> Column:
    """A filled form's values as one text: normal forms hold no bar, so no two records share a key."""
    return F.concat_ws("|", *values)


def records(views: dict[str, DataFrame], columns: dict[str, list[str]]) -> DataFrame:
    """(template, key, n, target) of the records each template searches, target being the record's own page; a record
    without a value can't be asked for."""
    parts = []
    for template, cols in columns.items():
        view, fields = form_view(template), view_columns(form_view(template))
        v = views[view].dropna(subset=cols)
        n = F.col("n") if "n" in v.columns else F.lit(1).cast("long")
        target = F.concat(F.lit(f"/record/{view}/"), F.md5(F.concat_ws("|", *[F.coalesce(c, F.lit("")) for c in fields])))
        parts.append(v.select(F.lit(template).alias("template"), plan_key(*[F.col(c) for c in cols]).alias("key"), n.alias("n"), target.alias("target")))
    return reduce(DataFrame.unionByName, parts)


def execute(plans: DataFrame, form_db: DataFrame, views: dict[str, DataFrame], columns: dict[str, list[str]]) -> DataFrame:
    """plans(form_id, order_no, score, picks, ...) with n_hits.

    form_db: form_id -> template, view_name; columns: template -> column of each element in order; views: records, or
    equal records as one row with their number `n`.
    """
    of = form_db.filter(F.col("template").isin(list(columns))).select("form_id", "template", "view_name", "form_no")
    sizes = F.create_map(*[F.lit(x) for t, cols in columns.items() for x in (t, len(cols))])
    p = plans.join(of, "form_id").withColumn("__v", F.slice(F.transform("picks", lambda q: q["value"]), F.lit(1), sizes[F.col("template")]))
    whole = (F.size("__v") == sizes[F.col("template")]) & ~F.exists("__v", lambda v: v.isNull())
    p = stored(p.withColumn("__key", F.when(whole, plan_key(F.col("__v")))).drop("__v"), "asked")  # Spark knows its size
    hits = records(views, columns).withColumnRenamed("key", "__key").join(p.select("template", "__key").distinct(), ["template", "__key"])
    hits = hits.groupBy("template", "__key").agg(F.sum("n").alias("n_hits"))
    return p.join(hits, ["template", "__key"], "left").select(*plans.columns, "template", "view_name", "form_no", F.coalesce("n_hits", F.lit(0)).alias("n_hits"))


def form_view(template: str) -> str:
    return TEMPLATES[template][0]


def lenient(submissions: DataFrame, columns: dict[str, list[str]], truth: DataFrame) -> DataFrame:
    """submissions with `lenient`: every pick is a value of the column its element stands for. truth(column_name, value)."""
    e = submissions.select("form_id", "order_no", "template", F.posexplode("picks").alias("k", "p"))
    cols = F.create_map(*[x for t, cs in columns.items() for k, c in enumerate(cs) for x in (F.lit(f"{t}:{k}"), F.lit(c))])
    e = e.select("form_id", "order_no", cols[F.concat_ws(":", "template", F.col("k").cast("string"))].alias("column_name"), F.col("p.value").alias("value"))
    ok = e.join(truth.select("column_name", "value", F.lit(True).alias("is_in")), ["column_name", "value"], "left")
    per = ok.groupBy("form_id", "order_no").agg(F.bool_and(F.coalesce("is_in", F.lit(False))).alias("lenient"))
    return submissions.join(per, ["form_id", "order_no"])
