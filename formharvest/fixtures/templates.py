"""Form templates over the given tables: which view a form searches, and what its elements are."""

from __future__ import annotations

from collections.abc import Callable
from functools import cache, reduce
from operator import and_

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..session import beside, load, stored
from ..text.normalize import normalize_col

# Template -> (view, ((column, label, kind), ...)); text boxes have infinite domains.
TEMPLATES = {
    "part": ("part", (("p_brand", "Brand", "select"), ("p_type", "Product Type", "select"), ("p_name", "Part Name", "text"))),
    "part_text": ("part", (("p_name", "Part Name", "text"), ("p_type", "Product Type", "text"), ("p_brand", "Brand", "text"))),
    "orders": ("orders", (("o_orderstatus", "Order Status", "radio"), ("o_orderpriority", "Order Priority", "select"), ("c_mktsegment", "Market Segment", "text"), ("n_name", "Nation", "text"))),
    "customer": ("customer", (("c_mktsegment", "Market Segment", "select"), ("r_name", "Region", "select"), ("n_name", "Nation", "text"))),
    "supplier": ("supplier", (("r_name", "Region", "radio"), ("n_name", "Nation", "text"), ("s_balance", "Account Balance", "select"))),
    "ship": ("ship", (("l_returnflag", "Return Flag", "radio"), ("l_linestatus", "Line Status", "radio"), ("l_linenumber", "Line Number", "select"), ("p_name", "Part Name", "text"), ("p_brand", "Brand", "select"))),
    "events": ("events", (("event_type", "Event Type", "select"), ("day", "Day of Month", "select"))),
    "docs": ("docs", (("lang", "Language", "radio"), ("source", "Document Source", "select"), ("quality", "Quality", "checkbox"))),
    "docs_source": ("docs", (("lang", "Language", "select"), ("source", "Document Source", "text"), ("quality", "Quality", "radio"))),
    "chat": ("chat", (("role", "Speaker Role", "radio"), ("turn", "Turn Number", "select"))),
    "box": ("benchmark", (("item", "Search Name", "text"),)),
    "wide": ("wide", (("o_orderstatus", "Order Status", "select"), ("o_orderpriority", "Order Priority", "select"), ("c_mktsegment", "Market Segment", "select"), ("n_name", "Nation", "text"), ("r_name", "Region", "select"), ("l_returnflag", "Return Flag", "select"), ("l_linestatus", "Line Status", "select"), ("l_linenumber", "Line Number", "select"), ("p_brand", "Brand", "select"), ("p_type", "Product Type", "select"), ("p_name", "Part Name", "text"), ("l_year", "Ship Year", "select"))),
}

#: Columns whose values make up graded sets of the catalog, and other labels for them.
GRADED = {"p_name": ("part", "part name"), "p_type": ("part", "product type"), "p_brand": ("part", "brand"), "n_name": ("nation", "nation"), "c_mktsegment": ("customer", "market segment"), "source": ("documents", "document source")}
ALIASES = {"country": "n_name", "item name": "p_name", "make": "p_brand", "industry segment": "c_mktsegment"}

NORM = ("alnum", "lower")


def norm(c):
    return normalize_col(c.cast("string"), NORM)


def raw_views(spark: SparkSession, sf_dir: str, t: Callable[[str], DataFrame] | None = None) -> dict[str, DataFrame]:
    """Hidden databases, one row a record, with all searchable columns as the tables hold them; t: a table by its name."""
    t = t or (lambda n: load(spark, sf_dir, n))
    nation = t("nation").join(t("region"), F.col("n_regionkey") == F.col("r_regionkey"))
    cust = t("customer").join(nation, F.col("c_nationkey") == F.col("n_nationkey"))
    ordr = t("orders").join(cust, F.col("o_custkey") == F.col("c_custkey"))
    line = t("lineitem").join(t("part"), F.col("l_partkey") == F.col("p_partkey"))
    docs = t("documents").join(t("labels"), "doc_id", "left").withColumn("quality", F.coalesce(F.col("quality").cast("string"), F.lit("unknown")))
    out = {
        "part": t("part"),
        "orders": ordr,
        "customer": cust,
        "supplier": t("supplier").join(nation, F.col("s_nationkey") == F.col("n_nationkey")).withColumn("s_balance", F.when(F.col("s_acctbal") < 3000, "low").when(F.col("s_acctbal") < 7000, "medium").otherwise("high")),
        "ship": line,
        "events": t("events").withColumn("day", F.dayofmonth("ts")),
        "docs": docs,
        "chat": t("conversations"),
        "benchmark": t("benchmark").withColumn("item", F.col("text")),
        "wide": line.withColumn("l_year", F.year("l_shipdate")).join(ordr, F.col("l_orderkey") == F.col("o_orderkey")),
    }
    return {v: df.select(*view_columns(v)) for v, df in out.items()}


def view_columns(view: str) -> list[str]:
    return list(dict.fromkeys(c for v, elements in TEMPLATES.values() if v == view for c, _, _ in elements))


def views(spark: SparkSession, sf_dir: str) -> dict[str, DataFrame]:
    """Hidden databases, one row a record, all searchable columns as normal text."""
    return {v: df.select(*[norm(F.col(c)).alias(c) for c in df.columns]) for v, df in raw_views(spark, sf_dir).items()}


def _coded(df: DataFrame, by: list[str]) -> DataFrame:
    """(by, n, code) of the distinct records of df; they are written, so that codes stay."""
    return stored(df.groupBy(*by).agg(F.count(F.lit(1)).alias("n")).withColumn("code", F.monotonically_increasing_id()), "codes")


def _code_of(df: DataFrame, codes: DataFrame, by: list[str], name: str) -> DataFrame:
    """df with its records' codes in place of the columns `by`; nulls are values like others."""
    c = codes.select(*[F.col(x).alias(f"__{x}") for x in by], F.col("code").alias(name))
    return df.join(c, reduce(and_, [F.col(x).eqNullSafe(F.col(f"__{x}")) for x in by])).drop(*by, *[f"__{x}" for x in by])


PART, ORDER, CUSTOMER, LINE = ["p_brand", "p_type", "p_name"], ["o_orderstatus", "o_orderpriority"], ["c_mktsegment", "c_nationkey"], ["l_returnflag", "l_linestatus", "l_linenumber", "l_year"]


def summaries(spark: SparkSession, sf_dir: str) -> dict[str, DataFrame]:
    """The same, written once for all that a workload asks of them: equal records are one row, `n` tells how many they are.

    Texts of part, orders and customer are codes while lines meet them; only what is left after counting gets its texts
    back. Records are counted before their text is normalised, so rows may repeat where unlike texts have one normal form.
    """
    t = cache(lambda name: load(spark, sf_dir, name))
    raw = raw_views(spark, sf_dir, t)
    n, total = F.count(F.lit(1)).alias("n"), F.sum("n").alias("n")
    lines = t("lineitem").withColumn("l_year", F.year("l_shipdate"))

    def write(v: str, counted: DataFrame) -> DataFrame:
        return stored(counted.select(*[norm(F.col(c)).alias(c) for c in view_columns(v)], "n"), f"view-{v}")

    def plain(v: str) -> Callable[[], DataFrame]:
        return lambda: write(v, raw[v].groupBy(*view_columns(v)).agg(n))

    alone = [v for v in raw if v not in ("part", "orders", "customer", "ship", "wide")]
    parts, orders, customers, *rest = beside(lambda f: f(), [lambda: _coded(t("part"), PART), lambda: _coded(t("orders"), ORDER), lambda: _coded(t("customer"), CUSTOMER), *map(plain, alone)])

    def lines_of_parts() -> DataFrame:
        of = stored(_code_of(t("part").select("p_partkey", *PART), parts, PART, "part"), "keys")  # Spark knows its size
        return stored(lines.select("l_orderkey", "l_partkey", *LINE).join(of, F.col("l_partkey") == F.col("p_partkey")).drop("l_partkey", "p_partkey"), "lines")

    def orders_of_customers() -> DataFrame:
        mine = _code_of(t("orders").select("o_orderkey", "o_custkey", *ORDER), orders, ORDER, "order")
        of = stored(_code_of(t("customer").select("c_custkey", *CUSTOMER), customers, CUSTOMER, "customer"), "keys")
        return stored(mine.join(of, F.col("o_custkey") == F.col("c_custkey")).drop("o_custkey", "c_custkey"), "orders")

    lp, oc = beside(lambda f: f(), [lines_of_parts, orders_of_customers])
    nation = t("nation").join(t("region"), F.col("n_regionkey") == F.col("r_regionkey")).select("n_nationkey", "n_name", "r_name")
    places = stored(customers.join(nation, F.col("c_nationkey") == F.col("n_nationkey")).select("c_mktsegment", "n_name", "r_name", "n", "code"), "places")
    texts = {  # normal texts behind the codes
        "part": parts.select(*[norm(F.col(c)).alias(c) for c in PART], F.col("code").alias("part")),
        "order": orders.select(*[norm(F.col(c)).alias(c) for c in ORDER], F.col("code").alias("order")),
        "customer": places.select(*[norm(F.col(c)).alias(c) for c in ("c_mktsegment", "n_name", "r_name")], F.col("code").alias("customer")),
    }

    def told(v: str, counted: DataFrame) -> DataFrame:
        """Counted codes as texts; counted again, since a view may hold fewer columns than its codes tell apart."""
        own = [c for c in LINE if c in counted.columns]
        df = counted.select(*[norm(F.col(c)).alias(c) if c in own else F.col(c) for c in counted.columns])
        for k, of in texts.items():
            df = df.join(of, k) if k in counted.columns else df
        return stored(df.groupBy(*view_columns(v)).agg(total), f"view-{v}")

    steps = {
        "wide": lambda: told("wide", lp.join(oc, F.col("l_orderkey") == F.col("o_orderkey")).groupBy(*LINE, "part", "order", "customer").agg(n)),
        "ship": lambda: told("ship", lp.groupBy(*LINE[:3], "part").agg(n)),
        "orders": lambda: told("orders", oc.groupBy("order", "customer").agg(n)),
        "part": lambda: write("part", parts),
        "customer": lambda: write("customer", places),
    }
    return dict(zip((*alone, *steps), (*rest, *beside(lambda f: f(), list(steps.values())))))


def value_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(set_id, value_norm, n) of the graded columns; rows are counted before their value is normalised."""
    out = None
    for col, (name, _) in GRADED.items():
        c = load(spark, sf_dir, name).filter(F.col(col).isNotNull()).groupBy(col).agg(F.count(F.lit(1)).alias("k"))
        c = c.groupBy(norm(F.col(col)).alias("value_norm")).agg(F.sum("k").alias("n"))
        c = c.select(F.lit(col).alias("set_id"), "value_norm", "n")
        out = c if out is None else out.unionByName(c)
    return out
