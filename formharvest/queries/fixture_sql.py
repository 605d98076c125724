"""SQL of the fixtures that several queries share, and the same as DataFrames."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..catalog.weights import counts, rank
from ..session import load

#: set_id -> (table, column)
SETS = {"p_name": ("part", "p_name"), "p_type": ("part", "p_type"), "p_brand": ("part", "p_brand"), "n_name": ("nation", "n_name"), "c_mktsegment": ("customer", "c_mktsegment")}
COUNTED = "counted AS (" + " UNION ALL ".join(f"SELECT '{s}' AS set_id, {c} AS value_norm, count(*) AS n FROM {t} WHERE {c} IS NOT NULL GROUP BY {c}" for s, (t, c) in SETS.items()) + ")"
GRADED = "graded AS (SELECT set_id, value_norm, 1 - percent_rank() OVER (PARTITION BY set_id ORDER BY n DESC, value_norm) AS weight FROM counted)"
FREQ = "freq AS (SELECT set_id, value_norm, n / max(n) OVER (PARTITION BY set_id) AS weight FROM counted)"
#: Domains of finite elements without labels or with them: element_id -> (table, column)
DOMAINS = {"e1": ("part", "p_type"), "e2": ("part", "p_brand"), "e3": ("orders", "o_orderstatus"), "e4": ("lineitem", "l_linestatus"), "e5": ("customer", "c_mktsegment")}
DOMAIN = "dom AS (" + " UNION ALL ".join(f"SELECT DISTINCT '{e}' AS element_id, {c} AS value_norm FROM {t}" for e, (t, c) in DOMAINS.items()) + ")"

#: Candidates of two forms on part: F1 with two finite elements, F2 with graded ones only.
CANDS = (
    "c0 AS (SELECT 'F1' AS form_id, 0 AS idx, p_brand AS value, 1.0::DOUBLE AS weight FROM part GROUP BY p_brand UNION ALL SELECT 'F1', 1, p_type, 1.0 FROM part GROUP BY p_type "
    "UNION ALL SELECT 'F1', 2, value_norm, weight FROM graded WHERE set_id='p_name' UNION ALL SELECT 'F2', 0, value_norm, weight FROM graded WHERE set_id='p_name' "
    "UNION ALL SELECT 'F2', 1, value_norm, weight FROM graded WHERE set_id='p_type' UNION ALL SELECT 'F2', 2, value_norm, weight FROM graded WHERE set_id='p_brand'), "
    "cands AS (SELECT *, row_number() OVER (PARTITION BY form_id, idx ORDER BY weight DESC, value) AS pos FROM c0)"
)
STEP = {"min": "least({s}, {w})", "mean": "({s} * {k} + {w}) / ({k} + 1)", "noisy_or": "1 - (1 - {s}) * (1 - {w})"}


def plans_sql(scorer: str) -> str:
    """All plans of both forms with prefix statistics s0..s2 of one scorer."""
    s1 = f"round({STEP[scorer].format(s='s0', w='w1', k=1)}, 9)"
    s2 = f"round({STEP[scorer].format(s='s1', w='w2', k=2)}, 9)"
    return (
        f"WITH {COUNTED}, {GRADED}, {CANDS}, x AS (SELECT a.form_id, a.value AS v0, a.weight AS w0, a.pos AS p0, b.value AS v1, b.weight AS w1, b.pos AS p1, c.value AS v2, c.weight AS w2, c.pos AS p2, round(a.weight, 9) AS s0 "
        f"FROM cands a JOIN cands b ON a.form_id=b.form_id AND a.idx=0 AND b.idx=1 JOIN cands c ON c.form_id=a.form_id AND c.idx=2), y AS (SELECT *, {s1} AS s1 FROM x), plans AS (SELECT *, {s2} AS s2 FROM y) "
    )


ORDER = "s2 DESC, s1 DESC, s0 DESC, p0, p1, p2"


def top_sql(scorer: str, most: int = 100) -> str:
    return plans_sql(scorer) + f", top AS (SELECT *, row_number() OVER (PARTITION BY form_id ORDER BY {ORDER}) AS order_no FROM plans QUALIFY order_no <= {most}) "


def counted(s, d) -> DataFrame:
    out = None
    for k, (t, c) in SETS.items():
        x = counts(load(s, d, t), c, k)
        out = x if out is None else out.unionByName(x)
    return out


def graded(s, d) -> DataFrame:
    return rank(counted(s, d))


def domain(s, d) -> DataFrame:
    out = None
    for e, (t, c) in DOMAINS.items():
        x = load(s, d, t).select(F.lit(e).alias("element_id"), F.col(c).alias("value_norm")).distinct()
        out = x if out is None else out.unionByName(x)
    return out


def cands(s, d) -> DataFrame:
    from pyspark.sql import Window

    g = graded(s, d)
    part = load(s, d, "part")
    fin = lambda k, c: part.select(F.lit("F1").alias("form_id"), F.lit(k).alias("idx"), F.col(c).alias("value"), F.lit(1.0).alias("weight")).distinct()
    inf = lambda f, k, c: g.filter(F.col("set_id") == c).select(F.lit(f).alias("form_id"), F.lit(k).alias("idx"), F.col("value_norm").alias("value"), "weight")
    c = fin(0, "p_brand").unionByName(fin(1, "p_type")).unionByName(inf("F1", 2, "p_name"))
    for k, col in enumerate(("p_name", "p_type", "p_brand")):
        c = c.unionByName(inf("F2", k, col))
    return c.withColumn("pos", F.row_number().over(Window.partitionBy("form_id", "idx").orderBy(F.desc("weight"), "value")))


#: Which part column each element of a form stands for.
COLUMNS = {"F1": ("p_brand", "p_type", "p_name"), "F2": ("p_name", "p_type", "p_brand")}
