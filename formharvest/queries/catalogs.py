"""Catalog operations."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..catalog import builtin, directory, fuzzy, learn, sources, store, weights
from ..session import load
from . import fixture_sql as fx

R = lambda c="weight": F.round(c, 6).alias(c)
LABELS = (("part name", "p_name"), ("item name", "p_name"), ("brand", "p_brand"), ("make", "p_brand"), ("product type", "p_type"), ("nation", "n_name"), ("country", "n_name"), ("market segment", "c_mktsegment"))
LABEL_SQL = "labels0 AS (SELECT * FROM (VALUES " + ", ".join(f"('{a}', '{b}')" for a, b in LABELS) + ") t(label_norm, set_id))"
G = f"{fx.COUNTED}, {fx.GRADED}"
DIR = (
    "dir AS (SELECT 'region/' || r_name AS category_path, n_name AS entry_norm, 1 AS pop FROM nation JOIN region ON n_regionkey = r_regionkey UNION ALL SELECT 'brand/' || p_brand, p_name, count(*) FROM part GROUP BY ALL "
    "UNION ALL SELECT 'o_orderstatus', o_orderstatus, count(*) FROM orders GROUP BY ALL UNION ALL SELECT 'l_linestatus', l_linestatus, count(*) FROM lineitem GROUP BY ALL UNION ALL SELECT 'p_name', p_name, count(*) FROM part GROUP BY ALL)"
)
SEEDS = "seeds AS (SELECT 'nations' AS set_id, n_name AS seed_norm FROM nation WHERE n_regionkey = 2 AND n_nationkey < 20 UNION ALL SELECT * FROM (VALUES ('status', 'F'), ('status', 'O')) v UNION ALL SELECT DISTINCT 'names', p_name FROM part WHERE p_name LIKE 'red %')"
COMMON = "n AS (SELECT set_id, count(DISTINCT seed_norm) AS k FROM seeds GROUP BY 1), common AS (SELECT s.set_id, category_path FROM seeds s JOIN dir ON seed_norm = entry_norm JOIN n USING (set_id) GROUP BY s.set_id, category_path, k HAVING count(DISTINCT seed_norm) = k)"
TOP = "top AS (SELECT * FROM dir QUALIFY row_number() OVER (PARTITION BY category_path ORDER BY pop DESC, entry_norm) <= 50)"
#: A delta: every second value of p_name at a fixed grade, and some new values.
DELTA = "delta AS (SELECT set_id, value_norm, 0.5::DOUBLE AS weight FROM graded WHERE set_id IN ('p_name', 'p_type') AND length(value_norm) % 2 = 0 UNION ALL SELECT 'p_type', r_name, 0.25 FROM region)"
ROUTED = f"routed AS (SELECT d.element_id, d.value_norm, l.label_norm, m.set_id, CASE WHEN l.label_norm IS NULL THEN 3 WHEN m.set_id IS NOT NULL THEN 1 ELSE 2 END AS kase FROM dom d LEFT JOIN (VALUES ('e1', 'product type'), ('e2', 'maker code'), ('e5', 'market segment')) l(element_id, label_norm) USING (element_id) LEFT JOIN labels0 m USING (label_norm))"


def _labels(s):
    return s.createDataFrame(list(LABELS), "label_norm string, set_id string")


def _delta(s, d):
    g = fx.graded(s, d).filter(F.col("set_id").isin("p_name", "p_type") & (F.length("value_norm") % 2 == 0)).withColumn("weight", F.lit(0.5))
    return g.unionByName(load(s, d, "region").select(F.lit("p_type").alias("set_id"), F.col("r_name").alias("value_norm"), F.lit(0.25).alias("weight")))


def _directory(s, d):
    t = lambda n: load(s, d, n)
    x = t("nation").join(t("region"), F.col("n_regionkey") == F.col("r_regionkey")).select(F.concat(F.lit("region/"), "r_name").alias("category_path"), F.col("n_name").alias("entry_norm"), F.lit(1).cast("long").alias("pop"))
    x = x.unionByName(t("part").groupBy(F.concat(F.lit("brand/"), "p_brand").alias("category_path"), F.col("p_name").alias("entry_norm")).agg(F.count(F.lit(1)).alias("pop")))
    for n, c in (("orders", "o_orderstatus"), ("lineitem", "l_linestatus"), ("part", "p_name")):
        x = x.unionByName(t(n).groupBy(F.lit(c).alias("category_path"), F.col(c).alias("entry_norm")).agg(F.count(F.lit(1)).alias("pop")))
    return x


def _seeds(s, d):
    a = load(s, d, "nation").filter("n_regionkey = 2 and n_nationkey < 20").select(F.lit("nations").alias("set_id"), F.col("n_name").alias("seed_norm"))
    b = s.createDataFrame([("status", "F"), ("status", "O")], "set_id string, seed_norm string")
    return a.unionByName(b).unionByName(load(s, d, "part").filter("p_name like 'red %'").select(F.lit("names").alias("set_id"), F.col("p_name").alias("seed_norm")).distinct())


def _routed(s, d):
    names = s.createDataFrame([("e1", "product type"), ("e2", "maker code"), ("e5", "market segment")], "element_id string, label_norm string")
    g = fx.domain(s, d).join(names, "element_id", "left")
    return learn.route(g, _labels(s).withColumn("dist", F.lit(0.0)))


def _merge(s, d):
    return store.merge(fx.graded(s, d).filter("set_id in ('p_name', 'p_type')"), _delta(s, d)).select("set_id", "value_norm", R("w_old"), R("w_new"), R())


def _asof(s, d):
    """Catalog rows by order month; forms ask for the version in force at their date."""
    o = load(s, d, "orders").select(F.col("o_orderpriority").alias("set_id"), F.col("o_orderstatus").alias("value_norm"), F.year("o_orderdate").alias("epoch"), F.col("o_totalprice"))
    v = o.groupBy("set_id", "value_norm", "epoch").agg(F.round(F.max("o_totalprice"), 2).alias("weight"))
    asked = load(s, d, "orders").select(F.col("o_orderpriority").alias("set_id"), F.lit(1998).alias("epoch")).distinct()
    c = store.Catalog(v, v)
    return c.as_of(asked)


def _values(s, d, set_id):
    return fx.graded(s, d).filter(F.col("set_id") == set_id).select("value_norm")


def _occurring(known, found):
    """The values of a built-in category that a column holds."""
    return known.join(found.distinct(), "value_norm", "left_semi").select("set_id", "value_norm", "weight")


def _dates(s, d):
    o = load(s, d, "orders").select(F.to_date("o_orderdate").alias("day"))
    first, last = o.agg(F.min("day"), F.max("day")).first()
    if first is None:
        return builtin.dates(s, "1970-01-01", "1970-01-01").filter("false")
    return _occurring(builtin.dates(s, str(first), str(last)), o.select(F.date_format("day", "yyyy-MM-dd").alias("value_norm")))


QUERIES = {
    "catalog_lookup": (
        lambda s, d: store.Catalog(_labels(s), fx.graded(s, d)).lookup(s.createDataFrame([("part name",), ("country",)], "label_norm string")).select("label_norm", "set_id", "value_norm", R()),
        f"WITH {G}, {LABEL_SQL} SELECT label_norm, set_id, value_norm, round(weight, 6) AS weight FROM labels0 JOIN graded USING (set_id) WHERE label_norm IN ('part name', 'country')",
    ),
    "catalog_alias": (
        lambda s, d: _labels(s).join(fx.graded(s, d), "set_id").groupBy("set_id").agg(F.count_distinct("label_norm").alias("labels"), F.count_distinct("value_norm").alias("n_values")),
        f"WITH {G}, {LABEL_SQL} SELECT set_id, count(DISTINCT label_norm) AS labels, count(DISTINCT value_norm) AS n_values FROM labels0 JOIN graded USING (set_id) GROUP BY 1",
    ),
    "fuzzy_membership": (
        lambda s, d: fuzzy.membership(fx.graded(s, d), fx.domain(s, d).select(F.lit("p_type").alias("set_id"), "value_norm").distinct()).select("set_id", "value_norm", R()),
        f"WITH {G}, {fx.DOMAIN}, a AS (SELECT DISTINCT 'p_type' AS set_id, value_norm FROM dom) SELECT set_id, value_norm, round(coalesce(weight, 0), 6) AS weight FROM a LEFT JOIN graded USING (set_id, value_norm)",
    ),
    "fuzzy_union": (lambda s, d: fuzzy.union(fx.graded(s, d), _delta(s, d)).select("set_id", "value_norm", R()), f"WITH {G}, {DELTA} SELECT set_id, value_norm, round(max(weight), 6) AS weight FROM (SELECT * FROM graded UNION ALL SELECT * FROM delta) GROUP BY 1, 2"),
    "fuzzy_union_map": (
        lambda s, d: fuzzy.as_maps(fx.graded(s, d)).join(fuzzy.as_maps(_delta(s, d)).withColumnRenamed("members", "m2"), "set_id").select("set_id", F.explode(fuzzy.union_maps(F.col("members"), F.col("m2"))).alias("value_norm", "weight")).select("set_id", "value_norm", R()),
        f"WITH {G}, {DELTA} SELECT set_id, value_norm, round(max(weight), 6) AS weight FROM (SELECT * FROM graded UNION ALL SELECT * FROM delta) WHERE set_id IN ('p_name', 'p_type') GROUP BY 1, 2",
    ),
    "fuzzy_intersect": (lambda s, d: fuzzy.intersect(fx.graded(s, d), _delta(s, d)).select("set_id", "value_norm", R()), f"WITH {G}, {DELTA} SELECT set_id, value_norm, round(least(g.weight, d.weight), 6) AS weight FROM graded g JOIN delta d USING (set_id, value_norm)"),
    "fuzzy_cardinality": (lambda s, d: fuzzy.cardinality(fx.graded(s, d)).select("set_id", R("size")), f"WITH {G} SELECT set_id, round(sum(weight), 6) AS size FROM graded GROUP BY 1"),
    "fuzzy_scale": (lambda s, d: fuzzy.scale(fx.graded(s, d), 0.5).select("set_id", "value_norm", R()), f"WITH {G} SELECT set_id, value_norm, round(weight * 0.5, 6) AS weight FROM graded"),
    "subsethood_scores": (
        lambda s, d: fuzzy.subsethood(fx.domain(s, d), fx.graded(s, d)).select("element_id", "set_id", R("score")),
        f"WITH {G}, {fx.DOMAIN}, n AS (SELECT element_id, count(DISTINCT value_norm) AS n FROM dom GROUP BY 1) SELECT element_id, set_id, round(sum(weight) / n, 6) AS score FROM dom JOIN graded USING (value_norm) JOIN n USING (element_id) GROUP BY element_id, set_id, n",
    ),
    "learn_case1": (lambda s, d: learn.case1(_routed(s, d)), f"WITH {fx.DOMAIN}, {LABEL_SQL}, {ROUTED} SELECT DISTINCT set_id, value_norm, 1.0::DOUBLE AS weight FROM routed WHERE kase = 1"),
    "learn_case2": (lambda s, d: learn.case2(_routed(s, d))[1], f"WITH {fx.DOMAIN}, {LABEL_SQL}, {ROUTED} SELECT DISTINCT 'new:' || label_norm AS set_id, value_norm, 1.0::DOUBLE AS weight FROM routed WHERE kase = 2"),
    "learn_case3": (
        lambda s, d: learn.case3(_routed(s, d).unionByName(fx.domain(s, d).filter("element_id in ('e1', 'e5')").select(F.lit(None).cast("string").alias("label_norm"), F.concat(F.lit("x"), "element_id").alias("element_id"), "value_norm", F.lit(None).cast("string").alias("set_id"), F.lit(3).alias("case"))), fx.graded(s, d)).select("set_id", "value_norm", R()),
        f"WITH {G}, {fx.DOMAIN}, {LABEL_SQL}, {ROUTED}, u AS (SELECT element_id, value_norm FROM routed WHERE kase = 3 UNION ALL SELECT 'x' || element_id, value_norm FROM dom WHERE element_id IN ('e1', 'e5')), n AS (SELECT element_id, count(DISTINCT value_norm) AS n FROM u GROUP BY 1), sc AS (SELECT element_id, set_id, sum(weight) / n AS score FROM u JOIN graded USING (value_norm) JOIN n USING (element_id) GROUP BY element_id, set_id, n HAVING score > 0), b AS (SELECT * FROM sc QUALIFY row_number() OVER (PARTITION BY element_id ORDER BY round(score, 9) DESC, md5(set_id) DESC) = 1) SELECT set_id, value_norm, round(max(score), 6) AS weight FROM u JOIN b USING (element_id) GROUP BY 1, 2",
    ),
    "learn_routing": (lambda s, d: _routed(s, d).groupBy("case").agg(F.count_distinct("element_id").alias("n")), f"WITH {fx.DOMAIN}, {LABEL_SQL}, {ROUTED} SELECT kase AS \"case\", count(DISTINCT element_id) AS n FROM routed GROUP BY 1"),
    "kind1_source": (
        lambda s, d: sources.ColumnSource(fx.counted(s, d), _labels(s)).by_label(s.createDataFrame([("make",), ("nation",), ("unknown",)], "label_norm string")).select("label_norm", "set_id", "value_norm", R()),
        f"WITH {G}, {LABEL_SQL} SELECT label_norm, set_id, value_norm, round(weight, 6) AS weight FROM labels0 JOIN graded USING (set_id) WHERE label_norm IN ('make', 'nation', 'unknown')",
    ),
    "kind2_source": (
        lambda s, d: sources.ColumnSource(fx.counted(s, d), _labels(s)).by_values(s.createDataFrame([("NATION_3",), ("PROMO",)], "seed_norm string")).select("set_id", "value_norm", R()),
        f"WITH {G} SELECT set_id, value_norm, round(weight, 6) AS weight FROM graded WHERE set_id IN (SELECT set_id FROM graded WHERE value_norm IN ('NATION_3', 'PROMO'))",
    ),
    "directory_expand": (
        lambda s, d: directory.expand(_seeds(s, d), _directory(s, d)),
        f"WITH {DIR}, {SEEDS}, {COMMON}, {TOP}, p AS (SELECT * FROM common QUALIFY row_number() OVER (PARTITION BY set_id ORDER BY md5(category_path || '0')) = 1) SELECT set_id, category_path, entry_norm AS value_norm, 1.0::DOUBLE AS weight FROM p JOIN top USING (category_path)",
    ),
    "directory_top50": (lambda s, d: directory.top_entries(_directory(s, d)), f"WITH {DIR}, {TOP} SELECT * FROM top"),
    "common_category": (lambda s, d: directory.common_categories(_seeds(s, d), _directory(s, d)), f"WITH {DIR}, {SEEDS}, {COMMON} SELECT * FROM common"),
    "domain_diff": (
        lambda s, d: _values(s, d, "p_type").exceptAll(_values(s, d, "p_brand").unionByName(_values(s, d, "p_type").filter("value_norm like 'S%'"))),
        f"WITH {G} SELECT value_norm FROM graded WHERE set_id = 'p_type' EXCEPT ALL (SELECT value_norm FROM graded WHERE set_id = 'p_brand' UNION ALL SELECT value_norm FROM graded WHERE set_id = 'p_type' AND value_norm LIKE 'S%')",
    ),
    "domain_explode": (
        lambda s, d: fx.domain(s, d).groupBy("element_id").agg(F.sort_array(F.collect_set("value_norm")).alias("values")).select("element_id", F.posexplode("values").alias("pos", "value_norm")),
        f"WITH {fx.DOMAIN} SELECT element_id, CAST(row_number() OVER (PARTITION BY element_id ORDER BY value_norm) - 1 AS INTEGER) AS pos, value_norm FROM dom WHERE value_norm IS NOT NULL",
    ),
    "builtin_months": (lambda s, d: _occurring(builtin.months(s), load(s, d, "lineitem").select(F.lower(F.date_format(F.to_date("l_shipdate"), "MMMM")).alias("value_norm"))), "SELECT DISTINCT 'month' AS set_id, lower(strftime(l_shipdate, '%B')) AS value_norm, 1.0::DOUBLE AS weight FROM lineitem WHERE l_shipdate IS NOT NULL"),
    "builtin_weekdays": (lambda s, d: _occurring(builtin.weekdays(s), load(s, d, "lineitem").select(F.lower(F.date_format(F.to_date("l_shipdate"), "EEEE")).alias("value_norm"))), "SELECT DISTINCT 'weekday' AS set_id, lower(strftime(l_shipdate, '%A')) AS value_norm, 1.0::DOUBLE AS weight FROM lineitem WHERE l_shipdate IS NOT NULL"),
    "builtin_dates": (_dates, "SELECT DISTINCT 'date' AS set_id, strftime(o_orderdate, '%Y-%m-%d') AS value_norm, 1.0::DOUBLE AS weight FROM orders WHERE o_orderdate IS NOT NULL"),
    "builtin_times": (lambda s, d: _occurring(builtin.times(s), load(s, d, "events").select(F.format_string("%02d:%02d", F.hour("ts"), F.floor(F.minute("ts") / 30) * 30).alias("value_norm"))), "SELECT DISTINCT 'time' AS set_id, printf('%02d:%02d', hour(ts), minute(ts) // 30 * 30) AS value_norm, 1.0::DOUBLE AS weight FROM events WHERE ts IS NOT NULL"),
    "catalog_merge": (_merge, f"WITH {G}, {DELTA} SELECT set_id, value_norm, round(g.weight, 6) AS w_old, round(d.weight, 6) AS w_new, round(greatest(g.weight, d.weight), 6) AS weight FROM (SELECT * FROM graded WHERE set_id IN ('p_name', 'p_type')) g FULL JOIN delta d USING (set_id, value_norm)"),
    "catalog_asof": (
        _asof,
        "WITH v AS (SELECT o_orderpriority AS set_id, o_orderstatus AS value_norm, year(o_orderdate) AS e, round(max(o_totalprice), 2) AS weight FROM orders GROUP BY ALL), a AS (SELECT DISTINCT o_orderpriority AS set_id, 1998 AS epoch FROM orders) SELECT set_id, epoch, value_norm, arg_max(weight, e) AS weight FROM a JOIN v USING (set_id) WHERE e <= epoch GROUP BY 1, 2, 3",
    ),
    "grade_freq": (lambda s, d: weights.freq(fx.counted(s, d)).select("set_id", "value_norm", R()), f"WITH {fx.COUNTED}, {fx.FREQ} SELECT set_id, value_norm, round(weight, 6) AS weight FROM freq"),
    "grade_rank": (lambda s, d: fx.graded(s, d).select("set_id", "value_norm", R()), f"WITH {G} SELECT set_id, value_norm, round(weight, 6) AS weight FROM graded"),
}
