"""Form descriptions: domains, statistics, layout on tables of boxes, extraction from pages."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..fixtures.forms_from_tables import synthesize
from ..fixtures.templates import TEMPLATES
from ..html import forms as html_forms
from ..html import labels
from ..session import load
from ..workloads import suite

#: Finite columns: name -> (table, column)
FINITE = {"p_brand": "part", "p_type": "part", "c_mktsegment": "customer", "o_orderpriority": "orders", "o_orderstatus": "orders", "l_returnflag": "lineitem", "l_linestatus": "lineitem", "event_type": "events", "lang": "documents", "source": "documents", "role": "conversations", "r_name": "region"}
DOMAINS_SQL = " UNION ALL ".join(f"SELECT '{c}' AS col, {c} AS value, count(*) AS n FROM {t} WHERE {c} IS NOT NULL GROUP BY {c}" for c, t in FINITE.items())

ELEMENTS = [(t, i, c, l or "", "infinite" if k == "text" else "finite") for t, (_, es) in TEMPLATES.items() for i, (c, l, k) in enumerate(es)]
ELEMENT_SQL = "element AS (SELECT * FROM (VALUES " + ", ".join(f"('{t}', {i}, '{c}', '{l}', '{k}')" for t, i, c, l, k in ELEMENTS) + ") t(form_id, idx, col, label, domain_kind))"

# Boxes placed by hand: control, then pieces (text, x, y, w, h, bold, font).
WIDGETS = [("f1", 0, 200.0, 100.0, 160.0, 22.0), ("f1", 1, 200.0, 140.0, 160.0, 22.0), ("f2", 0, 300.0, 60.0, 100.0, 22.0), ("f3", 0, 100.0, 100.0, 80.0, 22.0)]
PIECES = [("f1", "plain left", 60.0, 100.0, 80.0, 20.0, False, 16), ("f1", "bold above", 190.0, 76.0, 80.0, 20.0, True, 16), ("f1", "right text", 330.0, 100.0, 80.0, 20.0, False, 16), ("f1", "second left", 60.0, 140.0, 88.0, 20.0, False, 16), ("f2", "only right", 420.0, 60.0, 80.0, 20.0, False, 16), ("f2", "one two three four five six seven", 180.0, 60.0, 120.0, 20.0, True, 16), ("f3", "above one", 100.0, 78.0, 72.0, 20.0, False, 16), ("f3", "left one", 20.0, 100.0, 64.0, 20.0, False, 16), ("f3", "below one", 100.0, 124.0, 72.0, 20.0, True, 16)]
_v = lambda rows: ", ".join("(" + ", ".join(repr(x) if not isinstance(x, bool) else str(x).lower() for x in r) + ")" for r in rows)
BOX_SQL = f"w AS (SELECT * FROM (VALUES {_v(WIDGETS)}) t(form_id, idx, x, y, w, h)), p AS (SELECT *, length(text) - length(replace(text, ' ', '')) + 1 AS n_words FROM (VALUES {_v(PIECES)}) t(form_id, text, px, py, pw, ph, bold, font_px))"
CAND_TAIL = (
    "j AS (SELECT *, px - x AS dx, py - y AS dy FROM w JOIN p USING (form_id) WHERE n_words BETWEEN 1 AND 6), s AS (SELECT *, CASE WHEN abs(dy) <= (h + ph) / 2 - 1 AND abs(dx) >= (w + pw) / 2 - 1 THEN CASE WHEN dx < 0 THEN 'left' ELSE 'right' END "
    f"WHEN abs(dx) <= (w + pw) / 2 - {labels.OVERLAP} AND abs(dy) >= (h + ph) / 2 - 1 AND abs(dy) <= (h + ph) / 2 + {labels.GAP} THEN CASE WHEN dy < 0 THEN 'above' ELSE 'below' END END AS side, round(sqrt(dx * dx + dy * dy), 6) AS dist FROM j), "
    "c AS (SELECT form_id, idx, side, text, dist, bold, font_px FROM s WHERE side IS NOT NULL QUALIFY row_number() OVER (PARTITION BY form_id, idx, side ORDER BY dist, text) = 1)"
)
CAND_SQL = f"{BOX_SQL}, {CAND_TAIL}"
#: A control for each customer, and the orders of it as pieces around: price gives x, day gives y.
ORDER_BOX_SQL = "w AS (SELECT CAST(c_custkey AS VARCHAR) AS form_id, 0 AS idx, 200.0::DOUBLE AS x, 100.0::DOUBLE AS y, 160.0::DOUBLE AS w, 22.0::DOUBLE AS h FROM customer), p AS (SELECT CAST(o_custkey AS VARCHAR) AS form_id, 'order ' || o_orderkey AS text, floor(o_totalprice) % 400 AS px, (40 + 4 * day(o_orderdate))::DOUBLE AS py, 80.0::DOUBLE AS pw, 20.0::DOUBLE AS ph, o_orderstatus = 'O' AS bold, CASE WHEN o_orderpriority LIKE '1%' THEN 18 ELSE 16 END AS font_px, 2 AS n_words FROM orders)"
ORDER_CAND_SQL = f"{ORDER_BOX_SQL}, {CAND_TAIL}"
#: Orders as forms, their lines as elements, whose return flag stands for the kind of control.
ORDER_ELEMENT_SQL = "element AS (SELECT CAST(l_orderkey AS VARCHAR) AS form_id, l_partkey, CASE l_returnflag WHEN 'A' THEN 'select' WHEN 'R' THEN 'radio' ELSE 'text' END AS kind FROM lineitem)"


def order_elements(s, d):
    kind = F.when(F.col("l_returnflag") == "A", "select").when(F.col("l_returnflag") == "R", "radio").otherwise("text")
    return load(s, d, "lineitem").select(F.col("l_orderkey").cast("string").alias("form_id"), "l_partkey", kind.alias("kind"))


def _order_boxes(s, d):
    at = [F.lit(v).alias(c) for c, v in (("x", 200.0), ("y", 100.0), ("w", 160.0), ("h", 22.0))]
    w = load(s, d, "customer").select(F.col("c_custkey").cast("string").alias("form_id"), F.lit(0).alias("idx"), *at)
    x, y = (F.floor("o_totalprice") % 400).cast("double").alias("x"), (40 + 4 * F.day("o_orderdate")).cast("double").alias("y")
    font = F.when(F.col("o_orderpriority").like("1%"), 18).otherwise(16).alias("font_px")
    p = load(s, d, "orders").select(F.col("o_custkey").cast("string").alias("form_id"), F.concat(F.lit("order "), F.col("o_orderkey").cast("string")).alias("text"), x, y, F.lit(80.0).alias("w"), F.lit(20.0).alias("h"), (F.col("o_orderstatus") == "O").alias("bold"), font)
    return w, p.withColumn("n_words", F.size(F.split("text", " ")))


def _boxes(s):
    w = s.createDataFrame(WIDGETS, "form_id string, idx int, x double, y double, w double, h double")
    p = s.createDataFrame(PIECES, "form_id string, text string, x double, y double, w double, h double, bold boolean, font_px int")
    return w, p.withColumn("n_words", F.size(F.split("text", " ")))


def _domains(s, d):
    out = None
    for c, t in FINITE.items():
        x = load(s, d, t).filter(F.col(c).isNotNull()).groupBy(F.col(c).alias("value")).agg(F.count(F.lit(1)).alias("n")).select(F.lit(c).alias("col"), "value", "n")
        out = x if out is None else out.unionByName(x)
    return out


def _elements(s):
    return s.createDataFrame(ELEMENTS, "form_id string, idx int, col string, label string, domain_kind string")


def _nested(s, d):
    e = _elements(s).join(_domains(s, d).groupBy("col").agg(F.array_join(F.array_sort(F.collect_list("value")), "|").alias("dom")), "col", "left")
    dom = F.when(F.col("domain_kind") == "finite", F.coalesce("dom", F.lit(""))).otherwise("")
    return e.groupBy("form_id").agg(F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("idx", "label", dom.alias("d")))), lambda x: F.concat_ws(":", x["idx"].cast("string"), x["label"], x["d"])), ";").alias("elements"))


def _nodes(s, d):
    """Nodes of pages by position, from tags in order: an ancestor's interval encloses its descendants'."""
    p = load(s, d, "pages").select("page_id", F.posexplode(F.regexp_extract_all("html", F.lit("<(/?(?:nav|ul|li|article|footer))[ >]"), F.lit(1))).alias("pre", "tag"))
    return p


def _ancestors(s, d):
    t = _nodes(s, d)
    opens = t.filter(~F.col("tag").startswith("/"))
    ends = t.filter(F.col("tag").startswith("/")).select("page_id", F.substring("tag", 2, 20).alias("tag"), F.col("pre").alias("post"))
    box = opens.filter("tag in ('nav', 'article', 'footer')").join(ends, ["page_id", "tag"]).filter("post > pre").groupBy("page_id", "tag", "pre").agg(F.min("post").alias("post"))
    li = opens.filter("tag = 'li'").select("page_id", F.col("pre").alias("at"))
    return box.join(li, "page_id").filter("at > pre and at < post").groupBy("page_id", "tag").agg(F.count(F.lit(1)).alias("items"))


TAGS_SQL = "t0 AS (SELECT page_id, regexp_extract_all(html, '<(/?(?:nav|ul|li|article|footer))[ >]', 1) AS l FROM pages), t AS (SELECT page_id, unnest(l) AS tag, unnest(range(len(l))) AS pre FROM t0)"


def _extracted(s, d):
    fx = synthesize(s, d, "mini")
    f = html_forms.extract_forms(fx["forms_html"])
    return html_forms.element_rows(f).select("form_id", "idx", "kind", "label_raw", "label_norm", "domain_kind", F.size("domain").alias("n_values"))


def _layout(s, d):
    import pandas as pd

    from ..html.dom import parse
    from ..html.layout import Layout

    def run(frames):
        for pdf in frames:
            rows = [(pid, b.kind, b.x, b.y, b.w, b.h, b.bold, b.text) for pid, h in zip(pdf["page_id"], pdf["html"]) for b in Layout().run(parse(h))]
            yield pd.DataFrame(rows, columns=["page_id", "kind", "x", "y", "w", "h", "bold", "text"])

    return synthesize(s, d, "mini")["forms_html"].select("page_id", "html").mapInPandas(run, "page_id long, kind string, x double, y double, w double, h double, bold boolean, text string")


QUERIES = {
    "form_domains": (_domains, DOMAINS_SQL),
    "form_stats": (
        lambda s, d: order_elements(s, d).groupBy("form_id").agg(F.count(F.lit(1)).alias("k"), F.count_if(html_forms.domain_kind(F.col("kind")) == "finite").alias("f")).agg(F.count(F.lit(1)).alias("forms"), F.sum("k").alias("elements"), F.sum("f").alias("finite"), F.round(F.avg("k"), 6).alias("mean"), F.min("k").alias("least"), F.max("k").alias("most")),
        f"WITH {ORDER_ELEMENT_SQL}, f AS (SELECT form_id, count(*) AS k, count(*) FILTER (kind <> 'text') AS f FROM element GROUP BY 1) SELECT count(*) AS forms, sum(k)::BIGINT AS elements, sum(f)::BIGINT AS finite, round(avg(k), 6) AS mean, min(k) AS least, max(k) AS most FROM f",
    ),
    "form_nested": (
        _nested,
        f"WITH {ELEMENT_SQL}, d AS ({DOMAINS_SQL}), g AS (SELECT col, string_agg(value, '|' ORDER BY value) AS dom FROM d GROUP BY 1) SELECT form_id, string_agg(idx || ':' || label || ':' || CASE WHEN domain_kind='finite' THEN coalesce(dom, '') ELSE '' END, ';' ORDER BY idx) AS elements FROM element LEFT JOIN g USING (col) GROUP BY 1",
    ),
    "domain_kinds": (
        lambda s, d: order_elements(s, d).withColumn("dk", html_forms.domain_kind(F.col("kind"))).groupBy("kind", "dk").agg(F.count(F.lit(1)).alias("n")),
        f"WITH {ORDER_ELEMENT_SQL} SELECT kind, CASE WHEN kind IN ('select', 'radio', 'checkbox') THEN 'finite' ELSE 'infinite' END AS dk, count(*) AS n FROM element GROUP BY 1",
    ),
    "label_candidates": (lambda s, d: labels.candidates_frame(*_order_boxes(s, d)), f"WITH {ORDER_CAND_SQL} SELECT * FROM c"),
    "label_prefer": (lambda s, d: labels.prefer_left_above(labels.candidates_frame(*_boxes(s))).select("form_id", "idx", "side", "text"), f"WITH {CAND_SQL} SELECT form_id, idx, side, text FROM c WHERE side IN ('left', 'above') OR (form_id, idx) NOT IN (SELECT (form_id, idx) FROM c WHERE side IN ('left', 'above'))"),
    "label_pick": (
        lambda s, d: labels.pick_frame(labels.candidates_frame(*_order_boxes(s, d))),
        f"WITH {ORDER_CAND_SQL}, l AS (SELECT * FROM c WHERE side IN ('left', 'above') OR (form_id, idx) NOT IN (SELECT (form_id, idx) FROM c WHERE side IN ('left', 'above'))) SELECT form_id, idx, text AS label_raw, side FROM l QUALIFY row_number() OVER (PARTITION BY form_id, idx ORDER BY bold DESC, font_px DESC, md5(text || '0')) = 1",
    ),
    "dom_ancestors": (
        _ancestors,
        f"WITH {TAGS_SQL}, b AS (SELECT o.page_id, o.tag, o.pre, min(e.pre) AS post FROM t o JOIN t e ON e.page_id = o.page_id AND e.tag = '/' || o.tag AND e.pre > o.pre WHERE o.tag IN ('nav', 'article', 'footer') GROUP BY ALL) SELECT b.page_id, b.tag, count(*) AS items FROM b JOIN t ON t.page_id = b.page_id AND t.tag = 'li' AND t.pre > b.pre AND t.pre < b.post GROUP BY ALL",
    ),
    "extract_forms_truth": (_extracted, None),
    "layout_boxes": (_layout, None),
    "label_accuracy_by_style": (lambda s, d: suite.w1(s, d, methods=("layout", "markup", "dom")), None),
    "w1_form_stats": (suite.w1_stats, None),
    "w9_sample_form": (suite.w9, "SELECT * FROM (VALUES ('post', 'http://a.example.com/find', 0, 'select', 'Language', 'English|French', '1|2'), ('post', 'http://a.example.com/find', 1, 'text', 'Key Word', '', ''), ('post', 'http://a.example.com/find', 2, 'radio', 'Role', 'user|assistant|system|any', 'u|a|s|x')) t(method, action, idx, kind, label, shown, internal)"),
}
