"""Normal forms, label distances, matching and the form filter."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..crawl import filter as form_filter
from ..html import forms as html_forms
from ..match import blocking, matcher
from ..session import load
from ..text.normalize import STOP_WORDS, normalize_col, stem_words, without_stop_words
from ..workloads import suite
from .catalogs import LABEL_SQL, LABELS
from .forms import ORDER_ELEMENT_SQL, order_elements

#: Labels as pages might show them.
SEEN = ["Part Name", "part nme", "nations", "Brand:", "<b>Market</b>&nbsp;Segment", "Type of the Product", "item", "Quantity", "cuntry", "market segments"]
NORM_SQL = "lower(regexp_replace(regexp_replace(regexp_replace({c}, '<[^>]*>', ' ', 'g'), '&#?\\w+;', ' ', 'g'), '[^0-9A-Za-z]', ' ', 'g'))"
STOP = "[" + ", ".join(f"'{w}'" for w in STOP_WORDS["en"]) + "]"
WORDS = "list_filter(string_split_regex({c}, ' +'), lambda x: x <> '' AND NOT list_contains(" + STOP + ", x))"
SEEN_SQL = "seen AS (SELECT array_to_string(" + WORDS.format(c=NORM_SQL.format(c="x")) + ", ' ') AS label_norm FROM (VALUES " + ", ".join(f"('{x}')" for x in SEEN) + ") t(x))"
D = "CAST(levenshtein(s.label_norm, l.label_norm) AS DOUBLE) / greatest(length(s.label_norm), length(l.label_norm), 1)"
BEST = f"WITH {LABEL_SQL}, {SEEN_SQL}, dd AS (SELECT s.label_norm, l.label_norm AS cat, l.set_id, {D} AS dist FROM (SELECT DISTINCT label_norm FROM seen) s, labels0 l), b AS (SELECT label_norm, set_id, dist FROM dd WHERE dist <= 0.5 QUALIFY row_number() OVER (PARTITION BY label_norm ORDER BY dist, cat, set_id) = 1)"


def _seen(s):
    return s.createDataFrame([(x,) for x in SEEN], "x string").select(normalize_col(F.col("x"), ("markup", "alnum", "lower", "stop")).alias("label_norm"))


def _catalog(s):
    return s.createDataFrame(list(LABELS), "label_norm string, set_id string")


def _best(s, k=1, sigma=0.5, model="lev_norm"):
    return matcher.best_match(_seen(s), _catalog(s), sigma, model, k=k).withColumn("dist", F.round("dist", 6))


def _part_best(s, d, model):
    """Labels of two columns of part, the type before the name, among those of the catalog and the types alone."""
    part = load(s, d, "part")
    seen = part.select(F.concat_ws(" ", "p_type", "p_name").alias("x")).distinct().select(normalize_col(F.col("x"), ("markup", "alnum", "lower", "stop")).alias("label_norm"))
    types = part.select(normalize_col(F.col("p_type"), ("markup", "alnum", "lower", "stop")).alias("label_norm"), F.lit("p_type").alias("set_id")).distinct()
    return matcher.best_match(seen, _catalog(s).unionByName(types), 0.75, model).withColumn("dist", F.round("dist", 6))


def _decide(s, d, alpha=3):
    """Orders as forms: each line is an element under the name of its part; the catalog knows rings and gears."""
    part = load(s, d, "part").select("p_partkey", F.lower("p_name").alias("label_norm"))
    e = order_elements(s, d).join(part, F.col("l_partkey") == F.col("p_partkey")).select("form_id", "label_norm", html_forms.domain_kind(F.col("kind")).alias("domain_kind"))
    known = part.filter("label_norm like '%ring' or label_norm like '%gear'").select("label_norm", F.lit("p_name").alias("set_id")).distinct()
    return form_filter.decide(e, matcher.best_match(e, known, 0.3, "lev_norm"), alpha)


FILTER = (
    f"WITH labels0 AS (SELECT DISTINCT lower(p_name) AS label_norm FROM part WHERE lower(p_name) LIKE '%ring' OR lower(p_name) LIKE '%gear'), {ORDER_ELEMENT_SQL}, el AS (SELECT form_id, lower(p_name) AS label_norm, CASE WHEN kind = 'text' THEN 'infinite' ELSE 'finite' END AS domain_kind FROM element JOIN part ON l_partkey = p_partkey), s AS (SELECT DISTINCT label_norm FROM el WHERE label_norm <> ''), dd AS (SELECT s.label_norm, {D} AS dist FROM s, labels0 l), m AS (SELECT DISTINCT label_norm FROM dd WHERE dist <= 0.3), "
    "f AS (SELECT form_id, count(*) AS n_elements, count(*) FILTER (domain_kind = 'infinite' AND m.label_norm IS NULL) AS n_unmatched FROM el LEFT JOIN m USING (label_norm) GROUP BY 1), r AS (SELECT *, CASE WHEN n_elements < 3 THEN 'too small' WHEN n_unmatched > 0 THEN 'unmatched' END AS reason FROM f)"
)


QUERIES = {
    "normalize_labels": (lambda s, d: load(s, d, "documents").select("doc_id", normalize_col(F.col("text"), ("markup", "alnum", "lower")).alias("norm")), f"SELECT doc_id, array_to_string(list_filter(string_split_regex({NORM_SQL.format(c='text')}, ' +'), lambda x: x <> ''), ' ') AS norm FROM documents"),
    "stopword_filter": (
        lambda s, d: load(s, d, "benchmark").select("item_id", without_stop_words(normalize_col(F.col("text"), ("alnum", "lower"))).alias("norm")),
        "SELECT item_id, array_to_string(" + WORDS.format(c="lower(regexp_replace(text, '[^0-9A-Za-z]', ' ', 'g'))") + ", ' ') AS norm FROM benchmark",
    ),
    "normalize_seen": (lambda s, d: _seen(s), f"WITH {SEEN_SQL} SELECT * FROM seen"),
    "stem_vocabulary": (lambda s, d: load(s, d, "part").select(F.lower("p_name").alias("w")).distinct().withColumn("stemmed", stem_words("w")), None),
    "lev_pairs": (
        lambda s, d: load(s, d, "part").select(F.lower("p_name").alias("a")).distinct().join(load(s, d, "part").select(F.lower("p_type").alias("b")).distinct()).withColumn("lev", F.levenshtein("a", "b")),
        "SELECT a, b, CAST(levenshtein(a, b) AS INT) AS lev FROM (SELECT DISTINCT lower(p_name) AS a FROM part), (SELECT DISTINCT lower(p_type) AS b FROM part)",
    ),
    "match_levenshtein": (lambda s, d: _best(s).filter("set_id is not null"), BEST + " SELECT label_norm, set_id, round(dist, 6) AS dist FROM b"),
    "match_nil": (lambda s, d: _best(s).filter("set_id is null").select("label_norm"), BEST + " SELECT DISTINCT label_norm FROM seen WHERE label_norm NOT IN (SELECT label_norm FROM b)"),
    "match_topk": (
        lambda s, d: _best(s, 2).filter("set_id is not null"),
        BEST + ", per AS (SELECT label_norm, set_id, min(dist) AS dist, arg_min(cat, (dist, cat)) AS cat FROM dd WHERE dist <= 0.5 GROUP BY 1, 2) SELECT label_norm, set_id, round(dist, 6) AS dist FROM per QUALIFY row_number() OVER (PARTITION BY label_norm ORDER BY dist, cat, set_id) <= 2",
    ),
    "match_exact": (lambda s, d: _best(s, 1, 0.0, "exact").filter("set_id is not null"), f"WITH {LABEL_SQL}, {SEEN_SQL} SELECT DISTINCT label_norm, set_id, 0.0::DOUBLE AS dist FROM seen JOIN labels0 USING (label_norm)"),
    "match_jaccard": (
        lambda s, d: matcher.distances(_seen(s), _catalog(s), "jaccard").select("label_norm", "cat_label", F.round("dist", 6).alias("dist")),
        f"WITH {LABEL_SQL}, {SEEN_SQL} SELECT DISTINCT s.label_norm, l.label_norm AS cat_label, round(1 - len(list_intersect(list_distinct(string_split(s.label_norm, ' ')), list_distinct(string_split(l.label_norm, ' '))))::DOUBLE / len(list_distinct(list_concat(string_split(s.label_norm, ' '), string_split(l.label_norm, ' ')))), 6) AS dist FROM seen s, labels0 l WHERE s.label_norm <> '' AND (s.label_norm = l.label_norm OR s.label_norm NOT IN (SELECT label_norm FROM labels0))",
    ),
    "match_blocked_pairs": (
        lambda s, d: blocking.candidates(_seen(s), _catalog(s), words=False),
        f"WITH {LABEL_SQL}, {SEEN_SQL}, a AS (SELECT DISTINCT label_norm, ('#' || label_norm || '#')[i:i+1] AS g FROM seen, range(1, 100) r(i) WHERE i <= length(label_norm) + 1), b AS (SELECT DISTINCT label_norm AS cat_label, ('#' || label_norm || '#')[i:i+1] AS g FROM labels0, range(1, 100) r(i) WHERE i <= length(label_norm) + 1) SELECT DISTINCT label_norm, cat_label FROM a JOIN b USING (g)",
    ),
    "block_match": (lambda s, d: _part_best(s, d, "word_block"), None),
    "block_match_chars": (lambda s, d: _part_best(s, d, "char_block"), None),
    "form_filter": (lambda s, d: _decide(s, d).select("form_id", "n_elements", "n_unmatched", "decision"), FILTER + " SELECT form_id, n_elements, n_unmatched, CASE WHEN reason IS NULL THEN 'submit' ELSE 'ignore' END AS decision FROM r"),
    "ignore_reasons": (lambda s, d: _decide(s, d).groupBy("reason").agg(F.count(F.lit(1)).alias("n")), FILTER + " SELECT reason, count(*) AS n FROM r GROUP BY 1"),
    "w10_label_models": (suite.w10, None),
}
