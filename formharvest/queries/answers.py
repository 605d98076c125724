"""Submissions as joins, answers and what they say."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..assign import topk
from ..crawl import navigate
from ..response import errors, feedback
from ..session import load
from ..sinks import index, repository
from . import fixture_sql as fx
from .plans import HASH


def submissions(s, d, scorer="mean", most=100):
    """The best plans of both forms with the rows of part that they find."""
    top = topk.best(fx.cands(s, d), scorer, most, 0.0, [3], "fold")
    v = [F.element_at("picks", k + 1)["value"] for k in range(3)]
    c = {n: F.when(F.col("form_id") == "F1", v[fx.COLUMNS["F1"].index(n)]).otherwise(v[fx.COLUMNS["F2"].index(n)]) for n in fx.COLUMNS["F1"]}
    cols = list(c)
    db = load(s, d, "part").groupBy(*cols).agg(F.count(F.lit(1)).alias("n_hits"))
    return top.withColumns(c).join(db, cols, "left").withColumn("n_hits", F.coalesce("n_hits", F.lit(0)))


def submissions_sql(scorer="mean", most=100):
    return fx.top_sql(scorer, most) + (
        ", subs0 AS (SELECT *, CASE form_id WHEN 'F1' THEN v0 ELSE v2 END AS p_brand, v1 AS p_type, CASE form_id WHEN 'F1' THEN v2 ELSE v0 END AS p_name FROM top), db AS (SELECT p_brand, p_type, p_name, count(*) AS n_hits FROM part GROUP BY ALL), "
        "subs AS (SELECT subs0.*, coalesce(n_hits, 0) AS n_hits FROM subs0 LEFT JOIN db USING (p_brand, p_type, p_name)) "
    )


def _orders(s, d):
    n, c, o = load(s, d, "nation"), load(s, d, "customer"), load(s, d, "orders")
    v = o.join(c, F.col("o_custkey") == F.col("c_custkey")).join(n, F.col("c_nationkey") == F.col("n_nationkey"))
    db = v.groupBy("o_orderstatus", "o_orderpriority", "c_mktsegment", "n_name").agg(F.count(F.lit(1)).alias("n_hits"))
    asked = n.filter("n_regionkey = 1").select("n_name").join(s.createDataFrame([("F", "1-URGENT", "BUILDING"), ("O", "5-LOW", "MACHINERY"), ("P", "3-MEDIUM", "NOWHERE")], "o_orderstatus string, o_orderpriority string, c_mktsegment string"))
    return asked.join(db, ["o_orderstatus", "o_orderpriority", "c_mktsegment", "n_name"], "left").withColumn("n_hits", F.coalesce("n_hits", F.lit(0)))


ORDERS_SQL = "WITH a AS (SELECT n_name, t.* FROM nation, (VALUES ('F', '1-URGENT', 'BUILDING'), ('O', '5-LOW', 'MACHINERY'), ('P', '3-MEDIUM', 'NOWHERE')) t(o_orderstatus, o_orderpriority, c_mktsegment) WHERE n_regionkey = 1), db AS (SELECT o_orderstatus, o_orderpriority, c_mktsegment, n_name, count(*) AS n_hits FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey GROUP BY ALL) SELECT o_orderstatus, o_orderpriority, c_mktsegment, n_name, coalesce(n_hits, 0) AS n_hits FROM a LEFT JOIN db USING (o_orderstatus, o_orderpriority, c_mktsegment, n_name)"


def _lineitem(s, d):
    l, p = load(s, d, "lineitem"), load(s, d, "part").select("p_partkey", "p_brand")
    return l.join(p, F.col("l_partkey") == F.col("p_partkey")).groupBy("l_returnflag", "l_linestatus", "l_linenumber", "p_brand").agg(F.count(F.lit(1)).alias("n_hits"))


def _term(s, d):
    post = index.build(load(s, d, "documents").select("doc_id", "text"))
    asked = post.groupBy("term").agg(F.count(F.lit(1)).alias("n_hits"))
    return asked


def _navigate(s, d):
    o = load(s, d, "orders").select(F.concat(F.lit("/order/"), F.col("o_orderkey").cast("string")).alias("url"))
    det = load(s, d, "lineitem").select(F.concat(F.lit("/order/"), F.col("l_orderkey").cast("string")).alias("url"), F.concat_ws("/", F.lit("/item"), F.col("l_partkey").cast("string")).alias("target"))
    seen = s.createDataFrame([("/item/1",), ("/item/2",)], "url string")
    return navigate.follow(o, det, seen)


def responses(s, d):
    """Documents of a source and language as one form's answers: the core is the text."""
    return load(s, d, "documents").select(F.concat_ws("/", "source", F.lit("")).alias("form_id"), F.col("doc_id").alias("seq"), F.col("text").alias("core_text"), F.col("text").alias("html"), F.md5("text").alias("core_hash"))


RESP = "resp AS (SELECT source || '/' AS form_id, doc_id AS seq, text AS core_text, md5(text) AS core_hash FROM documents)"


def _event_answers(s, d):
    return load(s, d, "events").select(F.col("user_id").alias("form_id"), F.col("event_id").alias("seq"), F.md5("event_type").alias("core_hash"), F.col("event_type").alias("core_text"), F.col("event_type").alias("html"), F.when(F.col("event_type") == "error", 0).otherwise(1).alias("n_hits"))


EV = "resp AS (SELECT user_id AS form_id, event_id AS seq, md5(event_type) AS core_hash, event_type AS core_text, CASE WHEN event_type = 'error' THEN 0 ELSE 1 END AS n_hits FROM events)"
PAST = "count(*) OVER (PARTITION BY form_id, core_hash ORDER BY seq ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) > {t}"


def _verdict(s, d):
    r = errors.by_hash(errors.by_phrase(_event_answers(s, d), ("click",)), 20)
    return r.select("seq", "by_phrase", "by_hash", F.when(F.col("by_phrase") | F.col("by_hash"), "error").otherwise("results").alias("verdict"))


def _blame(s, d):
    b = feedback.blame(submissions(s, d).withColumn("ok", F.col("n_hits") > 0))
    return b.select("form_id", F.col("idx").cast("long").alias("idx"), "value", "tries", "fails", "suspect")


BLAME = submissions_sql() + (
    ", e AS (SELECT form_id, 0::BIGINT AS idx, v0 AS value, n_hits > 0 AS ok, v1 || '|' || v2 AS rest FROM subs UNION ALL SELECT form_id, 1, v1, n_hits > 0, v0 || '|' || v2 FROM subs UNION ALL SELECT form_id, 2, v2, n_hits > 0, v0 || '|' || v1 FROM subs), "
    "p AS (SELECT form_id, idx, value, count(*) AS tries, count(*) FILTER (NOT ok) AS fails FROM e GROUP BY ALL), sib AS (SELECT DISTINCT a.form_id, a.idx, a.value FROM e a JOIN e b ON a.form_id = b.form_id AND a.idx = b.idx AND a.rest = b.rest AND a.value <> b.value AND b.ok AND NOT a.ok) "
    "SELECT p.*, tries = fails AND sib.value IS NOT NULL AS suspect FROM p LEFT JOIN sib USING (form_id, idx, value)"
)


def _cache(s, d):
    x = submissions(s, d)
    old = x.filter("order_no % 3 = 0").withColumn("plan_hash", topk.plan_hash(F.col("picks")))
    c = repository.lookup(x.select("form_id", "picks"), old)
    return c.groupBy("form_id", "cached").agg(F.count(F.lit(1)).alias("n"), F.sum("cached_hits").alias("hits"))


QUERIES = {
    "submit_part": (lambda s, d: submissions(s, d).select("form_id", F.col("order_no").cast("long").alias("order_no"), "p_brand", "p_type", "p_name", "n_hits"), submissions_sql() + "SELECT form_id, order_no, p_brand, p_type, p_name, n_hits FROM subs"),
    "submit_orders": (_orders, ORDERS_SQL),
    "submit_lineitem": (_lineitem, "SELECT l_returnflag, l_linestatus, l_linenumber, p_brand, count(*) AS n_hits FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY ALL"),
    "submit_documents_term": (_term, "WITH t AS (SELECT DISTINCT doc_id, unnest(string_split(regexp_replace(lower(text), '[^\\p{L}\\p{N}]+', ' ', 'g'), ' ')) AS term FROM documents) SELECT term, count(*) AS n_hits FROM t WHERE term <> '' GROUP BY 1"),
    "navigate_depth1": (_navigate, "SELECT DISTINCT '/item/' || l_partkey AS url, 1 AS depth FROM lineitem JOIN orders ON l_orderkey = o_orderkey WHERE l_partkey NOT IN (1, 2)"),
    "core_hash_dups": (lambda s, d: responses(s, d).groupBy("core_hash").agg(F.count(F.lit(1)).alias("n")).filter("n > 1"), f"WITH {RESP} SELECT core_hash, count(*) AS n FROM resp GROUP BY 1 HAVING count(*) > 1"),
    "answer_phrase_core": (
        lambda s, d: errors.by_phrase(load(s, d, "pages").select("page_id", "html", F.regexp_extract("html", "(?s)<article>(.*)</article>", 1).alias("core_text")), ("the than", "tion of", "ing")).select("page_id", "by_phrase"),
        "SELECT page_id, regexp_matches(lower(regexp_extract(html, '<article>(.*)</article>', 1, 's')), 'the than|tion of|ing') AS by_phrase FROM pages",
    ),
    "answer_phrase_page": (lambda s, d: errors.by_phrase(load(s, d, "pages").select("page_id", "html"), ("the than", "tion of", "ing"), "page").select("page_id", "by_phrase"), "SELECT page_id, regexp_matches(lower(html), 'the than|tion of|ing') AS by_phrase FROM pages"),
    "error_hash_past": (lambda s, d: errors.by_hash(_event_answers(s, d), 20).select("seq", "by_hash"), f"WITH {EV} SELECT seq, {PAST.format(t=20)} AS by_hash FROM resp"),
    "error_hash_chunked": (lambda s, d: errors.by_hash(_event_answers(s, d), 20, chunk=500).select("seq", "by_hash"), f"WITH {EV} SELECT seq, {PAST.format(t=20)} AS by_hash FROM resp"),
    "error_hash_retro": (lambda s, d: errors.by_hash(_event_answers(s, d), 20, True).select("seq", "by_hash"), f"WITH {EV} SELECT seq, count(*) OVER (PARTITION BY form_id, core_hash) > 20 AS by_hash FROM resp"),
    "error_heavy_hashes": (lambda s, d: errors.heavy_hashes(_event_answers(s, d), 5), "SELECT md5(event_type) AS item, count(*) AS count FROM events GROUP BY 1 ORDER BY count DESC LIMIT 5"),
    "verdict": (_verdict, f"WITH {EV}, v AS (SELECT seq, regexp_matches(core_text, 'click') AS by_phrase, {PAST.format(t=20)} AS by_hash FROM resp) SELECT *, CASE WHEN by_phrase OR by_hash THEN 'error' ELSE 'results' END AS verdict FROM v"),
    "blame_elements": (_blame, BLAME),
    "blame_decay": (
        lambda s, d: feedback.decayed(fx.graded(s, d).filter("set_id = 'p_name'"), feedback.blame(submissions(s, d).withColumn("ok", F.col("n_hits") > 0))).select("value_norm", F.round("weight", 6).alias("weight")),
        submissions_sql() + ", e AS (SELECT v0 AS value, n_hits FROM subs UNION ALL SELECT v1, n_hits FROM subs UNION ALL SELECT v2, n_hits FROM subs), r AS (SELECT value, count(*) FILTER (n_hits = 0) / count(*) AS rate FROM e GROUP BY 1) SELECT value_norm, round(weight * (1 - 0.5 * coalesce(rate, 0)), 6) AS weight FROM graded LEFT JOIN r ON value = value_norm WHERE set_id = 'p_name'",
    ),
    "cache_lookup": (_cache, submissions_sql() + f", h AS (SELECT *, {HASH} AS ph FROM subs), o AS (SELECT form_id, ph, n_hits AS cached_hits FROM h WHERE order_no % 3 = 0) SELECT form_id, cached_hits IS NOT NULL AS cached, count(*) AS n, sum(cached_hits)::BIGINT AS hits FROM h LEFT JOIN o USING (form_id, ph) GROUP BY 1, 2"),
    "index_search": (
        lambda s, d: index.search(index.build(load(s, d, "documents").select("doc_id", "text")), ["the", "tion", "shing"], 1000),
        "WITH t AS (SELECT doc_id AS doc, unnest(string_split(regexp_replace(lower(text), '[^\\p{L}\\p{N}]+', ' ', 'g'), ' ')) AS term FROM documents), p AS (SELECT term, doc, count(*) AS tf FROM t WHERE term IN ('the', 'tion', 'shing') GROUP BY ALL), df AS (SELECT term, count(*) AS df FROM p GROUP BY 1) SELECT doc, round(sum((1 + ln(tf)) * ln(1 + 1000.0::DOUBLE / df)), 6) AS score FROM p JOIN df USING (term) GROUP BY 1 ORDER BY score DESC, doc LIMIT 10",
    ),
}
