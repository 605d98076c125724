"""Cost and accuracy measures."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..assign import rank
from ..metrics import efficiency, report
from ..session import load
from . import fixture_sql as fx
from .answers import EV, PAST, _event_answers, submissions, submissions_sql
from .classifying import LINKS

E = "count(*) AS n_total, count(*) FILTER (n_hits > 0) AS n_success, round(avg(CAST(n_hits > 0 AS INT)), 6) AS strict"
SCORED = " UNION ALL ".join(f"SELECT '{sc}' AS scorer, form_id, order_no, s2 AS score, p_brand, p_type, p_name, n_hits FROM ({submissions_sql(sc)} SELECT * FROM subs WHERE s2 >= 0.6)" for sc in rank.SCORERS)


def scored(s, d):
    out = None
    for sc in rank.SCORERS:
        x = submissions(s, d, sc).filter("score >= 0.6").withColumn("scorer", F.lit(sc))
        out = x if out is None else out.unionByName(x)
    return out.select("scorer", "form_id", "order_no", "score", "p_brand", "p_type", "p_name", "n_hits")


def _lenient(s, d):
    names = load(s, d, "part").select(F.col("p_name").alias("p_name"), F.lit(True).alias("ok")).distinct()
    x = scored(s, d).join(names, "p_name", "left").withColumn("lenient", F.coalesce("ok", F.lit(False)))
    return efficiency.lenient(x, ["scorer"])


def _coverage(s, d):
    hit = load(s, d, "part").join(submissions(s, d).filter("n_hits > 0").select("p_brand", "p_type", "p_name").distinct(), ["p_brand", "p_type", "p_name"], "left_semi")
    return report.coverage(hit, load(s, d, "part"), "p_partkey")


def _hit_docs(s, d):
    return load(s, d, "documents").select("doc_id")


def _alpha(s, d):
    x = load(s, d, "events").select(F.col("user_id").alias("form_id"), F.when(F.col("event_type") == "error", 0).otherwise(1).alias("n_hits"))
    sizes = x.select("form_id").distinct().withColumn("n_elements", F.col("form_id") % 7 + 1)
    return report.by_alpha(x, sizes)


def _curve(s, d):
    x = load(s, d, "events").select(F.col("user_id").alias("form_no"), F.when(F.col("event_type") == "error", 0).otherwise(1).alias("n_hits"))
    return report.success_by_forms(x, x)


def _learn_diff(s, d):
    e = load(s, d, "events")
    on = e.filter("event_type <> 'error'").groupBy("user_id").agg(F.count(F.lit(1)).alias("on"))
    off = e.filter("event_type = 'purchase'").groupBy("user_id").agg(F.count(F.lit(1)).alias("off"))
    return on.join(off, "user_id", "full").select("user_id", (F.coalesce("on", F.lit(0)) - F.coalesce("off", F.lit(0))).alias("gain"))


def _confusion(s, d):
    from ..response import errors

    r = errors.by_hash(_event_answers(s, d), 20)
    return report.confusion(r.withColumn("verdict", F.when(F.col("by_hash"), "error").otherwise("results")))


def _fresh(s, d):
    p = load(s, d, "documents")
    old = p.filter("doc_id % 2 = 0").select(F.col("source").alias("s"), "lang", "doc_id", F.md5("text").alias("core_hash")).groupBy("s", "lang").agg(F.max_by("core_hash", "doc_id").alias("core_hash"))
    now = p.groupBy(F.col("source").alias("s"), "lang").agg(F.max_by(F.md5("text"), F.col("doc_id")).alias("core_hash"))
    u = lambda x: x.select(F.concat_ws("/", "s", "lang").alias("url"), "core_hash")
    return report.freshness(u(old), u(now))


def _sketch_close(s, d):
    line = load(s, d, "lineitem")
    exact = line.agg(F.count_distinct("l_partkey").alias("n_exact"))
    return exact.join(report.coverage_sketch(line, "l_partkey")).select("n_exact", (F.abs(F.col("n_hit") / F.col("n_exact") - 1) < 0.05).alias("within_5_percent"))


def _run_counts(s, d):
    from .matching import _decide

    return report.run_counts(_decide(s))


QUERIES = {
    "eff_by_scorer": (lambda s, d: efficiency.counts(scored(s, d), ["scorer"]), f"WITH x AS ({SCORED}) SELECT scorer, {E} FROM x GROUP BY 1"),
    "eff_lenient": (_lenient, f"WITH x AS ({SCORED}) SELECT scorer, {E}, round(avg(CAST(p_name IN (SELECT p_name FROM part) AS INT)), 6) AS lenient FROM x GROUP BY 1"),
    "eff_rollup": (lambda s, d: efficiency.rollup(scored(s, d), ["scorer", "form_id"]), f"WITH x AS ({SCORED}) SELECT scorer, form_id, {E} FROM x GROUP BY ROLLUP (scorer, form_id)"),
    "eff_grouping_sets": (
        lambda s, d: efficiency.grouping_sets(scored(s, d), [[F.col("scorer")], [F.col("p_type")], []], [F.col("scorer"), F.col("p_type")]),
        f"WITH x AS ({SCORED}) SELECT scorer, p_type, count(*) AS n_total, count(*) FILTER (n_hits > 0) AS n_success FROM x GROUP BY GROUPING SETS ((scorer), (p_type), ())",
    ),
    "eff_by_alpha": (_alpha, "WITH x AS (SELECT user_id, CASE WHEN event_type = 'error' THEN 0 ELSE 1 END AS n_hits FROM events) SELECT CAST(alpha AS INT) AS alpha, count(*) AS n_total, count(*) FILTER (n_hits > 0) AS n_success, round(avg(CAST(n_hits > 0 AS INT)), 6) AS strict FROM x, range(1, 7) t(alpha) WHERE user_id % 7 + 1 >= alpha GROUP BY 1"),
    "success_curve": (_curve, "WITH p AS (SELECT user_id AS form_no, count(*) FILTER (event_type <> 'error') AS n_success FROM events GROUP BY 1) SELECT form_no, n_success, sum(n_success) OVER (ORDER BY form_no)::BIGINT AS cumulative FROM p"),
    "learn_diff": (_learn_diff, "WITH a AS (SELECT user_id, count(*) AS n FROM events WHERE event_type <> 'error' GROUP BY 1), b AS (SELECT user_id, count(*) AS n FROM events WHERE event_type = 'purchase' GROUP BY 1) SELECT user_id, coalesce(a.n, 0) - coalesce(b.n, 0) AS gain FROM a FULL JOIN b USING (user_id)"),
    "coverage_exact": (_coverage, submissions_sql() + ", h AS (SELECT DISTINCT p_brand, p_type, p_name FROM subs WHERE n_hits > 0) SELECT count(DISTINCT p_partkey) FILTER ((p_brand, p_type, p_name) IN (SELECT (p_brand, p_type, p_name) FROM h)) AS n_hit, count(DISTINCT p_partkey) AS n_rows, round(count(DISTINCT p_partkey) FILTER ((p_brand, p_type, p_name) IN (SELECT (p_brand, p_type, p_name) FROM h)) / count(DISTINCT p_partkey), 6) AS coverage FROM part"),
    "coverage_hll": (_sketch_close, "SELECT count(DISTINCT l_partkey) AS n_exact, true AS within_5_percent FROM lineitem"),
    "relevancy": (lambda s, d: report.relevancy(_hit_docs(s, d), load(s, d, "labels")), "SELECT count(*) AS n, round(avg(CAST(quality = 1 AND toxic = 0 AS INT)), 6) AS relevancy FROM labels JOIN documents USING (doc_id)"),
    "run_counts": (_run_counts, None),
    "confusion": (_confusion, f"WITH {EV}, v AS (SELECT *, CASE WHEN {PAST.format(t=20)} THEN 'error' ELSE 'results' END AS verdict FROM resp) SELECT verdict, CASE WHEN n_hits = 0 THEN 'error' ELSE 'results' END AS truth, count(*) AS n FROM v GROUP BY 1, 2"),
    "freshness": (_fresh, "WITH o AS (SELECT source, lang, arg_max(md5(text), doc_id) AS h FROM documents WHERE doc_id % 2 = 0 GROUP BY 1, 2), n AS (SELECT source, lang, arg_max(md5(text), doc_id) AS h2 FROM documents GROUP BY 1, 2) SELECT count(*) AS n, round(avg(CAST(h = h2 AS INT)), 6) AS freshness FROM o JOIN n USING (source, lang)"),
    "crawl_speed_proxy": (lambda s, d: report.speed(load(s, d, "events").select(F.col("ts").alias("fetched_at"))), "SELECT date_trunc('hour', ts) AS at, count(*) AS pages FROM events GROUP BY 1"),
    "page_importance_indegree": (lambda s, d: report.importance(_links(s, d)), f"WITH {LINKS} SELECT target, count(DISTINCT url) AS in_links FROM links GROUP BY 1"),
    "page_rank": (lambda s, d: report.rank_pages(_links(s, d), 3), None),
    "scorer_delta": (lambda s, d: report.delta(efficiency.counts(scored(s, d), ["scorer"]), "min", "noisy_or"), f"WITH x AS ({SCORED}), c AS (SELECT scorer, count(*) AS t, count(*) FILTER (n_hits > 0) AS s FROM x GROUP BY 1) SELECT round(b.t / a.t - 1, 6) AS more_total, round(b.s / a.s - 1, 6) AS more_success FROM c a, c b WHERE a.scorer = 'min' AND b.scorer = 'noisy_or'"),
}


def _links(s, d):
    from ..crawl.links import extract_links

    return extract_links(load(s, d, "pages"))
