"""Fill plans: counting, scoring, ranking, pruning."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..assign import rank, topk
from ..session import load
from . import fixture_sql as fx

HASH = "md5('0=' || v0 || '&1=' || v1 || '&2=' || v2)"


def _all(s, d, scorer="min"):
    return topk.fold(fx.cands(s, d), 3, scorer, None)


def _top(scorer, method="fold", tie="position", seed=0):
    def run(s, d):
        p = topk.best(fx.cands(s, d), scorer, 100, 0.0, [3], method, tie, seed)
        return p.select("form_id", F.col("order_no").cast("long").alias("order_no"), F.round("score", 6).alias("score"), *[F.element_at("picks", k + 1)["value"].alias(f"v{k}") for k in range(3)])

    return run


def _top_sql(scorer):
    return fx.top_sql(scorer) + "SELECT form_id, order_no, round(s2, 6) AS score, v0, v1, v2 FROM top"


def _accepted(s, d):
    out = None
    for sc in rank.SCORERS:
        x = topk.fold(fx.cands(s, d), 3, sc, None).filter("s2 >= 0.6").groupBy("form_id").agg(F.count(F.lit(1)).alias("n")).withColumn("scorer", F.lit(sc))
        out = x if out is None else out.unionByName(x)
    return out.select("scorer", "form_id", "n")


def _accepted_sql():
    parts = [f"SELECT '{sc}' AS scorer, form_id, count(*) AS n FROM ({fx.plans_sql(sc)} SELECT * FROM plans WHERE s2 >= 0.6) GROUP BY 2" for sc in rank.SCORERS]
    return " UNION ALL ".join(parts)


def _three(s, d):
    p = _all(s, d)
    w = F.array("w0", "w1", "w2")
    return p.select("form_id", "v0", "v1", "v2", *[F.round(rank.score_arrays(sc, w), 6).alias(sc) for sc in rank.SCORERS])


THREE = "SELECT form_id, v0, v1, v2, round(least(w0, w1, w2), 6) AS min, round((w0 + w1 + w2) / 3, 6) AS mean, round(1 - (1 - w0) * (1 - w1) * (1 - w2), 6) AS noisy_or FROM plans"


def _long(scorer):
    def run(s, d):
        p = _all(s, d).select("form_id", "v0", "v1", "v2", F.explode(F.array("w0", "w1", "w2")).alias("weight"))
        return p.groupBy("form_id", "v0", "v1", "v2").agg(F.round(rank.score_rows(scorer), 6).alias("score"))

    return run


def _untried(s, d):
    top = topk.best(fx.cands(s, d), "mean", 100, 0.0, [3], "fold")
    done = top.filter("order_no % 2 = 0").withColumn("plan_hash", topk.plan_hash(F.col("picks")))
    return topk.untried(top, done).select("form_id", "plan_hash", F.round("score", 6).alias("score"))


def _degenerate(s, d):
    w = F.array("w0", "w1", "w2")
    p = _all(s, d)
    return p.groupBy("form_id").agg(*[F.round(F.avg((F.round(rank.score_arrays(sc, w), 9) >= 1).cast("int")), 6).alias(f"ties_{sc}") for sc in rank.SCORERS])


QUERIES = {
    "plan_count": (
        lambda s, d: topk.plan_count(fx.cands(s, d)).select("form_id", F.col("plans").cast("long").alias("plans"), F.round("log_plans", 6).alias("log_plans")),
        f"WITH {fx.COUNTED}, {fx.GRADED}, {fx.CANDS}, n AS (SELECT form_id, idx, count(*) AS n FROM cands GROUP BY 1, 2) SELECT form_id, CAST(product(n) AS BIGINT) AS plans, round(sum(ln(n)), 6) AS log_plans FROM n GROUP BY 1",
    ),
    "plans_all": (lambda s, d: _all(s, d).select("form_id", "v0", "v1", "v2"), fx.plans_sql("min") + "SELECT form_id, v0, v1, v2 FROM plans"),
    "value_cap": (lambda s, d: topk.cap_values(fx.cands(s, d), 10).groupBy("form_id", "idx").agg(F.count(F.lit(1)).alias("n"), F.round(F.min("weight"), 6).alias("least")), f"WITH {fx.COUNTED}, {fx.GRADED}, {fx.CANDS} SELECT form_id, idx, count(*) AS n, round(min(weight), 6) AS least FROM cands WHERE pos <= 10 GROUP BY 1, 2"),
    "score_min": (_long("min"), fx.plans_sql("min") + "SELECT form_id, v0, v1, v2, round(least(w0, w1, w2), 6) AS score FROM plans"),
    "score_mean": (_long("mean"), fx.plans_sql("mean") + "SELECT form_id, v0, v1, v2, round((w0 + w1 + w2) / 3, 6) AS score FROM plans"),
    "score_noisy_or": (_long("noisy_or"), fx.plans_sql("noisy_or") + "SELECT form_id, v0, v1, v2, round(1 - (1 - w0) * (1 - w1) * (1 - w2), 6) AS score FROM plans"),
    "score_arrays": (_three, fx.plans_sql("min") + THREE),
    "topk_plans_seeded": (_top("mean", "heap", "seeded", 7), _top_sql("mean").replace("ORDER BY weight DESC, value)", "ORDER BY weight DESC, md5('7|' || form_id || '|' || idx || '|' || value), value)")),
    "topk_plans_min": (_top("min"), _top_sql("min")),
    "topk_plans_mean": (_top("mean"), _top_sql("mean")),
    "topk_plans_noisy_or": (_top("noisy_or"), _top_sql("noisy_or")),
    "topk_heap_min": (_top("min", "heap"), _top_sql("min")),
    "topk_heap_mean": (_top("mean", "heap"), _top_sql("mean")),
    "topk_heap_noisy_or": (_top("noisy_or", "heap"), _top_sql("noisy_or")),
    "topk_exhaustive": (_top("mean", "exhaustive"), _top_sql("mean")),
    "accepted_plans": (_accepted, _accepted_sql()),
    "untried_plans": (_untried, fx.top_sql("mean") + f"SELECT form_id, {HASH} AS plan_hash, round(s2, 6) AS score FROM top WHERE order_no % 2 <> 0"),
    "score_nesting": (
        lambda s, d: _three(s, d).groupBy("form_id").agg(F.bool_and((F.col("min") <= F.col("mean") + 1e-6) & (F.col("mean") <= F.col("noisy_or") + 1e-6)).alias("nested"), F.count(F.lit(1)).alias("n")),
        fx.plans_sql("min") + f", t AS ({THREE}) SELECT form_id, bool_and(min <= mean + 1e-6 AND mean <= noisy_or + 1e-6) AS nested, count(*) AS n FROM t GROUP BY 1",
    ),
    "score_degenerate": (
        _degenerate,
        fx.plans_sql("min") + "SELECT form_id, round(avg(CAST(round(least(w0, w1, w2), 9) >= 1 AS INT)), 6) AS ties_min, round(avg(CAST(round((w0 + w1 + w2) / 3, 9) >= 1 AS INT)), 6) AS ties_mean, round(avg(CAST(round(1 - (1 - w0) * (1 - w1) * (1 - w2), 9) >= 1 AS INT)), 6) AS ties_noisy_or FROM plans GROUP BY 1",
    ),
    "threshold_pushdown": (
        lambda s, d: topk.fold(topk.push_threshold(fx.cands(s, d), "min", 0.6), 3, "min", None).groupBy("form_id").agg(F.count(F.lit(1)).alias("n")),
        fx.plans_sql("min") + "SELECT form_id, count(*) AS n FROM plans WHERE least(w0, w1, w2) >= 0.6 GROUP BY 1",
    ),
}
