"""The best plans of each form without the product of its candidates.

The elements of a form are folded one after another; after each step only the S best prefixes of a form stay. All
scores are monotone in a prefix statistic, so the result has exactly the scores of the exhaustive ranking; ties are
broken by the statistics of the shorter prefixes, then by positions, an order for which pruning is exact too.
"""

from __future__ import annotations

import heapq

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import rank

DIGITS = 9


def plan_count(cands: DataFrame) -> DataFrame:
    """Plans of each form, as a product in double precision and its logarithm (12 elements overflow a long)."""
    per = cands.groupBy("form_id", "idx").agg(F.count(F.lit(1)).alias("n"))
    return per.groupBy("form_id").agg(F.round(F.product("n")).alias("plans"), F.sum(F.log("n")).alias("log_plans"))


def cap_values(cands: DataFrame, most: int) -> DataFrame:
    """The best `most` values of each element: more can't be needed for the `most` best plans."""
    return cands.filter(F.col("pos") <= most)


def seeded(cands: DataFrame, seed: int = 0) -> DataFrame:
    """Positions drawn anew among equal grades of an element, by a digest of the seed and the value: reruns agree."""
    draw = F.md5(F.concat_ws("|", F.lit(str(seed)), "form_id", F.col("idx").cast("string"), "value"))
    return cands.withColumn("pos", F.row_number().over(Window.partitionBy("form_id", "idx").orderBy(F.desc("weight"), draw, "value")))


def push_threshold(cands: DataFrame, scorer: str, min_score: float) -> DataFrame:
    """Drops values that can't be in an accepted plan: for the minimum every grade must reach the threshold itself."""
    return cands.filter(F.col("weight") >= min_score) if scorer == "min" else cands


def _rank_key(k: int) -> list:
    return [F.desc(f"s{j}") for j in range(k, -1, -1)] + [F.asc(f"p{j}") for j in range(k + 1)]


def fold(cands: DataFrame, n_elements: int, scorer: str = "min", most: int | None = 100, partition: str = "form_id") -> DataFrame:
    """Plans of the forms with `n_elements` elements: columns form_id, v0.., w0.., p0.., s0.. (s: prefix statistics).

    n joins on form_id with a window limit after each (Catalyst turns it into a group limit); with most=None exhaustive.
    """
    c = cands.select(partition, "idx", "value", "weight", "pos")
    size = c.groupBy(partition).agg(F.count_distinct("idx").alias("n")).filter(F.col("n") == n_elements).select(partition)
    c = c.join(size, partition, "left_semi")
    place = Window.partitionBy(partition).orderBy("idx")
    c = c.withColumn("k", F.dense_rank().over(place) - 1)
    out = None
    for k in range(n_elements):
        step = c.filter(F.col("k") == k).select(partition, F.col("value").alias(f"v{k}"), F.col("weight").alias(f"w{k}"), F.col("pos").alias(f"p{k}"), F.col("idx").alias(f"i{k}"))
        if out is None:
            out = step.withColumn("s0", F.round(rank.start(scorer, F.col("w0")), DIGITS))
        else:
            out = out.join(step, partition).withColumn(f"s{k}", F.round(rank.extend(scorer, F.col(f"s{k - 1}"), F.col(f"w{k}"), k), DIGITS))
        if most is not None:
            w = Window.partitionBy(partition).orderBy(*_rank_key(k))
            out = out.withColumn("r", F.row_number().over(w)).filter(F.col("r") <= most).drop("r")
    return out


PICKS = "array<struct<idx:int,value:string,weight:double,pos:int>>"


def _form_fold(pdf: pd.DataFrame, scorer: str, most: int, key: str) -> pd.DataFrame:
    """The same fold for one form in memory: at most `most` prefixes times `most` values at any time."""
    n_scored = 0
    prefixes: list = [(((), ()), ())]  # ((statistics from the last to the first, positions), rows)
    pdf = pdf.sort_values(["idx", "pos"])
    for k, (_, rows) in enumerate(pdf.groupby("idx", sort=True)):
        values = list(zip(rows["pos"].tolist(), rows["weight"].tolist(), rows.index.tolist()))
        counts = bool(rows["scored"].iloc[0]) if "scored" in rows else True
        grown = []
        for i, ((stats, at), chosen) in enumerate(prefixes, 1):
            for pos, w, row in values[: most // i]:  # prefixes and values are in order, so i times j - 1 others come before
                if not counts:  # the element takes part in the plan, its grade not in the score
                    s = -stats[0] if stats else 1.0
                elif n_scored == 0:
                    s = w
                elif scorer == "min":
                    s = min(-stats[0], w)
                elif scorer == "mean":
                    s = (-stats[0] * n_scored + w) / (n_scored + 1)
                else:
                    s = 1 - (1 + stats[0]) * (1 - w)
                grown.append((((-round(s, DIGITS), *stats), (*at, pos)), (*chosen, row)))
        prefixes = heapq.nsmallest(most, grown)
        n_scored += counts
    out = []
    for n, ((stats, _), chosen) in enumerate(prefixes, 1):
        picks = [{"idx": int(pdf.at[r, "idx"]), "value": pdf.at[r, "value"], "weight": float(pdf.at[r, "weight"]), "pos": int(pdf.at[r, "pos"])} for r in chosen]
        out.append((pdf[key].iloc[0], n, -stats[0], picks))
    return pd.DataFrame(out, columns=[key, "order_no", "score", "picks"])


def best(cands: DataFrame, scorer: str = "min", most: int = 100, min_score: float = 0.6, sizes: list[int] | None = None, method: str = "heap", tie: str = "position", seed: int = 0) -> DataFrame:
    """(form_id, order_no, score, picks): at most `most` plans of each form with score >= min_score.

    picks is an array of (idx, value, weight, pos). method 'heap': one shuffle on the form, then the fold in memory, of
    groups that the cap bounds by elements times `most` rows (the one that heeds `scored`); 'fold': joins and window limits for each number of elements
    (at most a dozen); 'exhaustive': the whole product, for small forms and for checks. tie 'seeded' draws the order of
    values of one grade by the seed instead of taking the positions given; scores don't change.
    """
    if tie not in ("position", "seeded"):
        raise ValueError(f"unknown tie order {tie!r}")
    if tie == "seeded":
        cands = seeded(cands, seed)
    c = cands if method == "exhaustive" else cap_values(cands, most)
    if method == "heap":
        full = cands.select("form_id", "idx").distinct().groupBy("form_id").agg(F.count(F.lit(1)).alias("n_all"))
        if "scored" not in c.columns or not c.filter("not scored").head(1):
            c = push_threshold(c, scorer, min_score)
        left = c.select("form_id", "idx").distinct().groupBy("form_id").agg(F.count(F.lit(1)).alias("n_left"))
        c = c.join(full.join(left, "form_id").filter("n_all = n_left").select("form_id"), "form_id", "left_semi")  # an element without values leaves no plan
        use = ["form_id", "idx", "value", "weight", "pos", *(["scored"] if "scored" in c.columns else [])]
        out = c.select(*use).groupBy("form_id").applyInPandas(lambda pdf: _form_fold(pdf, scorer, most, "form_id"), f"form_id string, order_no int, score double, picks {PICKS}")
        return out.filter(F.col("score") >= min_score)
    if sizes is None:
        counts = cands.groupBy("form_id").agg(F.count_distinct("idx").alias("n")).select("n").distinct()
        sizes = sorted(r[0] for r in counts.collect())  # bounded by the largest form
    parts = []
    for n in sizes:
        p = fold(c, n, scorer, None if method == "exhaustive" else most)
        w = Window.partitionBy("form_id").orderBy(*_rank_key(n - 1))
        picks = F.array(*[F.struct(F.col(f"i{k}").alias("idx"), F.col(f"v{k}").alias("value"), F.col(f"w{k}").alias("weight"), F.col(f"p{k}").alias("pos")) for k in range(n)])
        p = p.withColumn("order_no", F.row_number().over(w)).filter(F.col("order_no") <= most)
        parts.append(p.select("form_id", "order_no", F.col(f"s{n - 1}").alias("score"), picks.alias("picks")))
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out.filter(F.col("score") >= min_score)


def plan_hash(picks):
    """Digest of a plan's values in element order."""
    return F.md5(F.array_join(F.transform(picks, lambda p: F.concat_ws("=", p["idx"].cast("string"), p["value"])), "&"))


def next_untried(cands: DataFrame, tried: DataFrame | None, scorer: str, most: int, min_score: float) -> DataFrame:
    """The best plans of each form, at most `most` in all its life, without those that tried(form_id, plan_hash) holds.

    Of the best `most` plans at most as many as were tried are among them, so asking for `most` more than that is enough:
    the list is asked for at twice the cap and cut to what is left of it.
    """
    plans = best(cands, scorer, most if tried is None else 2 * most, min_score).withColumn("plan_hash", plan_hash(F.col("picks")))
    if tried is None:
        return plans
    used = tried.groupBy("form_id").agg(F.count(F.lit(1)).alias("used"))
    new = plans.join(tried.select("form_id", "plan_hash"), ["form_id", "plan_hash"], "left_anti")
    turn = Window.partitionBy("form_id").orderBy("order_no")
    new = new.withColumn("turn", F.row_number().over(turn)).join(used, "form_id", "left")
    return new.filter(F.col("turn") <= most - F.coalesce("used", F.lit(0))).drop("turn", "used")


def untried(plans: DataFrame, submitted: DataFrame) -> DataFrame:
    """Plans that no earlier submission of the form used."""
    return plans.withColumn("plan_hash", plan_hash(F.col("picks"))).join(submitted.select("form_id", "plan_hash"), ["form_id", "plan_hash"], "left_anti")
