"""Measures of runs: coverage, relevancy, form sets, run counts, curves, answer analysis, comparisons, crawl classics."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


#: Forms whose successes are added up in one task.
RUN = 100_000


def coverage(hit_rows: DataFrame, all_rows: DataFrame, key: str) -> DataFrame:
    """Share of a database's rows that some answer held."""
    n = all_rows.agg(F.count_distinct(key).alias("n_rows"))
    return hit_rows.agg(F.count_distinct(key).alias("n_hit")).join(n).select("n_hit", "n_rows", F.round(F.col("n_hit") / F.col("n_rows"), 6).alias("coverage"))


def coverage_sketch(hit_rows: DataFrame, key: str) -> DataFrame:
    """Rows hit, from a sketch of fixed size that merges across runs."""
    return hit_rows.agg(F.hll_sketch_estimate(F.hll_sketch_agg(key)).alias("n_hit"))


def relevancy(hit_docs: DataFrame, labels: DataFrame) -> DataFrame:
    """Share of retrieved documents of good quality and not toxic, over the labelled ones."""
    return hit_docs.select("doc_id").distinct().join(labels, "doc_id").agg(F.count(F.lit(1)).alias("n"), F.round(F.avg(((F.col("quality") == 1) & (F.col("toxic") == 0)).cast("int")), 6).alias("relevancy"))


def form_stats(truth: DataFrame, form_db: DataFrame) -> DataFrame:
    per = truth.groupBy("form_id").agg(F.count(F.lit(1)).alias("k"), F.count_if(F.col("domain_kind") == "finite").alias("f")).join(form_db.select("form_id", "host"), "form_id")
    return per.agg(F.count(F.lit(1)).alias("forms"), F.count_distinct("host").alias("sites"), F.sum("k").alias("elements"), F.sum("f").alias("finite"), F.round(F.avg("k"), 6).alias("mean"), F.min("k").alias("min"), F.max("k").alias("max"))


def run_counts(decisions: DataFrame) -> DataFrame:
    return decisions.agg(F.count(F.lit(1)).alias("processed"), F.count_if(F.col("decision") == "submit").alias("submitted"), F.count_if(F.col("reason") == "too small").alias("too_small"), F.count_if(F.col("reason") == "unmatched").alias("unmatched"))


def success_by_forms(subs: DataFrame, forms: DataFrame) -> DataFrame:
    """(form_no, n_success, cumulative) over all forms in order: sums within runs of forms, then over the runs."""
    per = forms.select("form_no").distinct().join(subs.groupBy("form_no").agg(F.count_if(F.col("n_hits") > 0).alias("s")), "form_no", "left").select("form_no", F.coalesce("s", F.lit(0)).alias("n_success"))
    per = per.withColumn("run", F.floor(F.col("form_no") / RUN))
    runs = per.groupBy("run").agg(F.sum("n_success").alias("s"))
    runs = runs.withColumn("ahead", F.sum("s").over(Window.orderBy("run")) - F.col("s")).drop("s")  # one row a run
    inner = Window.partitionBy("run").orderBy("form_no").rowsBetween(Window.unboundedPreceding, 0)
    return per.withColumn("cumulative", F.sum("n_success").over(inner)).join(runs, "run").select("form_no", "n_success", (F.col("ahead") + F.col("cumulative")).alias("cumulative"))


def by_alpha(subs: DataFrame, sizes: DataFrame, alphas=(1, 2, 3, 4, 5, 6)) -> DataFrame:
    """One pass for all values: every submission counts for each alpha up to its form's size."""
    s = subs.join(sizes.select("form_id", "n_elements"), "form_id").withColumn("alpha", F.explode(F.array(*[F.lit(a) for a in alphas]))).filter("n_elements >= alpha")
    return s.groupBy("alpha").agg(F.count(F.lit(1)).alias("n_total"), F.count_if(F.col("n_hits") > 0).alias("n_success"), F.round(F.avg((F.col("n_hits") > 0).cast("int")), 6).alias("strict"))


def confusion(answers: DataFrame) -> DataFrame:
    """Verdict against whether there was a hit."""
    truth = F.when(F.col("n_hits") == 0, "error").otherwise("results")
    return answers.groupBy("verdict", truth.alias("truth")).agg(F.count(F.lit(1)).alias("n"))


def delta(counts: DataFrame, a: str, b: str, key: str = "scorer") -> DataFrame:
    """Relative change of submissions and successes from run a to run b."""
    x = counts.filter(F.col(key) == a).select(F.col("n_total").alias("ta"), F.col("n_success").alias("sa"))
    y = counts.filter(F.col(key) == b).select(F.col("n_total").alias("tb"), F.col("n_success").alias("sb"))
    return x.join(y).select(F.round(F.col("tb") / F.col("ta") - 1, 6).alias("more_total"), F.round(F.col("sb") / F.col("sa") - 1, 6).alias("more_success"))


def freshness(cached: DataFrame, current: DataFrame) -> DataFrame:
    """Share of cached addresses whose content is still the same."""
    c = current.select("url", F.col("core_hash").alias("now"))
    return cached.join(c, "url").agg(F.count(F.lit(1)).alias("n"), F.round(F.avg((F.col("core_hash") == F.col("now")).cast("int")), 6).alias("freshness"))


def importance(links: DataFrame) -> DataFrame:
    """In-links of each target, by distinct source."""
    return links.groupBy("target").agg(F.count_distinct("url").alias("in_links"))


def rank_pages(links: DataFrame, rounds: int = 5, damping: float = 0.85) -> DataFrame:
    """Iterated rank over the link graph, each round written to shared storage."""
    from ..session import stored

    e = stored(links.select(F.col("url").alias("src"), F.col("target").alias("dst")).distinct(), "edges")
    out = e.groupBy("src").agg(F.count(F.lit(1)).alias("n"))
    r = e.select(F.col("src").alias("url")).union(e.select("dst")).distinct().withColumn("rank", F.lit(1.0))
    for _ in range(rounds):
        flow = e.join(out, "src").join(r, F.col("src") == F.col("url")).groupBy(F.col("dst").alias("d")).agg(F.sum(F.col("rank") / F.col("n")).alias("f"))
        r = stored(r.join(flow, F.col("url") == F.col("d"), "left").select("url", (1 - damping + damping * F.coalesce("f", F.lit(0.0))).alias("rank")), "rank")
    return r


def speed(fetches: DataFrame, unit: str = "hour") -> DataFrame:
    """Pages fetched per unit of time."""
    return fetches.groupBy(F.date_trunc(unit, "fetched_at").alias("at")).agg(F.count(F.lit(1)).alias("pages"))
