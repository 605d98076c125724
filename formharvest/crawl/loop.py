"""The harvest: analyse forms, assign and submit plans, read the answers, learn, and go on with the next batch.

One epoch is a wave over a batch of forms with one snapshot of the catalog. Its steps repeat within the epoch: the best
plans not tried before are submitted, the answers' cores are read for a verdict, links of answers with results are
followed, and values that failed count less for the next plans. What forms teach, and what the sources know beside it, is
merged at the epoch's end. Only counts reach the driver between epochs; plans, submissions, visited pages and catalog
versions are written to shared storage.
"""

from __future__ import annotations

import time
from collections.abc import Sequence
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..assign import candidates, topk
from ..catalog import learn
from ..catalog.sources import ValueSource, ask_labels, ask_values
from ..catalog.store import Catalog
from ..catalog.weights import POLICIES
from ..config import HarvestConfig
from ..fixtures import answers as pages_of
from ..fixtures.templates import ALIASES, GRADED, TEMPLATES, summaries, value_counts
from ..html import forms as html_forms
from ..match.matcher import best_match
from ..response import analyze, core, feedback
from ..session import beside, stored
from ..text.porter import stem
from . import baseline, navigate, submit
from .filter import decide
from .frontier import init, within_sites

COLUMNS = {t: [c for c, _, _ in es] for t, (_, es) in TEMPLATES.items()}


@dataclass
class Harvest:
    """What a run leaves: element rows, decisions, submissions, the last catalog, pages reached and forms not processed.

    submissions: with epoch, wave, plan_hash, n_hits and, where answers are read, verdict and ok. details: (url, depth,
    epoch) of pages behind the answers.
    """

    elements: DataFrame
    decisions: DataFrame
    submissions: DataFrame
    catalog: Catalog
    details: DataFrame | None
    unprocessed: int
    seconds: float


@dataclass
class Opening:
    """The first epoch up to its submissions, for runs that have the forms, the catalog and these steps in common."""

    matches: DataFrame
    decisions: DataFrame
    candidates: DataFrame
    submissions: DataFrame | None = None


def label_norm(text: str) -> str:
    return " ".join(stem(w) for w in text.lower().split())


def first_catalog(spark: SparkSession, sf_dir: str, cfg: HarvestConfig, sets: list[str] | None = None, noise: bool = True) -> Catalog:
    """Wrapped sources graded by policy, with wrong values at low grades, and explicit entries at grade 1."""
    sets = sets if sets is not None else list(GRADED)
    graded = stored(POLICIES[cfg.grade_policy](value_counts(spark, sf_dir).filter(F.col("set_id").isin(sets or [""]))), "graded")
    values = graded.select("set_id", "value_norm", F.col("value_norm").alias("value_shown"), "weight", F.lit("wrapped").alias("origin"), F.lit(0).alias("epoch"))
    if noise:  # each set also holds values of the next one at up to 0.7: less likely, and never right
        ring = {s: sets[(k + 1) % len(sets)] for k, s in enumerate(sets)} if len(sets) > 1 else {}
        if ring:
            to = F.create_map(*[F.lit(x) for p in ((b, a) for a, b in ring.items()) for x in p])
            wrong = values.select(to[F.col("set_id")].alias("set_id"), "value_norm", "value_shown", (F.col("weight") * 0.7).alias("weight"), F.lit("noise").alias("origin"), "epoch")
            values = values.unionByName(wrong.join(values.select("set_id", "value_norm"), ["set_id", "value_norm"], "left_anti"))
    rows = [(label_norm(GRADED[s][1]), GRADED[s][1], s, "wrapped") for s in sets] + [(label_norm(a), a, s, "alias") for a, s in ALIASES.items() if s in sets]
    rows += [(label_norm(k), k, label_norm(k), "explicit") for k, _ in cfg.explicit_entries]
    from ..catalog.store import LABEL_SCHEMA, VALUE_SCHEMA

    labels = spark.createDataFrame(rows, LABEL_SCHEMA)
    own = [(label_norm(k), v.lower(), v, 1.0, "explicit", 0) for k, vs in cfg.explicit_entries for v in vs]
    if own:
        values = values.unionByName(spark.createDataFrame(own, VALUE_SCHEMA))
    return Catalog(stored(labels, "catalog-label"), stored(values.select(*[c.split()[0] for c in VALUE_SCHEMA.split(", ")]), "catalog-value"))


def analyse(forms_html: DataFrame, cfg: HarvestConfig) -> DataFrame:
    """Element rows of all forms with the form's number, written once: later epochs never read HTML again."""
    forms = html_forms.extract_forms(forms_html, cfg.max_label_words, cfg.seed)
    e = html_forms.element_rows(forms)
    return stored(e.withColumn("form_no", F.split("form_id", ":")[0].cast("int")), "elements")


def discover(pages: DataFrame, seeds: DataFrame, cfg: HarvestConfig = HarvestConfig()) -> DataFrame:
    """(url, level, has_form) of the pages that links reach from the seeds within the target sites: where forms come from."""
    if cfg.sites:
        hosts = pages.sparkSession.createDataFrame([(h,) for h in cfg.sites], "host string")
        seeds = within_sites(init(seeds), hosts).select("url")
        inside = within_sites(init(pages), hosts).select("url")
    found = baseline.link_only(pages, seeds)
    if cfg.sites:
        found = found.join(inside, "url", "left_semi")
    held = pages.select(baseline.canonical(F.col("url")).alias("url"), F.col("html").rlike("(?i)<form[ >]").alias("f")).groupBy("url").agg(F.bool_or("f").alias("has_form"))
    return found.join(held, "url").select("url", "level", "has_form")


def answer_url(template, key) -> Column:
    return F.concat(F.lit("/answer/"), template, F.lit("/"), F.md5(key))


def _details(hidden: dict[str, DataFrame], columns: dict[str, list[str]], asked: DataFrame) -> DataFrame:
    """(url, target): the records behind the answers that list them, for answers asked(template, key)."""
    found = submit.records(hidden, columns).join(asked, ["template", "key"], "left_semi")
    return found.select(answer_url(F.col("template"), F.col("key")).alias("url"), "target")


def read_answers(done: DataFrame, cfg: HarvestConfig) -> DataFrame:
    """Submissions with verdict and ok, from the cores of their answer pages."""
    a = pages_of.render(done.select("form_id", "form_no", "seq", "n_hits"))
    frames = a.filter("frame_url is not null").select(F.col("frame_url").alias("url"), "frame_html")
    cores = core.extract(a.drop("frame_html", "frame_url"), frames).select("form_id", "seq", "html", "core_text", "core_hash")
    judged = analyze.verdict(stored(cores, "cores"), cfg).select("form_id", "seq", "verdict")
    return done.join(judged, ["form_id", "seq"]).withColumn("ok", F.col("verdict") == "results")


def _matches(labels: DataFrame, catalog: Catalog, cfg: HarvestConfig) -> DataFrame:
    return stored(best_match(labels, catalog.labels, cfg.match_threshold, cfg.block_model, cfg.block_norm, cfg.match_k, cfg.move_cost), "matches")


def _decided(mine: DataFrame, matches: DataFrame, cfg: HarvestConfig) -> tuple[DataFrame, DataFrame]:
    """The decision on each form, and the elements of the forms to be submitted."""
    decided = stored(decide(mine, matches, cfg.min_elements), "decided")
    return decided, mine.join(decided.filter("decision = 'submit'").select("form_id"), "form_id", "left_semi")


def _candidates(good: DataFrame, matches: DataFrame, values: DataFrame, cfg: HarvestConfig) -> DataFrame:
    cands = candidates.build(good, matches, values, cfg.exclude_finite_from_score)
    return stored(topk.cap_values(cands, 2 * cfg.max_submissions), "candidates")  # next_untried asks for no more plans


def _within(dbs: DataFrame, elements: DataFrame, cfg: HarvestConfig) -> tuple[DataFrame, DataFrame]:
    """Both of the target sites only."""
    if not cfg.sites:
        return dbs, elements
    dbs = dbs.filter(F.col("host").isin(*cfg.sites))
    return dbs, elements.join(dbs.select("form_id"), "form_id", "left_semi")


def _used(dbs: DataFrame) -> dict[str, list[str]]:
    used = [r[0] for r in dbs.select("template").distinct().collect()]  # bounded by the templates
    return {t: c for t, c in COLUMNS.items() if t in used}


def _numbered(done: DataFrame, cfg: HarvestConfig, epoch: int = 0, wave: int = 0) -> DataFrame:
    return done.withColumns({"epoch": F.lit(epoch), "wave": F.lit(wave), "seq": (F.col("form_no").cast("long") * cfg.waves + wave) * 1_000_000 + F.col("order_no")})


def _by_hits(done: DataFrame) -> DataFrame:
    return done.withColumns({"verdict": F.when(F.col("n_hits") > 0, "results").otherwise("error"), "ok": F.col("n_hits") > 0})


def opened(elements: DataFrame, form_db: DataFrame, catalog: Catalog, cfg: HarvestConfig, hidden: dict[str, DataFrame], scorers: Sequence[str]) -> dict[str, Opening]:
    """The first epoch of runs by each scorer: one wave, known hits instead of answers, no links followed."""
    if cfg.waves != 1 or cfg.analyse or cfg.nav_depth:
        raise ValueError("runs have only a first epoch of one wave in common, without answers and links")
    dbs, elements = _within(form_db, elements, cfg)
    last = elements.agg(F.max("form_no")).first()[0] or 0
    mine = elements.filter(F.col("form_no") < -(-(last + 1) // cfg.max_epochs))
    matches = _matches(mine.filter("label_norm is not null"), catalog, cfg)
    decided, good = _decided(mine, matches, cfg)
    cands = _candidates(good, matches, catalog.values, cfg)
    each = beside(lambda s: stored(topk.next_untried(cands, None, s, cfg.max_submissions, cfg.min_score).withColumn("scorer", F.lit(s)), "plans"), scorers)
    done = submit.execute(reduce(DataFrame.unionByName, each), dbs, hidden, _used(dbs))
    done = stored(_numbered(done, cfg), "submissions")
    return {s: Opening(matches, decided, cands, _by_hits(done.filter(F.col("scorer") == s).drop("scorer"))) for s in scorers}


def run(
    spark: SparkSession,
    sf_dir: str,
    fixture: dict[str, DataFrame],
    cfg: HarvestConfig = HarvestConfig(),
    catalog: Catalog | None = None,
    elements: DataFrame | None = None,
    sources: Sequence[ValueSource] = (),
    hidden: dict[str, DataFrame] | None = None,
    opening: Opening | None = None,
    keep_catalog: bool = True,
) -> Harvest:
    """Epochs over batches of forms; sources are asked for labels without a set and for more of what was learned.

    hidden: the databases' summaries, for workloads of several runs; they are read again in each wave. opening: the first
    epoch where it is at hand. keep_catalog: whether what the last epoch teaches is merged too, which no form of the run meets.
    """
    began = time.time()
    elements = elements if elements is not None else analyse(fixture["forms_html"], cfg)
    catalog = catalog or first_catalog(spark, sf_dir, cfg)
    dbs, hidden = stored(fixture["form_db"], "form-db"), hidden or summaries(spark, sf_dir)
    dbs, elements = _within(dbs, elements, cfg)
    columns = _used(dbs)
    last = elements.agg(F.max("form_no")).first()[0] or 0
    step = -(-(last + 1) // cfg.max_epochs)
    decisions = submissions = visited = None
    epoch = 0
    while epoch < cfg.max_epochs and (cfg.deadline_s is None or time.time() - began <= cfg.deadline_s):
        mine = elements.filter((F.col("form_no") >= epoch * step) & (F.col("form_no") < (epoch + 1) * step))
        named = mine.filter("label_norm is not null")
        begun = opening if epoch == 0 else None
        if begun:
            matches, decided, submissions = begun.matches, begun.decisions, begun.submissions
        else:
            matches = _matches(named, catalog, cfg)
            if sources and (more := ask_labels(sources, matches.filter("set_id is null").select("label_norm"))):
                catalog = catalog.commit(*more)
                matches = _matches(named, catalog, cfg)
            decided, good = _decided(mine, matches, cfg)
        blamed = tried = None  # a form belongs to one epoch, so what others submitted doesn't matter
        for wave in range(0 if begun else cfg.waves):
            values = catalog.values if blamed is None else feedback.decayed(catalog.values, blamed)
            cands = _candidates(good, matches, values, cfg)
            cap = -(-cfg.max_submissions * (wave + 1) // cfg.waves)
            plans = stored(topk.next_untried(cands, tried, cfg.scorer, cap, cfg.min_score), "plans")
            done = stored(_numbered(submit.execute(plans, dbs, hidden, columns), cfg, epoch, wave), "submissions")
            done = stored(read_answers(done, cfg), "answered") if cfg.analyse else _by_hits(done)
            submissions = done if submissions is None else submissions.unionByName(done)
            now = done.select("form_id", "plan_hash")
            tried = now if tried is None else tried.unionByName(now)
            if cfg.nav_depth > 0 and columns:
                asked = done.filter("ok").select("template", submit.plan_key(F.transform("picks", lambda p: p["value"])).alias("key")).distinct()
                pages = asked.select(answer_url(F.col("template"), F.col("key")).alias("url"))
                found = navigate.follow(pages, _details(hidden, columns, asked), visited.select("url") if visited is not None else pages.limit(0), cfg.nav_depth)
                found = stored(found.withColumn("epoch", F.lit(epoch)), "details")
                visited = found if visited is None else visited.unionByName(found)
            if cfg.feedback and wave + 1 < cfg.waves:
                now = feedback.blame(done)
                blamed = stored(now.filter("suspect"), "blamed")
        decisions = decided if decisions is None else decisions.unionByName(decided)
        if cfg.learn and (keep_catalog or epoch + 1 < cfg.max_epochs):
            labels, values = learn.deltas(mine, matches, catalog.values, None if cfg.include_ignored else decided)
            if sources and cfg.expand_learned and (more := ask_values(sources, values)) is not None:
                values = stored(values, "learned").unionByName(more)
            catalog = catalog.commit(labels, values)
        epoch += 1
    left = elements.filter(F.col("form_no") >= epoch * step).select("form_id").distinct().count()
    return Harvest(elements, decisions, submissions, catalog, visited, left, time.time() - began)
