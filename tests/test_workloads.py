"""The workloads' relations on the smallest tables."""

from dataclasses import replace

import pytest
from pyspark.sql import functions as F

from formharvest.config import HarvestConfig
from formharvest.crawl import baseline, submit
from formharvest.fixtures import templates
from formharvest.match import matcher
from formharvest.queries import registry
from formharvest.workloads import suite


def test_extraction(spark, sf):
    rows = {(r.method, r.style): r for r in suite.w1(spark, sf).collect()}
    layout, markup, dom = (rows[m, "all"] for m in ("layout", "markup", "dom"))
    assert layout.label_acc_named > 0.9 and layout.label_acc_named > markup.label_acc_named > dom.label_acc_named
    assert layout.value_acc >= layout.label_acc_named
    s = suite.w1_stats(spark, sf).first()
    assert (s.forms, s.elements, s.finite, s.min, s.max) == (70, 315, 140, 1, 12)


def test_scorers(spark, sf):
    r = {x.scorer: x for x in suite.w2(spark, sf).collect()}
    assert r["min"].n_total <= r["mean"].n_total <= r["noisy_or"].n_total
    assert r["noisy_or"].strict <= min(r["min"].strict, r["mean"].strict)
    assert r["noisy_or"].tie_share == 1.0


def test_directory_and_transfer(spark, sf):
    got = {}
    for x in suite.w7(spark, sf).collect():
        got.setdefault(x.set_id, set()).add(x.value_norm)
    assert len(got["asian"]) == 5 and len(got["names"]) == 50 and got["status"] >= {"f", "o"}
    assert suite.w8(spark, sf).first().equal


def test_answer_analysis(spark, sf):
    n = {}
    for r in suite.w6(spark, sf).collect():
        n.setdefault(r.method, {})[r.verdict, r.truth] = r.n
    false = lambda m: n[m].get(("error", "results"), 0)
    missed = lambda m: n[m].get(("results", "error"), 0)
    assert false("phrase, core") == 0 < false("phrase, page")
    assert missed("both") <= min(missed("phrase, core"), missed("hash"))


def test_a_run_keeps_its_invariants(spark, sf):
    assert all(r.holds for r in suite.run_invariants(spark, sf).collect())


def test_links_are_followed_until_nothing_is_new(spark):
    pages = spark.createDataFrame([(f"http://s/p{k}", f'<a href="/p{k + 1}">on</a>') for k in range(13)], "url string, html string")
    got = {r.url: r.level for r in baseline.link_only(pages, pages.filter("url = 'http://s/p0'").select("url")).collect()}
    assert sorted(got.values()) == list(range(13))


def test_html_files_hold_all_pages(spark, sf):
    pages = spark.read.parquet(f"{sf}/pages.parquet")
    want = pages.filter("html <> ''").agg(F.sum(F.length("html") + 1)).first()[0]  # each file ends with a line feed
    assert registry()["src_html_files"][0](spark, sf).first().chars == want


@pytest.mark.parametrize("name", ["stream_error_hash", "stream_sessions", "stream_static_join", "stream_dedup", "stream_stream_join"])
def test_streams_write_rows_to_files(spark, sf, name):
    assert registry()[name][0](spark, sf).inputFiles()  # a memory sink holds them on the driver and has none


@pytest.mark.parametrize("name", ["block_match", "block_match_chars", "builtin_dates", "builtin_months", "builtin_times", "builtin_weekdays", "domain_kinds", "form_filter", "form_stats", "ignore_reasons", "label_candidates", "label_pick"])
def test_queries_read_a_given_table(spark, sf, name):
    assert any(f.startswith(("file:" + sf, "file://" + sf)) for f in registry()[name][0](spark, sf).inputFiles())


def test_block_match_finds_types_of_parts(spark, sf):
    got = {r.label_norm: (r.set_id, r.dist) for r in registry()["block_match"][0](spark, sf).collect()}
    names = spark.read.parquet(f"{sf}/part.parquet").select(F.lower(F.concat_ws(" ", "p_type", "p_name")).alias("x")).distinct().collect()
    assert set(got) == {r.x for r in names} and got[names[0].x][0] == "p_type"


@pytest.mark.parametrize("model", ["char_block", "word_block", "lev_norm"])
def test_a_large_catalog_is_compared_as_a_whole(spark, model):
    labels = spark.createDataFrame([("pambncq",), ("1234",)], "label_norm string")  # shares no gram with the label meant
    meant = spark.createDataFrame([("uavbwcz", "meant"), (None, "none")], "label_norm string, set_id string")
    large = spark.range(1, 10_002).select(F.col("id").cast("string").alias("label_norm"), F.lit("number").alias("set_id")).unionByName(meant)
    pairs = matcher.distances(labels, large, model)
    assert pairs.filter("label_norm = 'pambncq' and dist is not null").count() == 10_002
    sigma = 1.0 if model == "word_block" else 0.75
    few, got = ({(r.label_norm, r.set_id): r.dist for r in matcher.best_match(labels, c, sigma, model).collect()} for c in (large.filter("label_norm in ('1234', 'uavbwcz')"), large))
    assert got == few and got["pambncq", "meant"] == pytest.approx(4 / 7) and got["1234", "number"] == 0


def test_ties_of_a_large_catalog_go_to_the_smaller_label_and_set(spark):
    labels = spark.createDataFrame([("abcd",)], "label_norm string")
    cat = [(f"abc{c}", s) for c in "zyxw" for s in ("t", "s")] * 600 + [(f"{k:09d}", "u") for k in range(5_000)]
    got = matcher.best_match(labels, spark.createDataFrame(cat, "label_norm string, set_id string"), 0.75, "char_block").first()
    assert (got.set_id, got.dist) == ("s", 0.25)
    two = matcher.best_match(labels, spark.createDataFrame(cat, "label_norm string, set_id string"), 0.75, "char_block", k=2).collect()
    assert sorted((r.set_id, r.dist) for r in two) == [("s", 0.25), ("t", 0.25)]


def test_plans_meet_counted_records(spark):
    view = spark.createDataFrame([("a", "b c", "d", 2), ("a", "b c", "d", 3), ("a", None, "d", 7), ("a b", "c", "d", 1)], "p_brand string, p_type string, p_name string, n long")
    plans = [("1:0", 1, ["a", "b c", "d"]), ("1:0", 2, ["a", "", "d"]), ("1:0", 3, ["a", None, "d"]), ("1:0", 4, ["a|b c", "d", None]), ("2:0", 1, ["d", "c", "a b"])]
    picks = "picks array<struct<idx:int,value:string,weight:double,pos:int>>"
    df = spark.createDataFrame([(f, o, [(k, v, 1.0, 1) for k, v in enumerate(vs)]) for f, o, vs in plans], f"form_id string, order_no int, {picks}")
    dbs = spark.createDataFrame([("1:0", "part", "part", 1), ("2:0", "part_text", "part", 2)], "form_id string, template string, view_name string, form_no int")
    columns = {t: [c for c, _, _ in templates.TEMPLATES[t][1]] for t in ("part", "part_text")}
    got = {(r.form_id, r.order_no): r.n_hits for r in submit.execute(df, dbs, {"part": view}, columns).collect()}
    assert got == {("1:0", 1): 5, ("1:0", 2): 0, ("1:0", 3): 0, ("1:0", 4): 0, ("2:0", 1): 1}


def test_summaries_hold_every_record(spark, sf):
    got, want = templates.summaries(spark, sf), templates.views(spark, sf)
    for v in ("part", "docs", "wide"):
        total = lambda df, n: {tuple(r)[:-1]: r.n for r in df.groupBy(*want[v].columns).agg(n.alias("n")).collect()}
        assert total(got[v], F.sum("n")) == total(want[v], F.count(F.lit(1)))


ONE_READ = {
    "w4": lambda spark, sf: suite.w4(spark, sf, HarvestConfig(max_epochs=1), "mini"),
    "w2": lambda spark, sf: suite.compare_scorers(spark, sf),
    "w5": lambda spark, sf: suite.w5(spark, sf, HarvestConfig(max_epochs=1), "mini"),
    "run_invariants": suite.run_invariants,
}


@pytest.mark.parametrize("name", ONE_READ)
def test_databases_are_read_once(spark, sf, monkeypatch, name):
    asked, load = [], templates.load
    monkeypatch.setattr(templates, "load", lambda s, d, n: (asked.append(n), load(s, d, n))[1])
    ONE_READ[name](spark, sf)
    assert asked.count("lineitem") == 1


def test_a_shared_first_epoch_changes_nothing(spark, sf, monkeypatch):
    asked, execute = [], submit.execute
    monkeypatch.setattr(submit, "execute", lambda *a: (asked.append(a), execute(*a))[1])
    cfg = HarvestConfig(max_epochs=2, match_threshold=0.45)
    got = {r.form_no: r.success_off for r in suite.w4(spark, sf, cfg, "mini").collect()}
    assert len(asked) == 4  # the first epoch once, the second with learning twice, all forms without
    hidden = templates.summaries(spark, sf)
    fx = suite.synthesize(spark, sf, "mini", cfg.seed, listed=10, found=hidden)
    few = suite.loop.first_catalog(spark, sf, cfg, ["p_name", "n_name"], noise=False)
    apart = suite.loop.run(spark, sf, fx, replace(cfg, learn=False, analyse=False, nav_depth=0), few, hidden=hidden)
    assert got == {r.form_no: r.cumulative for r in suite.report.success_by_forms(apart.submissions, fx["form_db"]).collect()}


def test_scorers_ask_the_databases_together(spark, sf, monkeypatch):
    asked, execute = [], submit.execute
    monkeypatch.setattr(submit, "execute", lambda *a: (asked.append(a), execute(*a))[1])
    got = suite.compare_scorers(spark, sf).groupBy("scorer").count().collect()
    assert len(asked) == 1 and {r["scorer"] for r in got} == {"min", "mean", "noisy_or"}


def test_codes_stand_for_nulls_and_repeated_keys(spark, sf, tmp_path, monkeypatch):
    def table(name, change):
        t = spark.read.parquet(f"{sf}/{name}.parquet")
        (change(t) if change else t).write.parquet(f"{tmp_path}/{name}.parquet")

    some = lambda c, key: F.when(F.col(key) % 3 != 0, F.col(c)).alias(c)
    changes = {
        "part": lambda t: t.withColumns({"p_brand": some("p_brand", "p_partkey"), "p_type": some("p_type", "p_partkey")}).unionByName(t.filter("p_partkey < 9").withColumn("p_brand", F.lit("Brand X"))),
        "orders": lambda t: t.withColumn("o_orderstatus", some("o_orderstatus", "o_orderkey")).unionByName(t.filter("o_orderkey < 9")),
        "customer": lambda t: t.withColumns({"c_mktsegment": some("c_mktsegment", "c_custkey"), "c_nationkey": F.when(F.col("c_custkey") % 5 != 0, F.col("c_nationkey"))}),
        "lineitem": lambda t: t.withColumns({"l_returnflag": some("l_returnflag", "l_orderkey"), "l_shipdate": some("l_shipdate", "l_orderkey")}),
    }
    for name in ("region", "nation", "supplier", "events", "documents", "labels", "conversations", "benchmark", *changes):
        table(name, changes.get(name))
    reads, stored = [], templates.stored
    monkeypatch.setattr(templates, "stored", lambda df, tag="step": (reads.append(any("lineitem" in f for f in df.inputFiles())), stored(df, tag))[1])
    got, want = templates.summaries(spark, str(tmp_path)), templates.views(spark, str(tmp_path))
    assert sum(reads) == 1  # lines meet parts once for both databases that hold them
    for v in ("part", "orders", "customer", "ship", "wide"):
        total = lambda df, n: {tuple(r)[:-1]: r.n for r in df.groupBy(*want[v].columns).agg(n.alias("n")).collect()}
        assert total(got[v], F.sum("n")) == total(want[v], F.count(F.lit(1)))
