"""Small worked examples of the methods."""

import pytest
from pyspark.sql import functions as F

from formharvest.assign import topk
from formharvest.catalog import fuzzy, learn
from formharvest.crawl.filter import decide
from formharvest.html.dom import parse
from formharvest.html.forms import describe
from formharvest.html.layout import Layout
from formharvest.match.blockedit import char_block, edits, word_block
from formharvest.response.core import center_frame, core_of
from formharvest.response.errors import by_hash, by_phrase
from formharvest.text.normalize import normalize_col
from formharvest.text.porter import stem


def test_stems():
    want = {"companies": "compani", "caresses": "caress", "ponies": "poni", "motoring": "motor", "relational": "relat", "hopping": "hop", "conflated": "conflat", "happy": "happi", "probate": "probat", "controlling": "control", "adjustment": "adjust", "types": "type", "sky": "sky", "agreed": "agre"}
    assert {w: stem(w) for w in want} == want


@pytest.mark.parametrize(
    "a,b,plain,block",
    [("company type", "type company", 10, 0.125), ("type part", "part type", 8, 0.125), ("house", "hose", 1, 0.2), ("enter state", "state", 6, 0.5), ("company", "organization", 10, 0.833), ("nation", "region", 3, 0.5), ("brand", "quantity", 6, 0.75)],
)
def test_distances(a, b, plain, block):
    assert edits(a, b) == plain
    assert word_block(a, b) == pytest.approx(block, abs=1e-3)


def test_char_block_moves_blocks():
    assert char_block("abcdef", "defabc") == 1.0
    assert char_block("abc", "abc") == 0.0
    assert char_block("abc", "xyz") == 3.0


def _cands(spark, values):
    rows = [("f", i, v, w, p) for i, vs in enumerate(values) for p, (v, w) in enumerate(sorted(vs.items(), key=lambda x: (-x[1], x[0])), 1)]
    return spark.createDataFrame(rows, "form_id string, idx int, value string, weight double, pos int")


@pytest.mark.parametrize("method", ["heap", "fold", "exhaustive"])
@pytest.mark.parametrize("scorer,want", [("min", {"xp": 0.8}), ("mean", {"xp": 0.9, "xq": 0.65, "yp": 0.65}), ("noisy_or", {"xp": 1.0, "xq": 1.0, "yp": 0.9, "yq": 0.65})])
def test_accepted_plans(spark, scorer, want, method):
    c = _cands(spark, [{"x": 1.0, "y": 0.5}, {"p": 0.8, "q": 0.3}])
    got = topk.best(c, scorer, 100, 0.6, [2], method).collect()
    assert {"".join(p["value"] for p in r.picks): round(r.score, 6) for r in got} == want


def test_two_best_with_ties(spark):
    c = _cands(spark, [{"x": 1.0, "y": 0.5}, {"p": 0.8, "q": 0.3}])
    best = lambda s: ["".join(p["value"] for p in r.picks) for r in topk.best(c, s, 2, 0.0).orderBy("order_no").collect()]
    assert best("min") == ["xp", "yp"] and best("noisy_or") == ["xp", "xq"] and best("mean")[0] == "xp"


def test_union_and_subsethood(spark):
    mk = lambda s, d: spark.createDataFrame([(s, k, v) for k, v in d.items()], "set_id string, value_norm string, weight double")
    got = {r.value_norm: r.weight for r in fuzzy.union(mk("s", {"a": 0.4, "c": 0.7}), mk("s", {"a": 1.0, "b": 1.0})).collect()}
    assert got == {"a": 1.0, "b": 1.0, "c": 0.7}
    values = mk("v1", {"a": 1.0, "b": 0.5}).unionByName(mk("v2", {"a": 0.2, "b": 0.2, "c": 0.2, "d": 0.2, "e": 1.0}))
    dom = spark.createDataFrame([("e", None, v, None, 3) for v in "abcd"], "element_id string, label_norm string, value_norm string, set_id string, case int")
    assert {(r.set_id, r.value_norm, round(r.weight, 6)) for r in learn.case3(dom, values).collect()} == {("v1", v, 0.375) for v in "abcd"}


def test_recurring_cores(spark):
    r = spark.createDataFrame([("f", i, c) for i, c in enumerate("hhhhkh")], "form_id string, seq long, core_hash string")
    flags = lambda **k: [x.by_hash for x in by_hash(r, 2, **k).orderBy("seq").collect()]
    assert flags() == [False, False, False, True, False, True]
    assert flags(chunk=2) == flags()
    assert flags(retroactive=True) == [True, True, True, True, False, True]


def test_normal_form(spark):
    d = spark.createDataFrame([("<b>Type&nbsp;of Companies:</b>",)], "x string")
    assert d.select(normalize_col(F.col("x"))).first()[0] == "type compani"


def test_filter(spark):
    rows = [("small", 0, "a", "finite"), ("small", 1, "b", "finite"), ("miss", 0, "a", "finite"), ("miss", 1, "b", "finite"), ("miss", 2, "zz", "infinite"), ("ok", 0, "q", "finite"), ("ok", 1, "r", "finite"), ("ok", 2, "s", "finite")]
    e = spark.createDataFrame(rows, "form_id string, idx int, label_norm string, domain_kind string")
    m = spark.createDataFrame([("a", "s1")], "label_norm string, set_id string")
    assert {r.form_id: r.reason for r in decide(e, m).collect()} == {"small": "too small", "miss": "unmatched", "ok": None}


def test_label_rules():
    html = "<form><table><tr><td>note</td><td><b>Title</b><br><input name=t></td></tr></table><input type=hidden name=h value=1><input type=submit></form>"
    form = next(n for n in parse(html).walk() if n.tag == "form")
    elements, constants = describe(form, "f")
    assert [(e["label_raw"], e["kind"]) for e in elements] == [("Title", "text")] and constants == {"h": "1"}
    long = "<form><table><tr><td>one two three four five six seven</td><td><input name=t></td><td>short</td></tr></table></form>"
    form = next(n for n in parse(long).walk() if n.tag == "form")
    assert describe(form, "f")[0][0]["label_raw"] == "short"


def test_cells_over_several_rows_and_columns():
    page = "<table><tr><td colspan=2>a heading that stands over both columns</td></tr><tr><td rowspan=2>side</td><td>name <input name=a></td></tr><tr><td>town <input name=b></td></tr><tr><td>last</td><td><input name=c></td></tr></table>"
    boxes = Layout().run(parse(page))
    at = {b.text or b.node.attrs["name"]: b for b in boxes}
    assert at["a"].x == at["b"].x and at["name"].x == at["town"].x > at["side"].x  # the cell above keeps its column
    assert at["a"].y < at["b"].y < at["c"].y and at["side"].x - at["side"].w / 2 == at["last"].x - at["last"].w / 2
    wide, edge = at["a heading that stands over both columns"], max(b.x + b.w / 2 for b in boxes)
    assert wide.x + wide.w / 2 == edge
    tall = "<table><tr><td rowspan=2>one<br>two<br>three<br>four</td><td>x</td></tr><tr><td>y</td></tr><tr><td>z</td></tr></table>"
    at = {b.text: b for b in Layout().run(parse(tall))}
    assert at["x"].y < at["y"].y < at["four"].y < at["z"].y
    odd = "<table><tr><td colspan=0 rowspan=x>p</td><td colspan=9>q</td></tr><tr></tr><tr><td rowspan=5>r</td></tr></table>"
    assert [b.text for b in Layout().run(parse(odd))] == ["p", "q", "r"]


def test_labels_beside_a_cell_over_two_rows():
    page = "<form><table><tr><td rowspan=2>one long group of seven words here</td><td>Name</td><td><input name=a></td></tr><tr><td>Town</td><td><input name=b></td></tr></table></form>"
    form = next(n for n in parse(page).walk() if n.tag == "form")
    assert [e["label_raw"] for e in describe(form, "f")[0]] == ["Name", "Town"]
    at = {b.text or b.node.attrs["name"]: b.x for b in Layout().run(form)}
    assert at["Name"] == at["Town"] and at["a"] == at["b"]


def test_seeded_ties(spark):
    rows = [("f", k, f"v{n}", 1.0 if n < 6 else 0.5, n + 1) for k in range(2) for n in range(8)]
    c = spark.createDataFrame(rows, "form_id string, idx int, value string, weight double, pos int")
    plans = lambda **o: [(round(r.score, 9), tuple(p.value for p in r.picks)) for r in topk.best(c, "mean", 10, 0.0, **o).orderBy("order_no").collect()]
    plain, one, again, two = plans(), plans(tie="seeded", seed=1), plans(tie="seeded", seed=1), plans(tie="seeded", seed=2)
    assert [s for s, _ in plain] == [s for s, _ in one] == [s for s, _ in two]
    assert one == again and one != two and one != plain
    assert plans(tie="seeded", seed=1, method="exhaustive") == one
    with pytest.raises(ValueError):
        plans(tie="other")


def test_core_region():
    assert center_frame(parse('<frameset rows="100,*,60"><frame src="a"><frame src="b"><frame src="c"></frameset>')) == "b"
    text, kind = core_of("<html><body>nothing found: help<br><table width=500><tr><td>first entry of many results in the list</td></tr><tr><td>second</td></tr></table><br>foot</body></html>")
    assert kind == "table" and "nothing found" not in text
    assert core_of("<p>plain words</p>")[1] == "page"


def test_phrase_scope(spark):
    r = spark.createDataFrame([("No matches here", "x"), ("3 rows", "help: no matches?"), (None, None)], "core_text string, html string")
    assert [x.by_phrase for x in by_phrase(r).collect()] == [True, False, False]
    assert [x.by_phrase for x in by_phrase(r, scope="page").collect()] == [False, True, False]


# ---------------------------------------------------------------- links, grid, matching, plans, sources


def test_links_are_resolved_against_their_page(spark):
    from formharvest.crawl.links import extract_links

    hrefs = {
        "x.html": "http://h.com/a/b/x.html", "../y": "http://h.com/a/y", "./z": "http://h.com/a/b/z", "/r/s": "http://h.com/r/s", "../../../up": "http://h.com/up",
        "?q=1": "http://h.com/a/b/page?q=1", "//other.org/p": "http://other.org/p", "https://t.net/u/": "https://t.net/u", "c/./d/../e": "http://h.com/a/b/c/e",
    }
    html = "".join(f'<A class="k" HREF=\'{h}\'>x</A><p><a href = {h}>y</a>' for h in hrefs) + '<a href="mailto:me@h.com">m</a><a href="javascript:go()">j</a><a data-href="/no">n</a>'
    got = extract_links(spark.createDataFrame([(1, "http://h.com/a/b/page?x=2#t", html)], "page_id long, url string, html string")).collect()
    assert sorted(r.target for r in got) == sorted([*hrefs.values()] * 2)


def test_cells_that_cannot_occur_are_null(spark):
    from formharvest.classify import grid

    rows = [(0, "http://h.com/a/x.html", "one"), (1, "https://h.com/a/y.html", "two"), (2, "http://h.com/b?q=1", "three"), (3, "http://h.com/c/z.php", "four")]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string")
    g = {r.mechanism: r for r in grid.content_grid(pages, grid.page_fetches(pages)).collect()}
    assert (g["stored file"].static, g["stored file"].temporal, g["stored file"].client, g["stored file"].input) == (2, None, None, None)
    assert g["server program"].input == 1 and g["server program"].temporal == 0
    assert [r.page_id for r in grid.stored_static(pages, grid.page_fetches(pages)).collect()] == [3]


def test_long_labels_keep_the_scale():
    from formharvest.match import blockedit

    words = "alpha bravo carol delta eager fancy giant hotel india".split()
    assert blockedit.word_block(" ".join(words), " ".join(words)) == 0
    moved = blockedit.word_block(" ".join(words), " ".join(words[3:] + words[:3]))
    assert 0 < moved < 0.2
    cost = [[4, 1, 3], [2, 0, 5], [3, 2, 2]]
    assert sum(cost[i][j] for i, j in enumerate(blockedit._assign(cost))) == 5


def test_finite_elements_can_be_left_out_of_the_score(spark):
    from formharvest.assign import topk

    rows = [("f", 0, "a", 1.0, 1, False), ("f", 1, "x", 0.8, 1, True), ("f", 1, "y", 0.5, 2, True)]
    c = spark.createDataFrame(rows, "form_id string, idx int, value string, weight double, pos int, scored boolean")
    assert [r.score for r in topk.best(c, "mean", 10, 0.0).orderBy("order_no").collect()] == [0.8, 0.5]
    assert [r.score for r in topk.best(c.drop("scored"), "mean", 10, 0.0).orderBy("order_no").collect()] == [0.9, 0.75]


def test_next_plans_are_untried_and_within_the_cap(spark):
    from formharvest.assign import topk

    rows = [("f", i, f"v{k}", 1 - k / 10, k + 1) for i in (0, 1) for k in range(4)]
    c = spark.createDataFrame(rows, "form_id string, idx int, value string, weight double, pos int")
    first = topk.next_untried(c, None, "min", 3, 0.0)
    tried = first.select("form_id", "plan_hash")
    second = topk.next_untried(c, tried, "min", 7, 0.0)
    assert first.count() == 3 and second.count() == 4 and second.join(tried, "plan_hash").count() == 0
    best7 = {r.plan_hash for r in topk.next_untried(c, None, "min", 7, 0.0).collect()}
    assert best7 == {r.plan_hash for r in first.collect()} | {r.plan_hash for r in second.collect()}


def test_sources_answer_labels_and_seeds(spark):
    from formharvest.catalog.sources import ColumnSource, DirectorySource, ask_labels, ask_values

    counted = spark.createDataFrame([("n", v, 5 - k) for k, v in enumerate(("france", "peru", "china"))], "set_id string, value_norm string, n long")
    column = ColumnSource(counted, spark.createDataFrame([("nation", "n")], "label_norm string, set_id string"))
    directory = DirectorySource(spark.createDataFrame([("asia", v, 1) for v in ("china", "india", "japan")], "category_path string, entry_norm string, pop long"))
    labels, values = ask_labels([column, directory], spark.createDataFrame([("nation",), ("colour",)], "label_norm string"))
    assert [r.set_id for r in labels.collect()] == ["n"] and values.count() == 3
    learned = spark.createDataFrame([("s", "china"), ("s", "india")], "set_id string, value_norm string")
    assert {r.value_norm for r in ask_values([directory], learned).collect()} == {"japan"}
    assert {r.value_norm for r in ask_values([column], learned.filter("value_norm = 'china'")).collect()} == {"france", "peru"}


def test_discovery_stays_within_the_target_sites(spark):
    from formharvest.config import HarvestConfig
    from formharvest.crawl import loop

    rows = [("http://a.com/", '<a href="f.html">f</a><a href="http://b.com/g">g</a>'), ("http://a.com/f.html", "<FORM action=x></FORM>"), ("http://b.com/g", "<form></form>")]
    pages = spark.createDataFrame(rows, "url string, html string")
    seeds = pages.limit(1).select("url")
    assert {(r.url, r.has_form) for r in loop.discover(pages, seeds).collect()} == {("http://a.com", False), ("http://a.com/f.html", True), ("http://b.com/g", True)}
    assert loop.discover(pages, seeds, HarvestConfig(sites=("a.com",))).count() == 2


def test_crisp_sets(spark):
    from formharvest.catalog import fuzzy

    v = spark.createDataFrame([("s", "a", 0.2), ("s", "b", 1.0)], "set_id string, value_norm string, weight double")
    assert [r.weight for r in fuzzy.crisp(v).collect()] == [1.0, 1.0]


def test_recurring_cores_in_chunks(spark):
    from formharvest.response import errors

    r = spark.createDataFrame([("f", i, "same") for i in range(30)], "form_id string, seq long, core_hash string")
    want = [x.by_hash for x in errors.by_hash(r, 5).orderBy("seq").collect()]
    assert want == [x.by_hash for x in errors.by_hash(r, 5, chunk=4).orderBy("seq").collect()] and sum(want) == 24
