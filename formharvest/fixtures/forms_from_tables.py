"""Deterministic synthesizer of pages with forms whose truth is known: labels, domains and the database behind.

What it holds on the driver is bounded by the number of forms asked for and by finite domains, never by table rows.
"""

from __future__ import annotations

import hashlib
from functools import reduce
from html import escape

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..session import load
from .templates import TEMPLATES

STYLES = ("table", "above", "breaks", "nested", "caption_right", "decoy", "help", "missing")
PERTURBATIONS = ("none", "none", "none", "alias", "typo", "reorder", "verb", "none")
ALIAS = {"Nation": "Country", "Part Name": "Item Name", "Brand": "Make", "Market Segment": "Industry Segment"}
#: Sizes of the extraction profile: 70 forms with 315 elements, 140 of them finite, from 1 to 12 elements a form.
#: Values that a list of a form shows at most: a feature of the forms, not of any measure.
LISTED = 60
PROFILES = {"mini": 12, "w1": 70, "w5": 220}


def _roll(*key) -> int:
    return int(hashlib.md5("|".join(map(str, key)).encode()).hexdigest()[:8], 16)


def perturb(label: str, how: str) -> str:
    if how == "alias":
        return ALIAS.get(label, label)
    if how == "typo" and len(label) > 4:
        return label[:2] + label[3:]
    if how == "reorder" and " " in label:
        return " of ".join(reversed(label.split()))
    if how == "verb":
        return f"Enter {label}"
    return label


def domains(spark: SparkSession, sf_dir: str, seed: int = 0, listed: int = LISTED, found: dict[str, DataFrame] | None = None) -> dict[str, list[str]]:
    """Distinct values of the finite columns (the first `listed` of each in order stand in a form)."""
    from .templates import views

    seen: dict[str, list[str]] = {}
    parts = []
    found = found or views(spark, sf_dir)
    for view, elements in TEMPLATES.values():
        cols = [c for c, _, k in elements if k != "text" and c not in seen]
        if cols:
            parts.append(found[view].select(F.explode(F.array(*[F.struct(F.lit(c).alias("c"), F.col(c).alias("v")) for c in cols])).alias("x")).select("x.*").filter("v is not null"))
            seen |= {c: [] for c in cols}
    each = reduce(DataFrame.unionByName, parts).distinct()
    first = each.withColumn("n", F.row_number().over(Window.partitionBy("c").orderBy("v"))).filter(F.col("n") <= listed)
    for r in first.orderBy("c", "v").collect():  # at most `listed` a column
        seen[r["c"]].append(r["v"])
    return seen


def control(kind: str, name: str, values: list[str], caption_after: bool = True) -> str:
    if kind == "select":
        return f'<select name="{name}">' + "".join(f'<option value="v{i}">{escape(v)}' for i, v in enumerate(values)) + "</select>"
    if kind in ("radio", "checkbox"):
        one = lambda i, v: (f'<input type="{kind}" name="{name}" value="v{i}"> {escape(v)}' if caption_after else f'{escape(v)} <input type="{kind}" name="{name}" value="v{i}">')
        return " &nbsp; ".join(one(i, v) for i, v in enumerate(values))
    return f'<input type="text" name="{name}" size="20">'


def render(style: str, rows: list[tuple[str | None, str]], action: str) -> str:
    """A form of (label, control html) rows in one of eight looks."""
    show = lambda s: escape(s) if s else ""
    if style == "table":
        body = "<table>" + "".join(f'<tr><td align="right"><b>{show(l)}</b></td><td>{c}</td></tr>' for l, c in rows) + "</table>"
    elif style == "above":
        body = "<table>" + "".join(f"<tr><td>{show(l)}</td></tr><tr><td>{c}</td></tr><tr><td><br></td></tr>" for l, c in rows) + "</table>"
    elif style == "breaks":
        body = "".join(f"{show(l)}:&nbsp;&nbsp;{c}<br><br>" for l, c in rows)
    elif style == "nested":
        body = "<table><tr><td><table>" + "".join(f"<tr><td>{show(l)}</td><td>{c}</td></tr>" for l, c in rows) + "</table></td></tr></table>"
    elif style == "caption_right":
        body = "<table>" + "".join(f"<tr><td>{c}</td><td>{show(l)}</td></tr><tr><td><br></td></tr>" for l, c in rows) + "</table>"
    elif style == "decoy":
        body = "<table>" + "".join(f"<tr><td>optional</td><td><b>{show(l)}</b><br>{c}</td></tr><tr><td><br></td></tr>" for l, c in rows) + "</table>"
    elif style == "help":
        body = "<table>" + "".join(f"<tr><td>{show(l)}</td><td>{c}</td></tr><tr><td></td><td>please leave this field as it is if you are not sure what to enter</td></tr>" for l, c in rows) + "</table>"
    else:
        body = "".join(f"<p>{c}</p>" for _, c in rows)
    return f'<form method="post" action="{action}">{body}<input type="hidden" name="session" value="1"><input type="submit" value="Search"></form>'


def _plan(profile: str, seed: int) -> list[tuple[str, int, int]]:
    """(template, elements, finite ones) of each form."""
    n = PROFILES[profile]
    if profile == "w1":
        # 70 forms: sizes add up to 315, finite ones to 140
        sizes = [1] * 8 + [12] * 4 + [2] * 6 + [3] * 14 + [4] * 14 + [5] * 12 + [6] * 6 + [8] * 6
        sizes[-2:] = [sizes[-2] + 2, sizes[-1] + 3]
        want, out = 140, []
        for k, s in enumerate(sizes):
            left = len(sizes) - k - 1
            f = min(s, max(0, round(want / (left + 1) if left else want)))
            want -= f
            out.append(("mixed", s, f))
        return out
    names = [t for t in TEMPLATES if t != "box"]
    box = lambda i: profile == "w5" and _roll(seed, i, "box") % 100 < 50
    return [("box" if box(i) else names[_roll(seed, i, "t") % len(names)] if profile != "mini" else names[i % len(names)], 0, 0) for i in range(n)]


def synthesize(spark: SparkSession, sf_dir: str, profile: str = "mini", seed: int = 0, style: str | None = None, listed: int = LISTED, found: dict[str, DataFrame] | None = None) -> dict[str, DataFrame]:
    """forms_html, truth_element, truth_domain and form_db of a profile; `found`: views or summaries already at hand."""
    values = domains(spark, sf_dir, seed, listed, found)
    url = F.regexp_extract("url", "https?://([^/]+)", 1)
    hosts = [r[0] for r in load(spark, sf_dir, "pages").groupBy(url.alias("host")).agg(F.count(F.lit(1)).alias("n")).orderBy(F.desc("n"), "host").limit(50).collect()]
    bank = sorted({(c, l, k, t) for t, (_, es) in TEMPLATES.items() if t != "box" for c, l, k in es})
    finite = [e for e in bank if e[2] != "text"]
    free = [e for e in bank if e[2] == "text"]
    html, truth, doms, dbs = [], [], [], []
    for no, (template, size, n_finite) in enumerate(_plan(profile, seed)):
        if template == "mixed":
            take = lambda pool, n, tag: [pool[(_roll(seed, no, tag) + i * 7) % len(pool)] for i in range(n)]
            elements = [(c, l, k) for c, l, k, _ in take(finite, n_finite, "f") + take(free, size - n_finite, "i")]
        else:
            elements = list(TEMPLATES[template][1])
        look = style or (STYLES[_roll(seed, no, "style") % (len(STYLES) if profile == "w1" else len(STYLES) - 1)])
        host = hosts[no % (45 if profile == "w1" else 50) % len(hosts)]
        form_id = f"{no}:0"
        rows = []
        for idx, (col, label, kind) in enumerate(elements):
            how = "none" if label is None or profile in ("mini", "w1") else PERTURBATIONS[_roll(seed, no, idx, "p") % len(PERTURBATIONS)]
            shown = perturb(label, how) if label else None
            dom = values.get(col, []) if kind != "text" else []
            rows.append((shown, control(kind, f"f{idx}", dom)))
            visible = shown if look != "missing" else None
            truth.append((form_id, idx, visible, col, kind, "infinite" if kind == "text" else "finite", how, look, template))
            doms += [(form_id, idx, v, f"v{i}") for i, v in enumerate(dom)]
        page = f"<html><head><title>Search {no}</title></head><body><h1>{host}</h1><p>Welcome to our archive. Search below.</p>{render(look, rows, f'http://{host}/search/{no}')}<p>Contact us by mail.</p></body></html>"
        html.append((no, f"http://{host}/form/{no}.html", page, no, template, look, host))
        dbs.append((form_id, no, template, TEMPLATES[template][0] if template != "mixed" else "none", host))
    mk = spark.createDataFrame
    return {
        "forms_html": mk(html, "page_id long, url string, html string, form_no int, template string, style string, host string"),
        "truth_element": mk(truth, "form_id string, idx int, label string, column_name string, kind string, domain_kind string, perturbation string, style string, template string"),
        "truth_domain": mk(doms, "form_id string, idx int, shown string, internal string"),
        "form_db": mk(dbs, "form_id string, form_no int, template string, view_name string, host string"),
    }
