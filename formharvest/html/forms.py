"""Pages to form descriptions: elements, labels and domains, in one pass of Arrow batches without a shuffle."""

from __future__ import annotations

from urllib.parse import urljoin

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import baselines, domains, labels
from .dom import Node, parse
from .layout import Layout
from .prune import form_context

ELEMENT = "struct<idx:int,kind:string,name:string,label_raw:string,side:string,domain_kind:string,domain:array<struct<shown:string,internal:string>>>"
FORM_SCHEMA = f"page_id long, url string, form_id string, form_no int, method string, action string, constants map<string,string>, elements array<{ELEMENT}>, parse_error string"
IGNORED = ("submit", "reset", "button", "image")


def domain_kind(kind: Column) -> Column:
    """Lists, radio buttons and checkboxes carry their values in the page; text boxes and areas don't."""
    return F.when(kind.isin("select", "radio", "checkbox"), "finite").otherwise("infinite")


def elements_of(form: Node) -> tuple[list[tuple[str, str, list[Node]]], dict[str, str]]:
    """[(kind, name, controls)] in order, and hidden constants. Radio buttons and checkboxes of one name are one element."""
    out: list[tuple[str, str, list[Node]]] = []
    groups: dict[tuple[str, str], list[Node]] = {}
    constants: dict[str, str] = {}
    for n in form.walk():
        name = n.attrs.get("name", "")
        if n.tag in ("select", "textarea"):
            out.append((n.tag, name, [n]))
        elif n.tag == "input":
            kind = n.attrs.get("type", "text").lower() or "text"
            if kind in IGNORED:
                continue
            if kind == "hidden":
                constants[name] = n.attrs.get("value", "")
            elif kind in ("radio", "checkbox"):
                if (kind, name) not in groups:
                    groups[kind, name] = []
                    out.append((kind, name, groups[kind, name]))
                groups[kind, name].append(n)
            else:
                out.append(("text", name, [n]))
    return out, constants


def describe(form: Node, form_id: str, max_words: int = 6, seed: int = 0, domain_side: str = "right_first", method: str = "layout") -> tuple[list[dict], dict[str, str]]:
    """Elements of one form with labels and domains. method: 'layout', or the baselines 'markup' and 'dom'."""
    elements, constants = elements_of(form)
    boxes = Layout().run(form_context(form))
    where = {b.node_id: b for b in boxes if b.kind == "control"}
    pieces = [b for b in boxes if b.kind == "text" and b.text]
    captions: dict[int, str] = {}
    used: set[int] = set()
    for kind, _, controls in elements:
        if kind in ("radio", "checkbox"):
            for c in controls:
                if method == "layout":
                    p = domains.caption(where[c.id], pieces, max_words, domain_side) if c.id in where else None
                    if p is not None:
                        captions[c.id] = p.text
                        used.add(id(p))
                else:
                    captions[c.id] = baselines.following_text(form, c) if method == "markup" else baselines.dom_label(form, c)
    free = [p for p in pieces if id(p) not in used]
    out = []
    for idx, (kind, name, controls) in enumerate(elements):
        label, side = None, None
        if method == "layout":
            spots = [where[c.id] for c in controls if c.id in where]
            if spots:
                x0, x1 = min(b.x - b.w / 2 for b in spots), max(b.x + b.w / 2 for b in spots)
                y0, y1 = min(b.y - b.h / 2 for b in spots), max(b.y + b.h / 2 for b in spots)
                first = spots[0]
                found = labels.candidates((x0 + x1) / 2, (y0 + y1) / 2, x1 - x0, y1 - y0, free, max_words)
                if len(spots) > 1 and "left" not in found:
                    near = labels.candidates(first.x, first.y, first.w, first.h, free, max_words)
                    found |= {s: v for s, v in near.items() if s not in found}
                got = labels.pick(found, f"{form_id}:{idx}:", seed)
                if got:
                    side, label = got[0], got[1].text
        elif method == "markup":
            label, side = baselines.preceding_text(form, controls[0]), "before"
        else:
            label, side = (baselines.dom_label(form, controls[0]) if kind not in ("radio", "checkbox") else baselines.legend(controls[0])), "dom"
        if kind == "select":
            domain = domains.select_options(controls[0])
        elif kind in ("radio", "checkbox"):
            domain = [(captions.get(c.id) or "", c.attrs.get("value", "on")) for c in controls]
        else:
            domain = []
        out.append({"idx": idx, "kind": kind, "name": name, "label_raw": label, "side": side, "domain_kind": "infinite" if kind in ("text", "textarea") else "finite", "domain": [{"shown": a, "internal": b} for a, b in domain]})
    return out, constants


def submission_info(form: Node, url: str) -> tuple[str, str]:
    """(method, absolute target)."""
    return form.attrs.get("method", "get").lower(), urljoin(url, form.attrs.get("action", ""))


def extract_forms(pages: DataFrame, max_words: int = 6, seed: int = 0, domain_side: str = "right_first", method: str = "layout", max_html_bytes: int = 4_000_000) -> DataFrame:
    """FORM_SCHEMA rows of all forms of pages(page_id, url, html).

    Pages without a form never reach Python. A page beyond max_html_bytes gives one row with parse_error, as does one
    that can't be parsed; nothing is cut silently.
    """

    def run(frames):
        for pdf in frames:
            rows = []
            for pid, url, html in zip(pdf["page_id"], pdf["url"], pdf["html"]):
                if len(html) > max_html_bytes:
                    rows.append((pid, url, f"{pid}:0", 0, None, None, {}, [], "page too large"))
                    continue
                try:
                    for no, form in enumerate(n for n in parse(html).walk() if n.tag == "form"):
                        fid = f"{pid}:{no}"
                        elements, constants = describe(form, fid, max_words, seed, domain_side, method)
                        how, target = submission_info(form, url or "")
                        rows.append((pid, url, fid, no, how, target, constants, elements, None))
                except (RecursionError, ValueError) as e:
                    rows.append((pid, url, f"{pid}:0", 0, None, None, {}, [], str(e)[:200]))
            yield pd.DataFrame(rows, columns=["page_id", "url", "form_id", "form_no", "method", "action", "constants", "elements", "parse_error"])

    some = pages.filter(F.col("html").ilike("%<form%")).select(F.col("page_id").cast("long"), "url", "html")
    return some.mapInPandas(run, FORM_SCHEMA)


def element_rows(forms: DataFrame, steps=("markup", "alnum", "lower", "stop", "stem")) -> DataFrame:
    """One row an element, labels and values normalised."""
    from ..text.normalize import normalize, normalize_col

    e = forms.select("form_id", F.explode("elements").alias("e")).select("form_id", "e.*")
    e = normalize(e, ["label_raw"], steps).withColumnRenamed("label_raw_norm", "label_norm")
    low = [s for s in steps if s not in ("stem", "stop")]
    return e.withColumn("domain", F.transform("domain", lambda v: F.struct(v["shown"].alias("shown"), v["internal"].alias("internal"), normalize_col(v["shown"], low).alias("norm"))))
