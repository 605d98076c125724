"""The significant part of an answer page: the middle frame, else the table about the middle, else the whole page."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..html.dom import Node, parse
from ..html.layout import Layout

CORE = "core_text string, core_kind string"


def center_frame(root: Node, width: int = 800, height: int = 600) -> str | None:
    """Address of the frame that covers the page's middle, from the sizes that the frame set gives."""
    sets = [n for n in root.walk() if n.tag == "frameset"]
    if not sets:
        return None

    def spans(spec: str, whole: int) -> list[tuple[float, float]]:
        parts = [p.strip() for p in (spec or "*").split(",")]
        fixed = sum(float(p.rstrip("%")) * (whole / 100 if p.endswith("%") else 1) for p in parts if "*" not in p)
        share = max(0.0, whole - fixed) / max(1, sum("*" in p for p in parts))
        at, out = 0.0, []
        for p in parts:
            size = share if "*" in p else float(p.rstrip("%")) * (whole / 100 if p.endswith("%") else 1)
            out.append((at, at + size))
            at += size
        return out

    def inside(fs: Node, x: float, y: float, w: int, h: int) -> str | None:
        by_row = "rows" in fs.attrs
        cells = spans(fs.attrs.get("rows") or fs.attrs.get("cols", "*"), h if by_row else w)
        at = y if by_row else x
        kids = [c for c in fs.children if c.tag in ("frame", "frameset")]
        for (lo, hi), kid in zip(cells, kids):
            if lo <= at < hi:
                if kid.tag == "frame":
                    return kid.attrs.get("src")
                return inside(kid, x if by_row else x - lo, y - lo if by_row else y, w if by_row else int(hi - lo), int(hi - lo) if by_row else h)
        return None

    return inside(sets[0], width / 2, height / 2, width, height)


def core_of(html: str, table_scope: str = "innermost", core: str = "layout") -> tuple[str, str]:
    """(text, kind) of a page without frames; kind is 'table', 'landmark' or 'page'."""
    root = parse(html)
    if core == "landmark":
        for n in root.walk():
            if n.tag in ("article", "main"):
                return n.all_text(), "landmark"
    boxes = Layout().run(root)
    if boxes:
        x = (min(b.x - b.w / 2 for b in boxes) + max(b.x + b.w / 2 for b in boxes)) / 2
        y = (min(b.y - b.h / 2 for b in boxes) + max(b.y + b.h / 2 for b in boxes)) / 2
        middle = min(boxes, key=lambda b: (max(0.0, abs(b.x - x) - b.w / 2) ** 2 + max(0.0, abs(b.y - y) - b.h / 2) ** 2, b.node_id))
        tables = [a for a in middle.node.ancestors() if a.tag == "table"]
        if tables:
            return (tables[0] if table_scope == "innermost" else tables[-1]).all_text(), "table"
    return root.all_text(), "page"


def extract(responses: DataFrame, frames: DataFrame | None = None, table_scope: str = "innermost", core: str = "layout") -> DataFrame:
    """responses(…, html) with core_text, core_kind, core_hash. frames(url, frame_html) gives framed content by address."""
    cols = responses.columns
    if frames is not None:

        def name(frame_set: pd.Series) -> pd.Series:
            return frame_set.map(lambda h: center_frame(parse(h)) if h and "<frameset" in h.lower() else None)

        pick = F.pandas_udf(name, "string")
        responses = responses.withColumn("__src", pick("html")).join(frames.select(F.col("url").alias("__src"), "frame_html"), "__src", "left").drop("__src")
    else:
        responses = responses.withColumn("frame_html", F.lit(None).cast("string"))

    def run(html: pd.Series, framed: pd.Series) -> pd.DataFrame:
        out = []
        for h, f in zip(html, framed):
            if f is not None:
                out.append((core_of(f, table_scope, core)[0], "frame"))
            else:
                out.append(core_of(h or "", table_scope, core))
        return pd.DataFrame(out, columns=["core_text", "core_kind"])

    udf = F.pandas_udf(run, CORE)
    r = responses.withColumn("c", udf("html", "frame_html"))
    return r.select(*cols, "c.core_text", "c.core_kind", F.md5("c.core_text").alias("core_hash"))
