"""Which text piece labels a control: the nearest in each direction, left and above first, then the more emphatic."""

from __future__ import annotations

import hashlib

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .layout import Box

#: Above and below count within this many pixels of white space, and with this much horizontal overlap.
GAP, OVERLAP = 30, 4
SIDES = ("left", "above", "right", "below")


def side_of(x: float, y: float, w: float, h: float, p: Box) -> str | None:
    """Where a piece stands beside a control, if it is next to it."""
    dx, dy = p.x - x, p.y - y
    if abs(dy) <= (h + p.h) / 2 - 1 and abs(dx) >= (w + p.w) / 2 - 1:
        return "left" if dx < 0 else "right"
    if abs(dx) <= (w + p.w) / 2 - OVERLAP and (h + p.h) / 2 - 1 <= abs(dy) <= (h + p.h) / 2 + GAP:
        return "above" if dy < 0 else "below"
    return None


def candidates(x: float, y: float, w: float, h: float, pieces: list[Box], max_words: int = 6) -> dict[str, tuple[float, Box]]:
    """At most one piece a side: the nearest by the distance of centres, among those of at most max_words words."""
    found: dict[str, tuple[float, Box]] = {}
    for p in pieces:
        if not 0 < p.n_words <= max_words:
            continue
        side = side_of(x, y, w, h, p)
        if side:
            d = ((p.x - x) ** 2 + (p.y - y) ** 2) ** 0.5
            if side not in found or d < found[side][0]:
                found[side] = (d, p)
    return found


def pick(found: dict[str, tuple[float, Box]], key: str = "", seed: int = 0) -> tuple[str, Box] | None:
    """(side, piece): left or above before right or below; of two, the bold or larger one; then by a seeded digest."""
    best = [(s, p) for s, (_, p) in found.items() if s in ("left", "above")] or [(s, p) for s, (_, p) in found.items()]
    if not best:
        return None
    top = max((p.bold, p.font_px) for _, p in best)
    best = [(s, p) for s, p in best if (p.bold, p.font_px) == top]
    return min(best, key=lambda sp: hashlib.md5(f"{key}{sp[1].text}{seed}".encode()).hexdigest())


# ---- the same on tables of boxes, for checks and ablation


def candidates_frame(widgets: DataFrame, pieces: DataFrame, max_words: int = 6) -> DataFrame:
    """(form_id, idx, side, text, dist, bold, font_px): the nearest piece a side, as a join within a form and a window."""
    p = pieces.filter((F.col("n_words") >= 1) & (F.col("n_words") <= max_words)).select("form_id", F.col("x").alias("px"), F.col("y").alias("py"), F.col("w").alias("pw"), F.col("h").alias("ph"), "text", "bold", "font_px")
    j = widgets.join(p, "form_id")
    dx, dy = F.col("px") - F.col("x"), F.col("py") - F.col("y")
    row = (F.abs(dy) <= (F.col("h") + F.col("ph")) / 2 - 1) & (F.abs(dx) >= (F.col("w") + F.col("pw")) / 2 - 1)
    reach = (F.col("h") + F.col("ph")) / 2
    col = (F.abs(dx) <= (F.col("w") + F.col("pw")) / 2 - OVERLAP) & (F.abs(dy) >= reach - 1) & (F.abs(dy) <= reach + GAP)
    side = F.when(row & (dx < 0), "left").when(row, "right").when(col & (dy < 0), "above").when(col, "below")
    j = j.withColumn("side", side).filter("side is not null").withColumn("dist", F.round(F.sqrt(dx * dx + dy * dy), 6))
    w = Window.partitionBy("form_id", "idx", "side").orderBy("dist", "text")
    return j.withColumn("n", F.row_number().over(w)).filter("n = 1").select("form_id", "idx", "side", "text", "dist", "bold", "font_px")


def prefer_left_above(cands: DataFrame) -> DataFrame:
    good = F.col("side").isin("left", "above")
    w = Window.partitionBy("form_id", "idx")
    return cands.withColumn("any", F.max(good.cast("int")).over(w)).filter((F.col("any") == 0) | good).drop("any")


def pick_frame(cands: DataFrame, seed: int = 0) -> DataFrame:
    """One label an element: emphasis first, then the seeded digest of the text."""
    key = F.md5(F.concat(F.col("text"), F.lit(str(seed))))
    w = Window.partitionBy("form_id", "idx").orderBy(F.desc("bold"), F.desc("font_px"), key)
    return prefer_left_above(cands).withColumn("n", F.row_number().over(w)).filter("n = 1").select("form_id", "idx", F.col("text").alias("label_raw"), "side")
