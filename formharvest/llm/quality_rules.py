"""Quality rules: a table of thresholds compiled into one Spark projection, without user functions.

Each measure is an integer expression of the whole text; each rule compares `scale * measure` with `limit * base` in
integers, so the verdict is the same on every engine. Null text counts as empty; a text without words fails; repeated
rows and ties are judged row by row; other columns pass through untouched under their names.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import SPACE, WORD, text_of

WINDOW = 8

# Frequent function words of the four languages of the corpus.
STOP_WORDS = (
    "the of and to in a is that it for on was with be as by this are or at from an not have "
    "de la le et les des en un une du que est pour dans qui par au sur pas "
    "der die und das den von zu mit sich auf ist im dem nicht ein eine des für als auch es "
    "el los las y del se por con una su para al lo como más"
)


#: A word with a capital and no small letter (Latin).
SHOUT = "^[^a-zß-öø-ÿ]*[A-ZÀ-ÖØ-Þ][^a-zß-öø-ÿ]*$"


@dataclass(frozen=True)
class Rule:
    """Rejects where `scale * measure` is beyond `limit * base`; `at_most` False turns the comparison round."""

    name: str
    measure: str
    base: str
    limit: int
    scale: int = 100
    at_most: bool = True
    from_words: int = 0


#: One row a rule; the measures are those of `measures()`.
RULES = (
    Rule("mean_word_at_most_15", "word_chars", "n_words", 15, 1),
    Rule("mean_word_at_least_2", "word_chars", "n_words", 2, 1, at_most=False),
    Rule("symbols_at_most_10_percent", "n_symbols", "n_words", 10),
    Rule("repeated_lines_at_most_30_percent", "n_dup_lines", "n_lines", 30),
    Rule("stop_words_at_least_2_percent", "n_stop", "n_words", 2, at_most=False, from_words=50),
    Rule("shouted_words_at_most_60_percent", "n_shout", "n_words", 60, from_words=20),
)


def _windows(words: Column) -> Column:
    """(hash, start) of every 8-word window."""
    n = F.size(words)
    starts = F.sequence(F.lit(1), n - (WINDOW - 1))
    pairs = F.transform(starts, lambda i: F.struct(F.xxhash64(F.slice(words, i, F.lit(WINDOW))).alias("h"), i.alias("i")))
    return F.when(n < WINDOW + 1, F.array().cast("array<struct<h:bigint,i:int>>")).otherwise(pairs)


def _covered(windows: Column) -> Column:
    """Words inside windows that occur twice or more; pairs are sorted only where some hash repeats."""
    ordered = F.sort_array(windows)
    twins = F.filter(F.zip_with(ordered, F.slice(ordered, F.lit(2), F.size(windows)), lambda x, y: F.struct(x.alias("x"), y.alias("y"))), lambda p: p["x"]["h"] == p["y"]["h"])
    at = F.sort_array(F.array_distinct(F.flatten(F.transform(twins, lambda p: F.array(p["x"]["i"], p["y"]["i"])))))
    start = F.struct(F.lit(-WINDOW).alias("last"), F.lit(0).alias("n"))
    total = F.aggregate(at, start, lambda acc, i: F.struct(i.alias("last"), (acc["n"] + F.least(F.lit(WINDOW), i - acc["last"])).alias("n")), lambda acc: acc["n"])
    repeats = F.size(F.array_distinct(F.transform(windows, lambda w: w["h"]))) < F.size(windows)
    return F.when(repeats, total).otherwise(F.lit(0)).cast("long")


def measures(docs: DataFrame, text: str = "text") -> DataFrame:
    """Columns `row` (the input row as a struct, so that no name can clash) and `m` (the measures); no shuffle."""
    stop = F.array(*[F.lit(w) for w in dict.fromkeys(STOP_WORDS.split())])
    df = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("row"), text_of(f"`{text}`").alias("t"))
    df = df.select("row", "t", F.array_remove(F.split("t", f"[{SPACE}]+"), "").alias("words"), F.filter(F.split("t", "\n"), lambda x: x.rlike(WORD)).alias("lines"))
    df = df.withColumn("windows", _windows(F.col("words")))
    count = lambda pattern: F.regexp_count("t", F.lit(pattern)).cast("long")
    m = F.struct(
        F.size("words").cast("long").alias("n_words"),
        (F.length("t") - count(f"[{SPACE}]")).cast("long").alias("word_chars"),
        count(r"[#*$%&|<>]").alias("n_symbols"),
        (F.size("lines") - F.size(F.array_distinct("lines"))).cast("long").alias("n_dup_lines"),
        F.size("lines").cast("long").alias("n_lines"),
        _covered(F.col("windows")).alias("n_repeat_words"),
        F.size(F.filter("words", lambda x: F.array_contains(stop, F.lower(x)))).cast("long").alias("n_stop"),
        F.size(F.filter("words", lambda x: x.rlike(SHOUT))).cast("long").alias("n_shout"),
    )
    return df.select("row", m.alias("m"))


def verdict(m: Column, rules=RULES) -> tuple[Column, Column]:
    """(base_failed, kept): the fixed base rules, and those together with the table of thresholds."""
    base = (m["n_words"] < 20) | (100 * m["n_repeat_words"] > 30 * m["n_words"])
    kept = ~base
    for r in rules:
        left, right = F.lit(r.scale) * m[r.measure], F.lit(r.limit) * m[r.base]
        ok = (left <= right) if r.at_most else (left >= right)
        kept = kept & ((m["n_words"] < r.from_words) | ok if r.from_words else ok)
    return base, kept


def apply_rules(docs: DataFrame, text: str = "text", rules=RULES) -> DataFrame:
    """Columns `row` (the input row) and `quality` (measures, base_failed, kept)."""
    base, kept = verdict(F.col("m"), rules)
    names = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")
    return measures(docs, text).select("row", F.struct(*[F.col("m")[n].alias(n) for n in names], base.alias("base_failed"), kept.alias("kept")).alias("quality"))


def op4(docs: DataFrame) -> DataFrame:
    return apply_rules(docs.select("doc_id", "text")).select("row.doc_id", "quality.*")


def stage(docs: DataFrame) -> DataFrame:
    """The rows of docs that pass, with the columns of docs.

    A row is repeated as often as it is kept (once or not at all): a filter would be pushed below the projection, which
    would then be worked out twice, as one expression of great size.
    """
    df = apply_rules(docs).select("row", F.explode(F.array_repeat(F.lit(0), F.col("quality.kept").cast("int"))).alias("kept"))
    return df.select("row.*")
