"""Normal form of labels and values: markup off, letters and digits only, lower case, no stop words, stems."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import StringType

from .porter import stem

STEPS = ("markup", "alnum", "lower", "stop", "stem")

# Stop words by language.
STOP_WORDS = {
    "en": "a an and are as at be by for from has in is it its of on or please select that the this to with your".split(),
    "de": "der die das und oder ein eine den dem des im in zu mit von für auf ist bitte".split(),
    "fr": "le la les un une des et ou de du au aux en pour par sur est".split(),
    "es": "el la los las un una y o de del al en para por con es".split(),
}


def strip_markup(c: Column) -> Column:
    """Left-over tags and entity references become blanks."""
    return F.regexp_replace(F.regexp_replace(c, "<[^>]*>", " "), r"&#?\w+;", " ")


def to_alnum(c: Column, alnum: str = "ascii") -> Column:
    return F.regexp_replace(c, "[^0-9A-Za-z]" if alnum == "ascii" else r"[^\p{L}\p{N}]", " ")


def words_of(c: Column) -> Column:
    return F.filter(F.split(c, " +"), lambda w: w != "")


def without_stop_words(c: Column, lang: str = "en") -> Column:
    stop = F.array(*[F.lit(w) for w in STOP_WORDS[lang]])
    return F.array_join(F.filter(words_of(c), lambda w: ~F.array_contains(stop, w)), " ")


@F.pandas_udf(StringType())
def stem_words(texts: pd.Series) -> pd.Series:
    """Stems of blank-separated words; each distinct word is stemmed once a worker."""
    return texts.map(lambda t: None if t is None else " ".join(stem(w) for w in t.split()))


def normalize_col(c: Column, steps=STEPS, alnum: str = "ascii", lang: str = "en") -> Column:
    """The chain as one column expression; all but the stemmer stay in generated code."""
    if "markup" in steps:
        c = strip_markup(c)
    if "alnum" in steps:
        c = to_alnum(c, alnum)
    if "lower" in steps:
        c = F.lower(c)
    c = without_stop_words(c, lang) if "stop" in steps else F.array_join(words_of(c), " ")
    return stem_words(c) if "stem" in steps else c


def normalize(df: DataFrame, cols: list[str], steps=STEPS, alnum: str = "ascii", lang: str = "en") -> DataFrame:
    """df with `<col>_norm` for each column. With stems, distinct values are normalised once and joined back."""
    for c in cols:
        if "stem" in steps:
            keys = df.select(c).distinct().withColumn(f"{c}_norm", normalize_col(F.col(c), steps, alnum, lang)).withColumnRenamed(c, "__key")
            df = df.join(keys, df[c].eqNullSafe(keys["__key"]), "left").drop("__key")
        else:
            df = df.withColumn(f"{c}_norm", normalize_col(F.col(c), steps, alnum, lang))
    return df
