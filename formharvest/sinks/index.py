"""An inverted list over the repository and ranked search on it."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def build(docs: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """posting(term, doc, tf); terms are lower-case runs of letters and digits."""
    terms = F.explode(F.split(F.regexp_replace(F.lower(F.col(text)), r"[^\p{L}\p{N}]+", " "), " "))
    return docs.select(F.col(key).alias("doc"), terms.alias("term")).filter("term <> ''").groupBy("term", "doc").agg(F.count(F.lit(1)).alias("tf"))


def search(posting: DataFrame, query: list[str], n_docs: int, k: int = 10) -> DataFrame:
    """The k best documents by tf * idf, over the postings of the query's terms only."""
    p = posting.filter(F.col("term").isin(query))
    df = p.groupBy("term").agg(F.count(F.lit(1)).alias("df"))
    s = p.join(df, "term").withColumn("s", (1 + F.log("tf")) * F.log(1 + F.lit(float(n_docs)) / F.col("df")))
    return s.groupBy("doc").agg(F.round(F.sum("s"), 6).alias("score")).orderBy(F.desc("score"), "doc").limit(k)
