"""The two-way table of mechanisms and kinds of content, and which crawler reaches which cell."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .dynamic import KINDS, client_based, input_driven, kinds, temporal
from .mechanism import mechanism

# Who reaches a kind of content; code that runs at the client is beyond all.
CAPABILITY = (("static", "link-only"), ("temporal", "link-only"), ("client", "restricted"), ("input", "form-aware"))
#: Cells that can't occur: stored files are the same for everyone at any time and take no input.
INAPPLICABLE = (("stored file", "client"), ("stored file", "input"), ("stored file", "temporal"))
#: Mechanisms by which a program makes a page at the server.
PROGRAMS = ("server program", "embedded server code")


def page_fetches(pages: DataFrame) -> DataFrame:
    """(page_id, url, fetched_at, client_id, bucket, core_hash): pages as successive answers of one address.

    An address is a host with the first part of the path; the scheme stands for the client, fifty fetches for a bucket.
    """
    parts = F.regexp_extract("url", "^https?://([^/?#]+/?[^/?#]*)", 1)
    scheme = F.regexp_extract("url", "^(https?):", 1)
    return pages.select("page_id", F.lower(parts).alias("url"), F.col("page_id").alias("fetched_at"), scheme.alias("client_id"), F.floor(F.col("page_id") / 50).cast("long").alias("bucket"), F.md5("html").alias("core_hash"))


def page_cells(pages: DataFrame, fetches: DataFrame | None = None) -> DataFrame:
    """(page_id, mechanism, kind), a row for each kind of a page that its mechanism can have; static where none is left.

    Address and markup give mechanism and input; fetches, where given, what changes with time or client.
    """
    p = mechanism(input_driven(pages.select("page_id", "url", "html"))).select("page_id", "mechanism", "is_input")
    if fetches is None:
        p = p.withColumns({"is_temporal": F.lit(False), "is_client": F.lit(False)})
    else:
        t = temporal(fetches).select("url", "is_temporal")
        c = client_based(fetches).groupBy("url").agg(F.bool_or("is_client").alias("is_client"))
        p = p.join(fetches.select("page_id", "url"), "page_id").join(t, "url").join(c, "url")
    cannot = F.array(*[F.struct(F.lit(m).alias("m"), F.lit(k).alias("k")) for m, k in INAPPLICABLE])
    p = kinds(p).withColumn("kinds", F.filter("kinds", lambda k: ~F.array_contains(cannot, F.struct(F.col("mechanism").alias("m"), k.alias("k")))))
    p = p.withColumn("kinds", F.when(F.size("kinds") == 0, F.array(F.lit("static"))).otherwise(F.col("kinds")))
    return p.select("page_id", "mechanism", F.explode("kinds").alias("kind"))


def stored_static(pages: DataFrame, fetches: DataFrame | None = None) -> DataFrame:
    """page_id of static content that a program serves, as files kept in a database are: row program, column static."""
    return page_cells(pages, fetches).filter((F.col("kind") == "static") & F.col("mechanism").isin(*PROGRAMS)).select("page_id", "mechanism")


def content_grid(pages: DataFrame, fetches: DataFrame | None = None) -> DataFrame:
    """One row a mechanism, one column a kind, pages counted; null marks a cell that can't occur."""
    g = page_cells(pages, fetches).groupBy("mechanism").pivot("kind", list(KINDS)).agg(F.count(F.lit(1))).na.fill(0)
    none = {k: [m for m, kind in INAPPLICABLE if kind == k] for k in KINDS}
    return g.select("mechanism", *[F.when(~F.col("mechanism").isin(none[k]), F.col(k)).alias(k) if none[k] else F.col(k) for k in KINDS])


def grid_cube(pages: DataFrame) -> DataFrame:
    return page_cells(pages).cube("mechanism", "kind").agg(F.count(F.lit(1)).alias("n"))


def capability(spark: SparkSession) -> DataFrame:
    """(kind, crawler)."""
    return spark.createDataFrame(list(CAPABILITY), "kind string, crawler string")


def reach(pages: DataFrame) -> DataFrame:
    """Pages by the least capable crawler that reaches them; client-side code is out of reach."""
    c = page_cells(pages)
    cells = c.join(capability(pages.sparkSession), "kind")
    who = F.when(F.col("mechanism") == "embedded client code", "none").otherwise(F.col("crawler"))
    return cells.groupBy(who.alias("crawler")).agg(F.count(F.lit(1)).alias("n"))
