"""Hyperlinks of pages, in one canonical form."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

HREF = r"""(?i)<a\s(?:[^>]*?\s)?href\s*=\s*("[^"]*"|'[^']*'|[^\s>"']+)"""
#: Steps up ('..') that are folded, one a pass.
MOST_UP = 8


def host_of(url: Column) -> Column:
    return F.lower(F.regexp_extract(url, "^https?://([^/?#]+)", 1))


def canonical(url: Column) -> Column:
    """Without fragment, tracking parameter and closing slash."""
    u = F.regexp_replace(url, "#.*$", "")
    u = F.regexp_replace(u, r"([?&])(ref|utm_[a-z]+)=[^&]*&?", "$1")
    return F.regexp_replace(F.regexp_replace(u, "[?&]$", ""), "/$", "")


def resolve(href: Column, url: Column) -> Column:
    """The address that href means on the page at url; null for schemes other than http."""
    base, path = F.regexp_extract(url, "^(https?://[^/?#]+)", 1), F.regexp_extract(url, "^https?://[^/?#]+([^?#]*)", 1)
    folder = F.concat(base, F.regexp_replace(path, "[^/]*$", ""), F.when(path == "", "/").otherwise(""))
    full = (
        F.when(href.rlike("(?i)^https?://"), href)
        .when(href.startswith("//"), F.concat(F.regexp_extract(url, "^(https?:)", 1), href))
        .when(href.rlike("(?i)^[a-z][a-z0-9+.-]*:"), F.lit(None).cast("string"))
        .when(href.startswith("/"), F.concat(base, href))
        .when(href.startswith("?"), F.concat(F.regexp_extract(url, "^([^?#]*)", 1), href))
        .when((href == "") | href.startswith("#"), F.concat(F.regexp_extract(url, "^([^#]*)", 1), href))
        .otherwise(F.concat(folder, href))
    )
    full = F.regexp_replace(F.regexp_replace(full, r"/\.(/|[?#]|$)", "/$1"), "([^:])//+", "$1/")
    for _ in range(MOST_UP):
        full = F.regexp_replace(full, r"^(https?://[^/?#]+(?:/[^?#]*?)??)(?:/[^/?#]+)?/\.\.(?:/|([?#])|$)", "$1/$2")
    return full


def extract_links(pages: DataFrame) -> DataFrame:
    """(page_id, url, href, target): anchors in order of nothing, targets absolute and canonical.

    Any case of tags, either kind of quotes or none; relative addresses are resolved against their page's folder.
    """
    ids = [c for c in ("page_id",) if c in pages.columns]
    p = pages.select(*ids, "url", F.explode(F.regexp_extract_all("html", F.lit(HREF), F.lit(1))).alias("href"))
    p = p.withColumn("href", F.regexp_replace(F.trim(F.regexp_replace("href", """^["']|["']$""", "")), "&amp;", "&"))
    return p.withColumn("target", canonical(resolve(F.col("href"), F.col("url")))).filter("target is not null")
