"""Dynamic content, links and the frontier."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..classify import dynamic, grid, mechanism
from ..crawl import baseline, frontier, links
from ..session import load

HTTP_HOST = "lower(regexp_extract(url, '^https?://([^/?#]+)', 1))"
CANON = "regexp_replace(regexp_replace(regexp_replace(regexp_replace({u}, '#.*$', ''), '([?&])(ref|utm_[a-z]+)=[^&]*&?', '\\1', 'g'), '[?&]$', ''), '/$', '')"
MECH = "CASE WHEN regexp_matches(url, '(?i)\\.(php|asp|jsp|shtml)([?#]|$)') THEN 'embedded server code' WHEN regexp_matches(url, '(?i)/cgi-bin/|\\.cgi([?#]|$)|\\?[^#]') THEN 'server program' WHEN regexp_matches(html, '(?i)<applet[ >]|<object[ >]|document\\.write') THEN 'embedded client code' ELSE 'stored file' END"
CELLS = f"cells AS (SELECT page_id, {MECH} AS mechanism, CASE WHEN regexp_matches(url, '\\?[^#]') AND {MECH} <> 'stored file' THEN 'input' ELSE 'static' END AS kind FROM pages)"
GRID = ", ".join(f"CASE WHEN mechanism <> 'stored file' THEN count(*) FILTER (kind='{k}') END AS {k}" for k in ("temporal", "client", "input"))
FETCHED = (
    "f AS (SELECT page_id, lower(regexp_extract(url, '^https?://([^/?#]+/?[^/?#]*)', 1)) AS address, regexp_extract(url, '^(https?):', 1) AS client, page_id // 50 AS bucket, md5(html) AS h, "
    f"{MECH} AS mechanism, regexp_matches(url, '\\?[^#]') AS is_input FROM pages), "
    "t AS (SELECT address, bool_or(changed) AS is_temporal FROM (SELECT address, coalesce(h <> lag(h) OVER (PARTITION BY address ORDER BY page_id), false) AS changed FROM f) GROUP BY 1), "
    "c AS (SELECT address, bool_or(n > 1) AS is_client FROM (SELECT address, bucket, count(DISTINCT h) AS n FROM f GROUP BY ALL) GROUP BY 1), "
    "k AS (SELECT page_id, mechanism, list_filter([CASE WHEN is_temporal THEN 'temporal' END, CASE WHEN is_client THEN 'client' END, CASE WHEN is_input THEN 'input' END], lambda x: x IS NOT NULL AND mechanism <> 'stored file') AS ks FROM f JOIN t USING (address) JOIN c USING (address)), "
    "cells AS (SELECT page_id, mechanism, unnest(CASE WHEN len(ks) = 0 THEN ['static'] ELSE ks END) AS kind FROM k)"
)
GRID_SQL = f"WITH {FETCHED} SELECT mechanism, count(*) FILTER (kind='static') AS static, {GRID} FROM cells GROUP BY 1"
# a link is resolved against its page: quotes off, entities read, other schemes out, dots folded
_PATH = "regexp_extract(url, '^https?://[^/?#]+([^?#]*)', 1)"
_BASE = "regexp_extract(url, '^(https?://[^/?#]+)', 1)"
FULL = (
    f"CASE WHEN regexp_matches(href, '(?i)^https?://') THEN href WHEN starts_with(href, '//') THEN regexp_extract(url, '^(https?:)', 1) || href WHEN regexp_matches(href, '(?i)^[a-z][a-z0-9+.-]*:') THEN NULL "
    f"WHEN starts_with(href, '/') THEN {_BASE} || href WHEN starts_with(href, '?') THEN regexp_extract(url, '^([^?#]*)', 1) || href WHEN href = '' OR starts_with(href, '#') THEN regexp_extract(url, '^([^#]*)', 1) || href "
    f"ELSE {_BASE} || regexp_replace({_PATH}, '[^/]*$', '') || CASE WHEN {_PATH} = '' THEN '/' ELSE '' END || href END"
)
FOLD = "regexp_replace({u}, '/\\.(/|[?#]|$)', '/\\1', 'g')"
UP = "regexp_replace({u}, '^(https?://[^/?#]+(?:/[^?#]*?)??)(?:/[^/?#]+)?/\\.\\.(?:/|([?#])|$)', '\\1/\\2')"


def _folded(u: str) -> str:
    u = "regexp_replace(" + FOLD.format(u=u) + ", '([^:])//+', '\\1/', 'g')"
    for _ in range(8):
        u = UP.format(u=u)
    return u


LINKS = (
    "hrefs AS (SELECT page_id, url, unnest(list_transform(regexp_extract_all(html, '(?i)<a\\s(?:[^>]*?\\s)?href\\s*=\\s*(\"[^\"]*\"|''[^'']*''|[^\\s>\"'']+)', 1), lambda x: replace(trim(regexp_replace(x, '^[\"'']|[\"'']$', '', 'g')), '&amp;', '&'))) AS href FROM pages), "
    f"absolute AS (SELECT page_id, url, href, {_folded(FULL)} AS target0 FROM hrefs), "
    f"links AS (SELECT page_id, url, href, {CANON.format(u='target0')} AS target FROM absolute WHERE target0 IS NOT NULL)"
)
KNOWN = f"known AS (SELECT DISTINCT {CANON.format(u='url')} AS url FROM pages)"


def _pages(s, d):
    return load(s, d, "pages")


def _busy_hosts(s, d):
    """Hosts of two pages or more."""
    return _pages(s, d).groupBy(links.host_of(F.col("url")).alias("host")).agg(F.count(F.lit(1)).alias("pages")).filter("pages >= 2")


def _snapshots(s, d):
    """Documents of one source and language as successive fetches of one address."""
    return load(s, d, "documents").select(F.concat_ws("/", "source", "lang").alias("url"), F.col("doc_id").alias("fetched_at"), F.md5("text").alias("core_hash"), F.col("lang").alias("client_id"), F.concat_ws("/", "source", F.floor(F.col("doc_id") / 100).cast("string")).alias("bucket"))


SNAP = "snap AS (SELECT source || '/' || lang AS url, doc_id AS fetched_at, md5(text) AS core_hash, lang AS client_id, source AS src, CAST(doc_id // 100 AS VARCHAR) AS bucket FROM documents)"


def _temporal(s, d):
    return dynamic.temporal(_snapshots(s, d))


def _client(s, d):
    f = load(s, d, "documents").select(F.col("source").alias("url"), F.floor(F.col("doc_id") / 100).cast("long").alias("bucket"), F.md5("text").alias("core_hash"), F.col("lang").alias("client_id"))
    return dynamic.client_based(f)


def _kinds(s, d):
    p = dynamic.input_driven(_pages(s, d).select("page_id", "url")).withColumns({"is_temporal": F.col("page_id") % 3 == 0, "is_client": F.col("page_id") % 5 == 0})
    return dynamic.kinds(p).select("page_id", F.array_join("kinds", "+").alias("kinds"))


def _reach(s, d):
    p = _pages(s, d).select("url", "html")
    return baseline.link_only(p, p.filter(links.canonical(F.col("url")).rlike("[05]$")).select("url"), 5)


def _frontier(s, d):
    return frontier.init(_pages(s, d).filter(F.col("page_id") % 2 == 0).select("url"))


QUERIES = {
    "content_grid": (
        lambda s, d: grid.content_grid(_pages(s, d)),
        f"WITH {CELLS} SELECT mechanism, count(*) FILTER (kind='static') AS static, {GRID} FROM cells GROUP BY 1",
    ),
    "content_grid_fetched": (lambda s, d: grid.content_grid(_pages(s, d), grid.page_fetches(_pages(s, d))), GRID_SQL),
    "stored_static_pages": (
        lambda s, d: grid.stored_static(_pages(s, d), grid.page_fetches(_pages(s, d))),
        f"WITH {FETCHED} SELECT page_id, mechanism FROM cells WHERE kind = 'static' AND mechanism IN ('server program', 'embedded server code')",
    ),
    "grid_inapplicable": (
        lambda s, d: s.createDataFrame(list(grid.INAPPLICABLE), "mechanism string, kind string").join(grid.page_cells(_pages(s, d), grid.page_fetches(_pages(s, d))), ["mechanism", "kind"], "left").groupBy("mechanism", "kind").agg(F.count("page_id").alias("n")),
        "SELECT 'stored file' AS mechanism, kind, 0::BIGINT AS n FROM (VALUES ('client'), ('input'), ('temporal')) t(kind)",
    ),
    "grid_cube": (lambda s, d: grid.grid_cube(_pages(s, d)), f"WITH {CELLS} SELECT mechanism, kind, count(*) AS n FROM cells GROUP BY CUBE (mechanism, kind)"),
    "grid_reach": (
        lambda s, d: grid.reach(_pages(s, d)),
        f"WITH {CELLS} SELECT CASE WHEN mechanism='embedded client code' THEN 'none' WHEN kind='input' THEN 'form-aware' ELSE 'link-only' END AS crawler, count(*) AS n FROM cells GROUP BY 1",
    ),
    "dynamic_pages": (
        lambda s, d: dynamic.is_dynamic(_pages(s, d)).select("page_id", "is_dynamic"),
        "SELECT page_id, regexp_matches(url, '\\?[^#]') OR regexp_matches(url, '(?i)\\.(cgi|php|asp|jsp)\\b|/cgi-bin/') OR regexp_matches(html, '(?i)<(applet|object)[ >]') AS is_dynamic FROM pages",
    ),
    "dynamism_kinds": (
        _kinds,
        "SELECT page_id, CASE WHEN page_id % 3 <> 0 AND page_id % 5 <> 0 AND NOT regexp_matches(url, '\\?[^#]') THEN 'static' ELSE array_to_string(list_filter([CASE WHEN page_id % 3 = 0 THEN 'temporal' END, CASE WHEN page_id % 5 = 0 THEN 'client' END, CASE WHEN regexp_matches(url, '\\?[^#]') THEN 'input' END], lambda x: x IS NOT NULL), '+') END AS kinds FROM pages",
    ),
    "pages_with_query": (lambda s, d: dynamic.input_driven(_pages(s, d).select("page_id", "url")).filter("is_input").select("page_id", "url"), "SELECT page_id, url FROM pages WHERE regexp_matches(url, '\\?[^#]')"),
    "temporal_changes": (
        _temporal,
        f"WITH {SNAP}, x AS (SELECT url, coalesce(core_hash <> lag(core_hash) OVER (PARTITION BY url ORDER BY fetched_at), false) AS changed FROM snap) SELECT url, count(*) AS n, bool_or(changed) AS is_temporal FROM x GROUP BY url",
    ),
    "client_based_pages": (
        _client,
        "SELECT source AS url, doc_id // 100 AS bucket, count(DISTINCT md5(text)) > 1 AS is_client, count(DISTINCT lang) AS clients FROM documents GROUP BY 1, 2",
    ),
    "mechanism_counts": (lambda s, d: mechanism.mechanism(_pages(s, d)).groupBy("mechanism").agg(F.count(F.lit(1)).alias("n")), f"SELECT {MECH} AS mechanism, count(*) AS n FROM pages GROUP BY 1"),
    "links_of_pages": (lambda s, d: links.extract_links(_pages(s, d)), f"WITH {LINKS} SELECT page_id, url, href, target FROM links"),
    "link_only_reach": (
        _reach,
        f"WITH RECURSIVE {LINKS}, {KNOWN}, edges AS (SELECT DISTINCT {CANON.format(u='url')} AS src, target FROM links), r(url, level) AS (SELECT url, 0 FROM known WHERE regexp_matches(url, '[05]$') UNION SELECT k.url, r.level + 1 FROM r JOIN edges e ON e.src = r.url JOIN known k ON k.url = e.target WHERE r.level < 5) SELECT url, min(level) AS level FROM r GROUP BY url",
    ),
    "unseen_links": (
        lambda s, d: frontier.unseen(links.extract_links(_pages(s, d)), _frontier(s, d)),
        f"WITH {LINKS} SELECT DISTINCT target AS url FROM links WHERE target NOT IN (SELECT {CANON.format(u='url')} FROM pages WHERE page_id % 2 = 0)",
    ),
    "within_sites": (
        lambda s, d: frontier.within_sites(_frontier(s, d), _pages(s, d).select(links.host_of(F.col("url")).alias("host")).filter(F.col("host").like("%.com"))).select("url", "host"),
        f"SELECT DISTINCT {CANON.format(u='url')} AS url, {HTTP_HOST} AS host FROM pages WHERE page_id % 2 = 0 AND {HTTP_HOST} LIKE '%.com'",
    ),
    "next_urls": (
        lambda s, d: frontier.next_batch(_frontier(s, d), 20, "host_fair").select("url", "host"),
        f"WITH f AS (SELECT DISTINCT {CANON.format(u='url')} AS url, {HTTP_HOST} AS host FROM pages WHERE page_id % 2 = 0), t AS (SELECT *, row_number() OVER (PARTITION BY host ORDER BY url) AS turn FROM f) SELECT url, host FROM t ORDER BY turn, host LIMIT 20",
    ),
    "next_urls_fifo": (
        lambda s, d: frontier.next_batch(_frontier(s, d), 20).select("url"),
        f"SELECT DISTINCT {CANON.format(u='url')} AS url FROM pages WHERE page_id % 2 = 0 ORDER BY url LIMIT 20",
    ),
    "target_sites": (
        lambda s, d: _pages(s, d).groupBy(links.host_of(F.col("url")).alias("host")).agg(F.count(F.lit(1)).alias("pages")).orderBy(F.desc("pages"), "host").limit(50),
        f"SELECT {HTTP_HOST} AS host, count(*) AS pages FROM pages GROUP BY 1 ORDER BY pages DESC, host LIMIT 50",
    ),
    "url_parts": (
        lambda s, d: _pages(s, d).select("page_id", F.parse_url("url", F.lit("HOST")).alias("host"), F.parse_url("url", F.lit("PATH")).alias("path"), F.coalesce(F.parse_url("url", F.lit("QUERY")), F.lit("")).alias("query")),
        "SELECT page_id, regexp_extract(url, '^https?://([^/?#]+)', 1) AS host, regexp_extract(url, '^https?://[^/?#]+([^?#]*)', 1) AS path, regexp_extract(url, '\\?([^#]*)', 1) AS query FROM pages",
    ),
    "restricted_crawl": (
        lambda s, d: baseline.restricted(_pages(s, d).withColumn("client_id", F.regexp_extract("url", "^(https?):", 1)), _busy_hosts(s, d), "https").select("page_id", "url", "host"),
        f"WITH h AS (SELECT {HTTP_HOST} AS host FROM pages GROUP BY 1 HAVING count(*) >= 2) SELECT page_id, url, {HTTP_HOST} AS host FROM pages WHERE regexp_extract(url, '^(https?):', 1) = 'https' AND {HTTP_HOST} IN (SELECT host FROM h)",
    ),
    "frontier_union": (
        lambda s, d: frontier.extend(_frontier(s, d), links.extract_links(_pages(s, d)), 1, 1).select("url", "depth"),
        f"WITH {LINKS}, f AS (SELECT DISTINCT {CANON.format(u='url')} AS url FROM pages WHERE page_id % 2 = 0) SELECT url, 0 AS depth FROM f UNION ALL SELECT DISTINCT target, 1 FROM links WHERE target NOT IN (SELECT url FROM f)",
    ),
}
