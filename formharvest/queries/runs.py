"""The workloads as queries; they run the whole harvest, which SQL can't."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..config import HarvestConfig
from ..workloads import suite
from .classifying import GRID_SQL

INVARIANTS = "SELECT invariant, true AS holds FROM (VALUES ('no form beyond its cap'), ('no plan twice'), ('only accepted forms'), ('no score below the least'), ('both waves submit'), ('no detail page twice'), ('details follow answers'), ('grades within bounds'), ('learned values expand'), ('nothing left over')) t(invariant)"
W8 = "SELECT string_agg(v, '|' ORDER BY v) AS got, count(*)::INT AS n_taught, true AS equal FROM (SELECT DISTINCT lower(p_type) AS v FROM part)"
# relational division of the seeds by category, one common category by digest, its leading 50 entries
W7 = (
    "WITH dir AS (SELECT 'region/' || lower(r_name) AS path, lower(n_name) AS entry, 1::BIGINT AS pop FROM nation JOIN region ON n_regionkey = r_regionkey UNION ALL SELECT 'o_orderstatus', lower(o_orderstatus), count(*) FROM orders GROUP BY 2 "
    "UNION ALL SELECT 'l_linestatus', lower(l_linestatus), count(*) FROM lineitem GROUP BY 2 UNION ALL SELECT 'p_name', lower(p_name), count(*) FROM part GROUP BY 2), "
    "seeds AS (SELECT 'asian' AS s, e FROM (SELECT lower(n_name) AS e FROM nation WHERE n_regionkey = 2 ORDER BY n_nationkey LIMIT 4) UNION ALL SELECT 'status', 'f' UNION ALL SELECT 'status', 'o' UNION ALL SELECT 'names', e FROM (SELECT DISTINCT lower(p_name) AS e FROM part ORDER BY e LIMIT 3)), "
    "common AS (SELECT s, path FROM seeds JOIN dir ON e = entry GROUP BY s, path HAVING count(DISTINCT e) = (SELECT count(DISTINCT e) FROM seeds z WHERE z.s = seeds.s)), "
    "chosen AS (SELECT s, arg_min(path, md5(path || '0')) AS path FROM common GROUP BY s) "
    "SELECT s AS set_id, path AS category_path, entry AS value_norm, 1.0::DOUBLE AS weight FROM chosen JOIN dir USING (path) QUALIFY row_number() OVER (PARTITION BY s ORDER BY pop DESC, entry) <= 50"
)

QUERIES = {
    "w2_scorers": (suite.w2, None),
    "w3_alpha": (suite.w3, None),
    "w4_learning": (suite.w4, None),
    "w2_published_cap": (lambda s, d: suite.w2(s, d, HarvestConfig(), "w5"), None),
    "w2_no_noise": (lambda s, d: suite.w2(s, d, HarvestConfig(), "w5", noise=False), None),
    "w4_default_threshold": (lambda s, d: suite.w4(s, d, HarvestConfig(max_epochs=3)), None),
    "run_invariants": (suite.run_invariants, INVARIANTS),
    "w5_default_run": (suite.w5, None),
    "w6_answer_analysis": (suite.w6, None),
    "w7_directory": (suite.w7, W7),
    "w8_transfer": (lambda s, d: suite.w8(s, d).select(F.array_join("got", "|").alias("got"), "n_taught", "equal"), W8),
    "w11_sources": (suite.w11, None),
    "w12_sites": (lambda s, d: suite.w12(s, d), "SELECT lower(regexp_extract(url, '^https?://([^/?#]+)', 1)) AS host, count(*) AS pages FROM pages GROUP BY 1 ORDER BY pages DESC, host LIMIT 50"),
    "w13_grid": (suite.w13, GRID_SQL),
    "w14_repository": (lambda s, d: suite.w14(s, d), None),
    "reach_of_crawlers": (suite.w_reach, None),
    "w16_scale": (lambda s, d: suite.w16(s, d), None),
}
