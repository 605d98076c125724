"""Queries of this subpackage and their SQL, for the entry module."""

from __future__ import annotations

from . import licences, mixing, near_duplicates, packing, quality_rules, repeats, secret_scan, tokens, toxicity, vectors
from .common import table


def _docs(operator):
    return lambda spark, sf_dir: operator(table(spark, sf_dir, "documents"))


def queries() -> dict:
    return {
        "op1_toxicity": lambda spark, d: toxicity.op1(table(spark, d, "documents"), table(spark, d, "labels")),
        "op2_secret_scan": _docs(secret_scan.op2),
        "op3_source_mix": _docs(mixing.op3),
        "op4_quality_rules": _docs(quality_rules.op4),
        "op5_token_counts": _docs(tokens.op5),
        "op6_minhash_dedup": _docs(near_duplicates.op6),
        "op7_licence_scan": _docs(licences.op7),
        "op8_repeated_passages": _docs(repeats.op8),
        "op9_vector_neighbours": lambda spark, d: vectors.op9(table(spark, d, "embeddings")),
        "op10_packing": _docs(packing.op10),
    }


SPACES = r"[\x20\x09-\x0D]"


def _quality_sql() -> str:
    """The measures and the table of thresholds in SQL; equal to the projection in integers."""
    words = ", ".join(f"'{w}'" for w in dict.fromkeys(quality_rules.STOP_WORDS.split()))
    rules = " AND ".join(
        f"(n_words < {r.from_words} OR {r.scale} * {r.measure} {'<=' if r.at_most else '>='} {r.limit} * {r.base})" for r in quality_rules.RULES
    )
    return f"""
WITH d AS (SELECT row_number() OVER () AS rid, doc_id, coalesce(text, '') AS t FROM documents),
w AS (SELECT *, list_filter(string_split_regex(t, '{SPACES}+'), lambda x: x <> '') AS ws,
             list_filter(string_split(t, chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')) AS ls FROM d),
grams AS (SELECT rid, i, array_to_string(ws[i:i + 7], ' ') AS g FROM w, unnest(range(1, len(ws) - 6)) u(i)),
twice AS (SELECT rid, i FROM grams QUALIFY count(*) OVER (PARTITION BY rid, g) > 1),
steps AS (SELECT rid, least(8, i - lag(i, 1, -8) OVER (PARTITION BY rid ORDER BY i)) AS k FROM twice),
rep AS (SELECT rid, sum(k) AS n_repeat_words FROM steps GROUP BY rid),
m AS (SELECT doc_id, len(ws) AS n_words, length(regexp_replace(t, '{SPACES}+', '', 'g')) AS word_chars,
             length(t) - length(regexp_replace(t, '[#*$%&|<>]', '', 'g')) AS n_symbols, len(ls) - len(list_distinct(ls)) AS n_dup_lines, len(ls) AS n_lines,
             coalesce(n_repeat_words, 0)::BIGINT AS n_repeat_words, len(list_filter(ws, lambda x: list_contains([{words}], lower(x)))) AS n_stop,
             len(list_filter(ws, lambda x: regexp_matches(x, '{quality_rules.SHOUT}'))) AS n_shout FROM w LEFT JOIN rep USING (rid)),
b AS (SELECT *, n_words < 20 OR 100 * n_repeat_words > 30 * n_words AS base_failed FROM m)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, NOT base_failed AND {rules} AS kept FROM b"""


def oracle_sql() -> dict[str, str]:
    """SQL only for what SQL expresses; the other operators are tested against brute force."""
    return {"op4_quality_rules": _quality_sql()}
