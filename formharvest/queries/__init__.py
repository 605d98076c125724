"""All queries outside the llm folder, with the SQL that must give the same rows."""

from __future__ import annotations


def registry() -> dict:
    """name -> (query, SQL or None)."""
    from . import answers, catalogs, classifying, forms, matching, measures, plans, runs, surrounding

    out: dict = {}
    for m in (classifying, forms, matching, catalogs, plans, answers, measures, surrounding, runs):
        clash = out.keys() & m.QUERIES.keys()
        assert not clash, clash
        out |= m.QUERIES
    return out
