"""The queries of the library, by name, and their SQL."""

from __future__ import annotations

from latticetext.plans import catalog_lm, catalog_more


def queries() -> dict:
    return catalog_lm.QUERIES | catalog_more.QUERIES


def oracle_sql() -> dict[str, str]:
    return catalog_lm.SQL | catalog_more.SQL
