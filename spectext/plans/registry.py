"""The core's queries and their SQL, by the names that the driver runs."""

from __future__ import annotations

from spectext.plans import queries_more, queries_parse, queries_relational

flagship = queries_parse.flagship


def queries() -> dict:
    assert queries_relational and queries_more  # they register themselves
    return dict(queries_parse.QUERIES)


def oracle_sql() -> dict[str, str]:
    return dict(queries_parse.SQL)
