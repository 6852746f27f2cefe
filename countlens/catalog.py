"""All queries of the library and their SQL twins, by name."""

from __future__ import annotations

from countlens.plans import models, streams, words  # noqa: F401
from countlens.plans.registry import QUERIES, SQL


def queries() -> dict:
    return dict(QUERIES)


def oracle_sql() -> dict[str, str]:
    return dict(SQL)
