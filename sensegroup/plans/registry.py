"""All queries of the engine and the SQL that checks them."""

from __future__ import annotations

from . import oracles, queries as registered
from .workloads import flagship  # noqa: F401


def queries() -> dict:
    return registered.queries()


def oracle_sql() -> dict:
    return oracles.oracle_sql()
