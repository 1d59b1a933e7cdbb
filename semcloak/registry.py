"""Names of all registered queries and their DuckDB oracles."""

from __future__ import annotations

from semcloak.plans import maps, model, operators, surface, workloads  # noqa: F401  (they register their queries)
from semcloak.plans.catalog import ORACLES, QUERIES


def queries() -> dict:
    return dict(QUERIES)


def oracle_sql() -> dict:
    return dict(ORACLES)
