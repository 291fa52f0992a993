"""Every query of the engine with its SQL."""

from __future__ import annotations

from disclosure.plans import framequeries, sqlqueries


def queries() -> dict:
    out = {name: q.run for name, q in sqlqueries.QUERIES.items()}
    return out | framequeries.QUERIES


def oracle_sql() -> dict[str, str]:
    out = {name: q.sql() for name, q in sqlqueries.QUERIES.items() if q.has_oracle}
    return out | framequeries.ORACLES
