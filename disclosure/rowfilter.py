"""Row filters of table and query semantics."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

from disclosure.model import Verdict, all_of, any_of

#: Verdict and visibility of one category or column.
Seen = tuple[Verdict, Column | None]


def table_filter(keys: list[Seen]) -> Column | None:
    """Rows whose whole key is visible; None keeps all. A forbidden key column leaves nothing."""
    if any(v is Verdict.FORBID for v, _ in keys):
        return F.lit(False)
    tests = [c for v, c in keys if v is Verdict.CONDITION]
    return all_of(tests) if tests else None


def query_filter(projected: list[Seen], empty_projection: str = "all") -> Column | None:
    """Rows with some projected category visible; None keeps all.

    With no projected column at all (T3) `empty_projection="all"` keeps all rows, `"none"` drops all.
    """
    if not projected:
        return None if empty_projection == "all" else F.lit(False)
    if any(v is Verdict.ALLOW for v, _ in projected):
        return None
    tests = [c for v, c in projected if v is Verdict.CONDITION]
    return any_of(tests) if tests else F.lit(False)
