"""The three semantics over single tables, and the discard of query semantics."""

from __future__ import annotations

from collections.abc import Iterable

from pyspark.sql import DataFrame

from disclosure.catalog import MetadataStore
from disclosure.masks import quoted
from disclosure.model import Principal, ProtectedTable, any_of
from disclosure.rewrite_case import protect


def strict(table: ProtectedTable, principal: Principal, *, store: MetadataStore, **more) -> DataFrame:
    """As many rows as the table, hidden cells null; a bag, so masked rows may coincide."""
    return protect(table, principal, store=store, semantics="strict", **more)


def table(tbl: ProtectedTable, principal: Principal, *, store: MetadataStore, **more) -> DataFrame:
    """Rows with a visible key, hidden cells null."""
    return protect(tbl, principal, store=store, semantics="table", **more)


def discard_all_null(df: DataFrame) -> DataFrame:
    """Result rows with some field that is not null; NaN is a value. A result without columns stays as it is."""
    if not df.columns:
        return df
    # positions, since a result may have several columns of one name
    unique = df.toDF(*[f"__c{i}" for i in range(len(df.columns))])
    return unique.where(any_of([quoted(c).isNotNull() for c in unique.columns])).toDF(*df.columns)


def projection(tbl: ProtectedTable, principal: Principal, columns: Iterable[str], *, store: MetadataStore, mode: str = "definition", **more) -> DataFrame:
    """Query semantics of a projection: "definition" discards null results of the strict table, "prefilter"
    filters rows by the projected categories first, "auto" does both (they agree for projections)."""
    wanted = list(columns)
    if mode == "definition":
        return discard_all_null(strict(tbl, principal, store=store, **more).select(*wanted))
    got = protect(tbl, principal, store=store, semantics="query", projected=wanted, **more).select(*wanted)
    return got if mode == "prefilter" else discard_all_null(got)
