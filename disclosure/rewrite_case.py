"""Protection by conditional projection over one scan."""

from __future__ import annotations

from collections.abc import Iterable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession

from disclosure import rowfilter
from disclosure.catalog import MetadataStore
from disclosure.choices import InternalChoices
from disclosure.masks import mask
from disclosure.model import Condition, Principal, ProtectedTable, Verdict, any_of


@dataclass
class Resolved:
    """A scan with visibility columns attached, and what the principal may see of each data column."""

    table: ProtectedTable
    df: DataFrame
    columns: list[str]
    seen: dict[str, rowfilter.Seen]


def resolve(table: ProtectedTable, principal: Principal, store: MetadataStore, spark: SparkSession | None = None, policy_id: str | None = None, scan: DataFrame | None = None, only: Iterable[str] | None = None) -> Resolved:
    """Verdicts of the columns `only` (default: all) and of the key, with the choices that they need attached."""
    df = table.source(spark or store.spark) if scan is None else scan
    policy_id = policy_id or store.policy_for(principal)
    columns = table.data_columns(df)
    needed = set(columns if only is None else only) | set(table.key)
    verdicts: dict[str, tuple[Verdict, tuple[Condition, ...]]] = {c: store.column_verdict(policy_id, principal, table.name, c) for c in columns if c in needed}
    used = list(dict.fromkeys(x for _, cs in verdicts.values() for x in cs))
    df, flags = (table.storage or InternalChoices()).attach(df, table, used) if used else (df, {})
    seen = {c: (v, any_of([flags[x] for x in cs]) if v is Verdict.CONDITION else None) for c, (v, cs) in verdicts.items()}
    return Resolved(table, df, columns, seen)


def protect(
    table: ProtectedTable, principal: Principal, *, store: MetadataStore, spark: SparkSession | None = None, policy_id: str | None = None, semantics: str = "table",
    projected: Iterable[str] | None = None, columns: Iterable[str] | None = None, barrier: bool | str = "auto", placeholder: str = "null", empty_projection: str = "all", scan: DataFrame | None = None,
) -> DataFrame:
    """The table as a principal sees it: rows filtered first, then each column as it is, null, or null unless visible.

    `semantics`: "strict" keeps all rows, "table" those with a visible key, "query" those with a
    visible category among the `projected` columns. `barrier` also ties every mask to the row
    filter, so that a predicate which runs early sees nulls only; "auto" does so for choices outside
    the row. No shuffle but for such choices.
    """
    wanted = None if columns is None else list(columns)
    got = resolve(table, principal, store, spark, policy_id, scan, wanted)
    df = got.df
    keep: Column | None = None
    if semantics == "table":
        keep = rowfilter.table_filter([got.seen[k] for k in table.key])
    elif semantics == "query":
        if projected is None:
            raise ValueError("query semantics needs the projected columns")
        keep = rowfilter.query_filter([got.seen[c] for c in projected if c in got.seen], empty_projection)
    elif semantics != "strict":
        raise ValueError(f"unknown semantics {semantics!r}")
    shut = keep is not None and (barrier is True or barrier == "auto" and getattr(table.storage, "external", False))
    masked = []
    for name in wanted or got.columns:
        verdict, visible = got.seen[name]
        if shut and verdict is not Verdict.FORBID:
            visible = keep if visible is None else keep & visible
        masked += mask(name, df.schema[name].dataType, visible, verdict is Verdict.FORBID, placeholder)
    return (df if keep is None else df.where(keep)).select(*masked)
