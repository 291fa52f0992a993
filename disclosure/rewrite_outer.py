"""Protection by recomposing a table from one visible branch for each category."""

from __future__ import annotations

from collections.abc import Iterable
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from disclosure import rowfilter
from disclosure.catalog import MetadataStore
from disclosure.masks import hidden, quoted
from disclosure.model import PolicyError, Principal, ProtectedTable, Verdict
from disclosure.rewrite_case import Resolved, resolve


#: Rows up to which keys are compared by OR, which plans as nested loops.
NESTED_ROWS = 200_000


@dataclass
class Branch:
    """The columns of one category; `visible` None: unconditional."""

    columns: list[str]
    visible: Column | None


def plan_branches(got: Resolved, wanted: list[str], store: MetadataStore, policy_id: str) -> tuple[list[Branch], list[str]]:
    """Branches of the wanted columns, one a category, and the forbidden columns, which need none."""
    by: dict[str, Branch] = {}
    forbidden = []
    for c in wanted:
        verdict, visible = got.seen[c]
        if verdict is Verdict.FORBID:
            forbidden.append(c)
        else:
            by.setdefault(store.category_of(policy_id, got.table.name, c), Branch([], visible)).columns.append(c)
    return list(by.values()), forbidden


def _frames(got: Resolved, branches: list[Branch]) -> list[DataFrame]:
    """(raw key, columns) of each branch; the raw key is internal and never shown."""
    out = []
    for b in branches:
        df = got.df if b.visible is None else got.df.where(b.visible)
        out.append(df.select(*[quoted(k).alias(f"__k{i}") for i, k in enumerate(got.table.key)], *[quoted(c) for c in b.columns]))
    return out


def _setup(table, principal, store, spark, policy_id, wanted, projected):
    if not table.key:
        raise PolicyError(f"{table.name} has no key to recompose it by")
    policy_id = policy_id or store.policy_for(principal)
    got = resolve(table, principal, store, spark, policy_id)
    names = [c for c in got.columns if wanted is None or c in set(wanted)]
    used = [c for c in names if projected is None or c in set(projected)]
    return policy_id, got, names, used


def protect_table(table: ProtectedTable, principal: Principal, *, store: MetadataStore, spark: SparkSession | None = None, policy_id: str | None = None, projected: Iterable[str] | None = None, whole_schema: bool = False) -> DataFrame:
    """Table semantics: the visible keys, left-joined with each projected category's visible part.

    Same rows as the conditional projection for a unique key; one shuffle a branch, all on the key.
    Branches of columns that are not projected are left out, since Spark keeps unused left joins;
    with `whole_schema` these columns stay, as nulls.
    """
    policy_id, got, names, used = _setup(table, principal, store, spark, policy_id, None, projected)
    keys = [f"__k{i}" for i in range(len(table.key))]
    keep = rowfilter.table_filter([got.seen[k] for k in table.key])
    base = (got.df if keep is None else got.df.where(keep)).select(*[quoted(k).alias(f"__k{i}") for i, k in enumerate(table.key)])
    own = dict(zip(table.key, keys, strict=True))  # a visible row's key is visible, whatever its category
    branches, _ = plan_branches(got, [c for c in used if c not in own], store, policy_id)
    out = reduce(lambda left, right: left.join(right, keys, "left"), _frames(got, branches), base)
    held = {c for b in branches for c in b.columns}
    shown = names if whole_schema else used
    return out.select(*[F.col(own[c]).alias(c) if c in own else quoted(c) if c in held else hidden(c, got.df.schema[c].dataType) for c in shown])


def protect_query(table: ProtectedTable, principal: Principal, *, store: MetadataStore, spark: SparkSession | None = None, policy_id: str | None = None, projected: Iterable[str], key_match: str = "coalesce", empty_projection: str = "all") -> DataFrame:
    """Query semantics: full outer join of the projected categories' visible parts.

    `key_match="coalesce"` joins on the coalesced key, by sort-merge; `"any"` compares with every
    earlier key by OR, which plans as nested loops and serves as a baseline; for a unique key both
    give the same rows, so a table of more than NESTED_ROWS is joined on the coalesced key.
    """
    wanted = list(projected)
    policy_id, got, names, used = _setup(table, principal, store, spark, policy_id, wanted, wanted)
    keys = [f"__k{i}" for i in range(len(table.key))]
    branches, _ = plan_branches(got, used, store, policy_id)
    frames = _frames(got, branches)
    if not frames:
        kept = got.df if not wanted and empty_projection == "all" else got.df.limit(0)
        return kept.select(*[hidden(c, got.df.schema[c].dataType) for c in used])
    if key_match == "any" and got.df.limit(NESTED_ROWS + 1).count() > NESTED_ROWS:
        key_match = "coalesce"
    if key_match == "coalesce":
        out = reduce(lambda left, right: left.join(right, keys, "full"), frames)
    elif key_match == "any":
        renamed = [f.withColumnsRenamed({k: f"{k}_{n}" for k in keys}) for n, f in enumerate(frames)]
        out = renamed[0]
        for n, right in enumerate(renamed[1:], 1):
            met = [reduce(Column.__and__, [F.col(f"{k}_{m}") == F.col(f"{k}_{n}") for k in keys]) for m in range(n)]
            out = out.join(right, reduce(Column.__or__, met), "full")
    else:
        raise ValueError(f"unknown key match {key_match!r}")
    held = {c for b in branches for c in b.columns}
    return out.select(*[quoted(c) if c in held else hidden(c, got.df.schema[c].dataType) for c in names])
