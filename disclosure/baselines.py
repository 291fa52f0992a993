"""What the engine is compared with."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, Row, SparkSession

from disclosure.catalog import MetadataStore
from disclosure.masks import mask, quoted
from disclosure.model import PolicyError, Principal, ProtectedTable, Verdict, all_of
from disclosure.rewrite_case import protect, resolve


def raw(spark: SparkSession, sources: dict[str, Callable[[SparkSession], DataFrame]], text: str) -> DataFrame:
    """The query as it is, over unprotected tables, in a session of its own (F1)."""
    session = spark.newSession()
    for key in ("spark.sql.session.timeZone", "spark.sql.shuffle.partitions"):
        session.conf.set(key, spark.conf.get(key))
    for name, source in sources.items():
        source(session).createOrReplaceTempView(name)
    return session.sql(text)


def post_mask(table: ProtectedTable, principal: Principal, predicate, columns: list[str], *, store: MetadataStore) -> DataFrame:
    """Application level, filter first and mask the result (F2). It leaks: a row's presence proves the predicate."""
    got = resolve(table, principal, store)
    masked = []
    for c in columns:
        verdict, visible = got.seen[c]
        masked += mask(c, got.df.schema[c].dataType, visible, verdict is Verdict.FORBID)
    return got.df.where(predicate).select(*masked)


def leaked_rows(table: ProtectedTable, principal: Principal, predicate, column: str, *, store: MetadataStore) -> DataFrame:
    """Keys of rows that F2 returns although the cell that the predicate tests is hidden."""
    got = resolve(table, principal, store)
    verdict, visible = got.seen[column]
    if verdict is Verdict.ALLOW:
        return got.df.limit(0).select(*table.key)
    hidden = all_of([predicate]) if visible is None else predicate & ~visible
    return got.df.where(hidden).select(*[quoted(k) for k in table.key])


def fetch_all(table: ProtectedTable, principal: Principal, test: Callable[[Row], bool], *, store: MetadataStore, most_rows: int = 1_000_000) -> tuple[Iterator[Row], Callable[[], int]]:
    """Application level, fetch everything visible and evaluate outside (F3): no leak, but all rows move to the driver.

    Refused above `most_rows`, since it exists for comparison only. Returns the rows and a counter of rows moved.
    """
    df = protect(table, principal, store=store, semantics="table")
    if df.limit(most_rows + 1).count() > most_rows:
        raise PolicyError(f"more than {most_rows} rows would move to the driver")
    moved = [0]

    def rows() -> Iterator[Row]:
        for row in df.toLocalIterator():
            moved[0] += 1
            if test(row):
                yield row

    return rows(), lambda: moved[0]


def fetch_elsewhere(table: ProtectedTable, principal: Principal, test: Callable[[pd.DataFrame], pd.Series], *, store: MetadataStore) -> DataFrame:
    """F3 at any size: every visible row moves out of the engine, to application processes beside the executors, which evaluate there."""
    df = protect(table, principal, store=store, semantics="table")

    def evaluate(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            yield batch[test(batch).fillna(False).astype(bool)]

    return df.mapInPandas(evaluate, df.schema)


def decompose(table: ProtectedTable, principal: Principal, *, store: MetadataStore) -> dict[str, DataFrame]:
    """One relation for each category with its key and visible cells, as multilevel systems store them."""
    policy_id = store.policy_for(principal)
    got = resolve(table, principal, store)
    out: dict[str, DataFrame] = {}
    for c in got.columns:
        level = store.category_of(policy_id, table.name, c)
        verdict, visible = got.seen[c]
        if verdict is Verdict.FORBID or level in out:
            continue
        mine = [x for x in got.columns if store.category_of(policy_id, table.name, x) == level]
        df = got.df if visible is None else got.df.where(visible)
        out[level] = df.select(*[quoted(k).alias(f"__{k}") for k in table.key], *[quoted(x) for x in mine])
    return out


def recompose(parts: dict[str, DataFrame], table: ProtectedTable, key_levels: list[str]) -> DataFrame:
    """Left joins of the other levels onto rows whose key level is present; rows without it are added by union in strict use."""
    raw_keys = [f"__{k}" for k in table.key]
    base = parts[key_levels[0]]
    for level in key_levels[1:]:
        base = base.join(parts[level], raw_keys)
    for level, part in parts.items():
        if level not in key_levels:
            base = base.join(part, raw_keys, "left")
    return base.drop(*raw_keys)
