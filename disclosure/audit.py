"""Disclosure log and checks of changes (§2.N)."""

from __future__ import annotations

import hashlib
import time

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from disclosure.catalog import MetadataStore
from disclosure.masks import quoted
from disclosure.model import PolicyError, Principal, ProtectedTable, Rule, Verdict, all_of, any_of
from disclosure.rewrite_case import resolve

SCHEMA = "at double, app string, purpose string, recipient string, policy_id string, query_hash string, table_name string, column_name string, verdict string"


class AuditLog:
    """Which principal's query could see which columns; append-only Parquet, one small file a query."""

    def __init__(self, spark: SparkSession, path: str):
        self.spark, self.path = spark, path

    def record(self, app: str | None, who: Principal, policy_id: str, text: str, columns: dict[str, set[str]] | None, store: MetadataStore) -> None:
        """A query whose columns cannot be told is logged with all columns unknown (null)."""
        digest = hashlib.sha256(text.encode()).hexdigest()
        head = (time.time(), app, who.purpose, who.recipient, policy_id, digest)
        rows = [(*head, t, c, store.column_verdict(policy_id, who, t, c)[0].value) for t, cs in (columns or {}).items() for c in sorted(cs)] or [(*head, None, None, None)]
        self.spark.createDataFrame(rows, SCHEMA).coalesce(1).write.mode("append").parquet(self.path)

    def record_all(self, asked: DataFrame, store: MetadataStore) -> None:
        """Log many requests `asked(at, app, text, table_name, column_name)` at once; those of unknown applications are not logged.

        A column without a category is forbidden.
        """
        cells = ["policy_id", "purpose", "recipient", "table_name", "column_name"]
        known = asked.join(F.broadcast(store.as_dataframes()["app_context"]), "app").join(F.broadcast(store.verdict_matrix()), cells, "left")
        rows = known.select("at", "app", "purpose", "recipient", "policy_id", F.sha2("text", 256).alias("query_hash"), "table_name", "column_name", F.coalesce("verdict", F.lit(Verdict.FORBID.value)).alias("verdict"))
        rows.write.mode("append").parquet(self.path)

    def report(self) -> DataFrame:
        """Queries and principals by column."""
        log = self.spark.read.schema(SCHEMA).parquet(self.path)
        return log.groupBy("table_name", "column_name", "purpose", "recipient", "verdict").agg(F.count("*").alias("n_queries"), F.max("at").alias("last_at"))


def guard_update(table: ProtectedTable, principal: Principal, columns: list[str], changed: DataFrame, *, store: MetadataStore) -> DataFrame:
    """Rows of `changed(key...)` that the principal may write: all named cells, and the key, are visible to it."""
    got = resolve(table, principal, store, only=columns)
    if any(got.seen[c][0] is Verdict.FORBID for c in {*columns, *table.key}):
        raise PolicyError("a column may not be changed by this principal")
    tests = [got.seen[c][1] for c in {*columns, *table.key} if got.seen[c][1] is not None]
    allowed = (got.df.where(all_of(tests)) if tests else got.df).select(*[quoted(k) for k in table.key])
    return changed.join(allowed, list(table.key), "left_semi")


def versioned_condition(store: MetadataStore, principal: Principal, table: str, column: str, versions: dict[int, str], version_column: str = "policy_version"):
    """Visibility of a column under the policy that was in force when its row was collected.

    `versions` maps the row's version number to a policy; conditions must be on the row's own columns.
    """
    tests = []
    for number, policy_id in versions.items():
        verdict, conditions = store.column_verdict(policy_id, principal, table, column)
        if verdict is Verdict.FORBID:
            continue
        here = F.col(version_column) == number
        tests.append(here if verdict is Verdict.ALLOW else here & any_of([c.to_column(lambda _, name: quoted(name)) for c in conditions]))
    return any_of(tests)


def revoke(rules: tuple[Rule, ...], category: str, principal: Principal) -> tuple[Rule, ...]:
    """Rules without those that grant a category to a principal."""
    return tuple(r for r in rules if not (r.category == category and (r.purpose, r.recipient) == (principal.purpose, principal.recipient)))
