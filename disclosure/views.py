"""Privacy views: eager, lazy and materialised, with the map that redirects to them."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from disclosure.catalog import VIEW_SCHEMA, MetadataStore
from disclosure.model import PolicyError, Principal
from disclosure.rewrite_case import protect


class Views:
    """Protected tables of principals, built once for each policy version."""

    def __init__(self, store: MetadataStore, spark: SparkSession | None = None):
        self.store, self.spark = store, spark or store.spark
        self._frames: dict[tuple, DataFrame] = {}
        self._stored: dict[tuple, dict] = {}

    def _key(self, table: str, principal: Principal, policy_id: str | None, semantics: str) -> tuple:
        return (policy_id or self.store.policy_for(principal), principal, table.lower(), semantics)

    def get_or_create(self, table: str, principal: Principal, policy_id: str | None = None, semantics: str = "table", spark: SparkSession | None = None) -> DataFrame:
        """Lazy: the view of a table, built at first use under the present policy version."""
        session = spark or self.spark
        key = (*self._key(table, principal, policy_id, semantics), self.store.policy_version(), id(session))
        if key not in self._frames:
            self._frames[key] = protect(self.store.tables[table.lower()], principal, store=self.store, spark=session, policy_id=policy_id, semantics=semantics)
        return self._frames[key]

    def create_view(self, table: str, principal: Principal, policy_id: str | None = None, semantics: str = "table") -> str:
        """A named temporary view of the table for one principal."""
        pid = policy_id or self.store.policy_for(principal)
        name = "__".join([*pid.split(), principal.purpose, principal.recipient, table, semantics]).replace("-", "_")
        self.get_or_create(table, principal, policy_id, semantics).createOrReplaceTempView(name)
        return name

    def install_all(self, policy_id: str, semantics: str = "table") -> DataFrame:
        """Eager: every view of a policy; returns the map from (policy, purpose, recipient, table) to view."""
        policy = self.store.donor_policies()[policy_id]
        pairs = sorted({(r.purpose, r.recipient) for r in policy.rules})
        tables = sorted({t for t, _ in policy.categories if self.store.tables[t].key or semantics != "table"})
        rows = [(policy_id, p, r, t, self.create_view(t, Principal(p, r), policy_id, semantics), "eager", self.store.policy_version()) for p, r in pairs for t in tables]
        return self.spark.createDataFrame(rows, VIEW_SCHEMA)

    def redirect(self, spark: SparkSession, principal: Principal, policy_id: str | None = None, semantics: str = "table") -> None:
        """In a session of its own, let every table name mean the principal's view."""
        for name, table in self.store.tables.items():
            if table.key or semantics != "table":
                self.get_or_create(name, principal, policy_id, semantics, spark).createOrReplaceTempView(name)

    def drop_stale(self) -> int:
        """Forget views of earlier policy versions."""
        now = self.store.policy_version()
        old = [k for k in self._frames if k[-2] != now]
        for k in old:
            del self._frames[k]
        return len(old)

    # --- materialised

    def materialize(self, table: str, principal: Principal, path: str, *, policy_id: str | None = None, semantics: str = "table", cluster_by: tuple[str, ...] = (), partition_by: tuple[str, ...] = (), snapshot: Callable[[], str] | None = None) -> DataFrame:
        """Store the view; later reads neither mask nor filter. `snapshot` names the state of data and choices."""
        df = self.get_or_create(table, principal, policy_id, semantics)
        if cluster_by:
            df = df.repartitionByRange(*[F.col(c) for c in cluster_by]).sortWithinPartitions(*cluster_by)
        writer = df.write.mode("overwrite")
        (writer.partitionBy(*partition_by) if partition_by else writer).parquet(path)
        self._stored[self._key(table, principal, policy_id, semantics)] = {"path": path, "version": self.store.policy_version(), "snapshot": snapshot() if snapshot else "", "how": snapshot, "cluster": cluster_by, "partition": partition_by}
        return self.read(table, principal, policy_id, semantics)

    def read(self, table: str, principal: Principal, policy_id: str | None = None, semantics: str = "table") -> DataFrame:
        """The stored view; refused where policy, data or choices have changed since, so that no withdrawn choice shows."""
        held = self._stored.get(self._key(table, principal, policy_id, semantics))
        if held is None:
            raise PolicyError("the view is not stored")
        if held["version"] != self.store.policy_version() or held["how"] and held["how"]() != held["snapshot"]:
            raise PolicyError("the stored view is stale; refresh it")
        return self.spark.read.schema(self.get_or_create(table, principal, policy_id, semantics).schema).parquet(held["path"])

    def refresh(self, table: str, principal: Principal, *, policy_id: str | None = None, semantics: str = "table", mode: str = "full", changed=None) -> DataFrame:
        """Write the stored view anew: whole, or only the partitions that the condition `changed` picks."""
        held = self._stored[self._key(table, principal, policy_id, semantics)]
        if mode == "full":
            return self.materialize(table, principal, held["path"], policy_id=policy_id, semantics=semantics, cluster_by=held["cluster"], partition_by=held["partition"], snapshot=held["how"])
        if mode != "partition" or not held["partition"]:
            raise ValueError("a partition refresh needs a view stored by partition")
        fresh = self.get_or_create(table, principal, policy_id, semantics).where(changed)
        fresh.write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy(*held["partition"]).parquet(held["path"])
        held |= {"version": self.store.policy_version(), "snapshot": held["how"]() if held["how"] else ""}
        return self.read(table, principal, policy_id, semantics)
