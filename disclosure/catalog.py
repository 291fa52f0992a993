"""Policy metadata: installation, lookups and verdicts."""

from __future__ import annotations

import json
import uuid
from collections import defaultdict

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from disclosure.model import Condition, Policy, PolicyError, Principal, ProtectedTable, Rule, Verdict

RULE_SCHEMA = "policy_id string, purpose string, recipient string, category string, cond_table string, cond_column string, cond_op string, cond_value string, choice_key string, polarity string"
CATEGORY_SCHEMA = "policy_id string, table_name string, column_name string, category string"
APP_SCHEMA = "app string, policy_id string, purpose string, recipient string"
VIEW_SCHEMA = "policy_id string, purpose string, recipient string, table_name string, view_name string, kind string, policy_version long"


class MetadataStore:
    """Rules, categories and application contexts; held as small tables, looked up in driver dictionaries.

    `path` keeps the tables as Parquet apart from the data; `jdbc_url` reads them from a database.
    Each change gives a new policy version, on which all caches depend.
    """

    def __init__(self, spark: SparkSession, path: str | None = None, jdbc_url: str | None = None):
        self.spark, self.path, self.jdbc_url = spark, path, jdbc_url
        self.tables: dict[str, ProtectedTable] = {}
        self._policies: dict[str, Policy] = {}
        self._grants: dict[tuple, list[Condition | None]] = {}
        self._apps: dict[str, tuple[str, Principal]] = {}
        self._version = 0

    # --- installation

    def register_table(self, table: ProtectedTable) -> None:
        self.tables[table.name.lower()] = table
        self._version += 1

    def register_app(self, app: str, policy_id: str, principal: Principal) -> None:
        if policy_id not in self._policies:
            raise PolicyError(f"no policy {policy_id!r}")
        self._apps[app] = (policy_id, principal)
        self._version += 1

    def install_policy(self, policy: Policy, *, check_key: bool = True, allow_unmapped_key: bool = False) -> None:
        """Validate and store: categories exist, conditions are whole, keys are mapped and unique."""
        named = set(policy.categories.values())
        for rule in policy.rules:
            if rule.policy_id != policy.policy_id:
                raise PolicyError("a rule names another policy")
            if rule.category not in named:
                raise PolicyError(f"no column has category {rule.category!r}")
            c = rule.condition
            if c is not None and not (c.table and c.column and c.op and (c.value is not None or c.op == "is null")):
                raise PolicyError(f"partly filled condition in category {rule.category!r}")
        for name in {t for t, _ in policy.categories}:
            table = self.tables.get(name)
            if table is None:
                raise PolicyError(f"table {name!r} is not registered")
            df = table.source(self.spark)
            unknown = {c for t, c in policy.categories if t == name} - set(table.data_columns(df))
            if unknown:
                raise PolicyError(f"{name} has no columns {sorted(unknown)}")
            unmapped = [k for k in table.key if (name, k) not in policy.categories]
            if policy.semantics == "table" and unmapped and not allow_unmapped_key:
                raise PolicyError(f"key columns {unmapped} of {name} have no category")
            if check_key and table.key and df.groupBy(*table.key).count().where("count > 1").limit(1).count():
                raise PolicyError(f"key of {name} is not unique")
        self._policies[policy.policy_id] = policy
        for app, principal in policy.apps.items():
            self._apps[app] = (policy.policy_id, principal)
        self._index()

    def drop_policy(self, policy_id: str) -> None:
        self._policies.pop(policy_id, None)
        self._apps = {a: x for a, x in self._apps.items() if x[0] != policy_id}
        self._index()

    def _index(self) -> None:
        grants = defaultdict(list)
        for policy in self._policies.values():
            for r in policy.rules:
                grants[(policy.policy_id, r.purpose, r.recipient, r.category)].append(r.condition)
        self._grants = dict(grants)
        self._version += 1

    # --- lookups

    def policy_version(self) -> int:
        return self._version

    def policies(self) -> list[str]:
        return sorted(self._policies)

    def category_of(self, policy_id: str, table: str, column: str) -> str | None:
        policy = self._policies.get(policy_id)
        return policy.categories.get((table.lower(), column)) if policy else None

    def verdict(self, policy_id: str, principal: Principal, table: str, category: str | None) -> Verdict:
        """No grant forbids; an unconditional grant allows; otherwise the conditions decide."""
        found = self._grants.get((policy_id, principal.purpose, principal.recipient, category)) if category else None
        if not found:
            return Verdict.FORBID
        return Verdict.ALLOW if None in found else Verdict.CONDITION

    def condition(self, policy_id: str, principal: Principal, table: str, category: str) -> tuple[Condition, ...]:
        """Conditions of which any one shows the category."""
        found = self._grants.get((policy_id, principal.purpose, principal.recipient, category), [])
        mine = [c for c in found if c is not None]
        return tuple(dict.fromkeys(mine))

    def column_verdict(self, policy_id: str, principal: Principal, table: str, column: str) -> tuple[Verdict, tuple[Condition, ...]]:
        category = self.category_of(policy_id, table, column)
        verdict = self.verdict(policy_id, principal, table, category)
        return verdict, self.condition(policy_id, principal, table, category) if verdict is Verdict.CONDITION else ()

    def principal_of(self, app: str) -> tuple[str, Principal]:
        if app not in self._apps:
            raise PolicyError(f"unknown application {app!r}")
        return self._apps[app]

    def policy_for(self, principal: Principal) -> str:
        """The one installed policy with rules for a principal; the first by name if none has."""
        have = sorted({k[0] for k in self._grants if k[1:3] == (principal.purpose, principal.recipient)})
        if len(have) > 1:
            raise PolicyError(f"several policies have rules for {principal}: {have}")
        return have[0] if have else (self.policies() or [""])[0]

    def donor_policies(self) -> dict[str, Policy]:
        return dict(self._policies)

    # --- tables

    def as_dataframes(self) -> dict[str, DataFrame]:
        """The metadata as tables; sizes follow the policy, never the data."""
        rules, categories = [], []
        for p in self._policies.values():
            for r in p.rules:
                c = r.condition
                rules.append((p.policy_id, r.purpose, r.recipient, r.category, *((c.table, c.column, c.op, json.dumps(c.value), ",".join(c.choice_key or ()) or None, c.polarity) if c else (None,) * 6)))
            categories += [(p.policy_id, t, col, cat) for (t, col), cat in p.categories.items()]
        apps = [(a, pid, pr.purpose, pr.recipient) for a, (pid, pr) in self._apps.items()]
        make = self.spark.createDataFrame
        return {"policy_rule": make(rules, RULE_SCHEMA), "category_map": make(categories, CATEGORY_SCHEMA), "app_context": make(apps, APP_SCHEMA)}

    def save(self, path: str | None = None) -> str:
        """Write all tables into a new version folder and name it in the pointer, so that readers see one or the other."""
        root = path or self.path
        version = uuid.uuid4().hex
        for name, df in self.as_dataframes().items():
            df.coalesce(1).write.parquet(f"{root}/{version}/{name}")
        self.spark.createDataFrame([(version,)], "version string").coalesce(1).write.mode("overwrite").parquet(f"{root}/current")
        return version

    def load(self, path: str | None = None) -> None:
        """Read what save wrote (or the same tables by JDBC); one collect of small tables."""
        root = path or self.path
        if self.jdbc_url:
            read = lambda n: self.spark.read.format("jdbc").options(url=self.jdbc_url, dbtable=n).load().collect()
        else:
            version = self.spark.read.parquet(f"{root}/current").first()["version"]
            read = lambda n: self.spark.read.parquet(f"{root}/{version}/{n}").collect()
        rules, categories = defaultdict(list), defaultdict(dict)
        for r in read("policy_rule"):
            value = json.loads(r["cond_value"]) if r["cond_value"] else None
            c = Condition(r["cond_table"], r["cond_column"], r["cond_op"], value, tuple(r["choice_key"].split(",")) if r["choice_key"] else None, r["polarity"]) if r["cond_column"] else None
            rules[r["policy_id"]].append(Rule(r["policy_id"], r["purpose"], r["recipient"], r["category"], c))
        for r in read("category_map"):
            categories[r["policy_id"]][(r["table_name"], r["column_name"])] = r["category"]
        self._policies = {p: Policy(p, tuple(rules[p]), dict(categories[p])) for p in {*rules, *categories}}
        self._apps = {r["app"]: (r["policy_id"], Principal(r["purpose"], r["recipient"])) for r in read("app_context")}
        self._index()

    def verdict_matrix(self) -> DataFrame:
        """Verdict of every principal that has a rule, for every mapped column, computed in SQL over the tables."""
        t = self.as_dataframes()
        pairs = t["policy_rule"].select("policy_id", "purpose", "recipient").distinct()
        cells = pairs.join(t["category_map"], "policy_id")
        grants = t["policy_rule"].groupBy("policy_id", "purpose", "recipient", "category").agg(F.max(F.col("cond_column").isNull()).alias("free"))
        verdict = F.when(F.col("free"), "allow").when(F.col("free").isNull(), "forbid").otherwise("condition")
        return cells.join(grants, ["policy_id", "purpose", "recipient", "category"], "left").select("policy_id", "purpose", "recipient", "table_name", "column_name", verdict.alias("verdict"))
