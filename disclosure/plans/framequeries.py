"""Queries that are built from DataFrames: metadata, layouts, views, workloads, baselines, streams."""

from __future__ import annotations

import uuid
from functools import reduce

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf, udf

from disclosure import audit, baselines, choices, demo, measures, streaming, synth, views, workloads
from disclosure.catalog import MetadataStore
from disclosure.model import Condition, Policy, Principal, ProtectedTable, Rule, Verdict
from disclosure.operators import asof_join, interval_join, range_join
from disclosure.plans import oracle
from disclosure.plans.sqlqueries import enforced, store_of
from disclosure.rewrite_case import protect, resolve
from disclosure.rewrite_outer import protect_query
from disclosure.semantics import discard_all_null, projection
from disclosure.session import EnforcedSession
from disclosure.sources import given, shared_root
from disclosure.synth import choice_sql as h

QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    """Register a function of (spark, sf_dir) under a name, with its SQL."""

    def add(f):
        QUERIES[name] = f
        if sql is not None:
            ORACLES[name] = sql
        return f

    return add


def _strict(table: str, columns: str, **more) -> str:
    return oracle.over((table,), f"SELECT {columns} FROM {{{table}}}", **more)


def scratch(spark: SparkSession, tag: str) -> str:
    """A fresh path in the folder that the cluster shares; in tests, a temporary one. Removed when the driver ends."""
    path = f"{shared_root(spark)}/{tag}-{uuid.uuid4().hex}"
    jvm = spark.sparkContext._jvm
    target = jvm.org.apache.hadoop.fs.Path(path)
    target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).deleteOnExit(target)
    return path


# --- metadata (A)

_RULE_ROWS = ", ".join(
    f"('{r.purpose}', '{r.recipient}', '{r.category}', {'NULL' if r.condition is None else repr(r.condition.column)})" for r in demo.rules()
)
_CATEGORY_ROWS = ", ".join(f"('{t}', '{c}', '{k}')" for t, cats in demo.CATEGORIES.items() for k, cols in cats.items() for c in cols)


_CELLS = [(t, c, k) for t, cats in demo.CATEGORIES.items() for k, cols in cats.items() for c in cols]
_CATEGORY_SQL = " UNION ALL ".join(f"SELECT '{t}' AS table_name, '{c}' AS column_name, '{k}' AS category, count({c}) AS n_values FROM {t}" for t, c, k in _CELLS)


def _where(test) -> str:
    return {True: "TRUE", False: "FALSE"}.get(test, test)


def _seen(app: str, table: str, column: str) -> str:
    """SQL test of what an application may see of a column; `#` stands for the rows."""
    return _where(oracle.SEEN[app].get(table, {}).get(column, False))


def _counts(df: DataFrame, counts: dict, **head: str) -> DataFrame:
    """One row (head..., name, n) for each named count, by one aggregate over the whole of `df`."""
    made = df.agg(*[n.alias(f"n{i}") for i, n in enumerate(counts.values())])
    each = F.explode(F.array(*[F.struct(F.lit(name).alias("name"), F.col(f"n{i}").alias("n")) for i, name in enumerate(counts)])).alias("x")
    return made.select(*[F.lit(v).alias(k) for k, v in head.items()], each).select(*head, "x.name", "x.n")


def _values(spark, sf_dir) -> DataFrame:
    """(table_name, column_name, n_values) of every column of the given tables that has a category."""
    columns = {t: [c for cols in cats.values() for c in cols] for t, cats in demo.CATEGORIES.items() if cats}
    parts = [_counts(given(spark, sf_dir, t), {c: F.count(c) for c in cols}, table_name=t) for t, cols in columns.items()]
    return reduce(DataFrame.unionByName, parts).toDF("table_name", "column_name", "n_values")


_APP_OF = {(p.purpose, p.recipient): app for app, p in demo.APPS.items()}
_RULE_SQL = " UNION ALL ".join(
    f"SELECT '{r.purpose}' AS purpose, '{r.recipient}' AS recipient, '{r.category}' AS category, {'CAST(NULL AS VARCHAR)' if r.condition is None else repr(r.condition.column)} AS cond_column, count(*) AS n_rows FROM {t} WHERE {_seen(_APP_OF[r.purpose, r.recipient], t, c)}"
    for r in demo.rules() for t, c in [next((t, c) for t, c, k in _CELLS if k == r.category)]
)


@query("meta_rules", _RULE_SQL)
def meta_rules(spark, sf_dir):
    """The rules, with the rows of the given tables that each shows."""
    store = store_of(spark, sf_dir)
    parts = []
    for who in demo.APPS.values():
        for t, cats in demo.CATEGORIES.items():
            got = resolve(store.tables[t], who, store)
            seen = {k: got.seen[cols[0]] for k, cols in cats.items()}
            counts = {k: F.count("*") if verdict is Verdict.ALLOW else F.count_if(test) for k, (verdict, test) in seen.items() if verdict is not Verdict.FORBID}
            if counts:
                parts.append(_counts(got.df, counts, purpose=who.purpose, recipient=who.recipient))
    shown = reduce(DataFrame.unionByName, parts).toDF("purpose", "recipient", "category", "n_rows")
    return store.as_dataframes()["policy_rule"].join(shown, ["purpose", "recipient", "category"]).select("purpose", "recipient", "category", "cond_column", "n_rows")


@query("meta_categories", _CATEGORY_SQL)
def meta_categories(spark, sf_dir):
    """The category map, with the values of the given tables that each entry covers."""
    return store_of(spark, sf_dir).as_dataframes()["category_map"].join(_values(spark, sf_dir), ["table_name", "column_name"]).select("table_name", "column_name", "category", "n_values")


@query("resolve_categories", _CATEGORY_SQL)
def resolve_categories(spark, sf_dir):
    """The category of every column of the given tables, by lookup, with the values that it covers."""
    store = store_of(spark, sf_dir)
    rows = [(t, c, store.category_of(demo.POLICY, t, c)) for t, table in store.tables.items() for c in table.data_columns(table.source(spark)) if store.category_of(demo.POLICY, t, c)]
    found = spark.createDataFrame(rows, "table_name string, column_name string, category string")
    return found.join(_values(spark, sf_dir), ["table_name", "column_name"]).select("table_name", "column_name", "category", "n_values")


_SHOWN_SQL = " UNION ALL ".join(
    f"SELECT '{p.purpose}' AS purpose, '{p.recipient}' AS recipient, '{t}' AS table_name, '{c}' AS column_name, count(*) AS n_shown FROM {t} WHERE {c} IS NOT NULL AND {_seen(app, t, c)}"
    for app, p in demo.APPS.items() for t, c, _ in _CELLS
)


@query(
    "resolve_verdicts",
    f"""WITH r AS (SELECT * FROM (VALUES {_RULE_ROWS}) v(purpose, recipient, category, cond)), c AS (SELECT * FROM (VALUES {_CATEGORY_ROWS}) w(table_name, column_name, category)),
p AS (SELECT DISTINCT purpose, recipient FROM r), n AS ({_SHOWN_SQL}), m AS (
SELECT p.purpose, p.recipient, c.table_name, c.column_name, CASE WHEN count(r.category) = 0 THEN 'forbid' WHEN count(*) FILTER (WHERE r.category IS NOT NULL AND r.cond IS NULL) > 0 THEN 'allow' ELSE 'condition' END AS verdict
FROM p CROSS JOIN c LEFT JOIN r ON r.purpose = p.purpose AND r.recipient = p.recipient AND r.category = c.category GROUP BY 1, 2, 3, 4)
SELECT purpose, recipient, table_name, column_name, verdict, n_shown FROM m JOIN n USING (purpose, recipient, table_name, column_name)""",
)
def resolve_verdicts(spark, sf_dir):
    """The verdict of every principal and column, with the values of the given tables that it shows."""
    store = store_of(spark, sf_dir)
    parts = []
    for who in demo.APPS.values():
        for t, cats in demo.CATEGORIES.items():
            if cats:
                df = protect(store.tables[t], who, store=store, semantics="strict")
                parts.append(_counts(df, {c: F.count(c) for cols in cats.values() for c in cols}, purpose=who.purpose, recipient=who.recipient, table_name=t))
    shown = reduce(DataFrame.unionByName, parts).toDF("purpose", "recipient", "table_name", "column_name", "n_shown")
    return store.verdict_matrix().drop("policy_id").join(shown, ["purpose", "recipient", "table_name", "column_name"])


def _store(spark, sf_dir, extra_rules=(), replace=None) -> MetadataStore:
    return demo.store(spark, sf_dir, replace=replace, extra=tuple(extra_rules))


@query("multi_rule_union", f"SELECT c_custkey, CASE WHEN {h('c_custkey', 2, 50)} OR {h('c_custkey', 5, 10)} THEN c_name END AS c_name FROM customer WHERE {h('c_custkey', 3, 90)}")
def multi_rule_union(spark, sf_dir):
    more = Rule(demo.POLICY, demo.CHARITY.purpose, demo.CHARITY.recipient, "personal", Condition("customer", "contact_choice", "=", 1))
    store = _store(spark, sf_dir, [more])
    return protect(store.tables["customer"], demo.CHARITY, store=store).select("c_custkey", "c_name")


_CONDITIONS = [("eq", "c_nationkey", "=", 7, "c_nationkey = 7"), ("ne", "c_nationkey", "<>", 7, "c_nationkey <> 7"), ("lt", "c_acctbal", "<", 100.0, "c_acctbal < 100"), ("le", "c_nationkey", "<=", 3, "c_nationkey <= 3"), ("gt", "c_acctbal", ">", 5000.0, "c_acctbal > 5000"), ("ge", "c_nationkey", ">=", 20, "c_nationkey >= 20"), ("in", "c_mktsegment", "in", ("BUILDING", "MACHINERY"), "c_mktsegment IN ('BUILDING', 'MACHINERY')"), ("bt", "c_acctbal", "between", (0.0, 1000.0), "c_acctbal BETWEEN 0 AND 1000"), ("lk", "c_name", "like", "%7", "c_name LIKE '%7'"), ("nu", "c_name", "is null", None, "c_name IS NULL")]


@query("cond_each_operator", "SELECT c_custkey, " + ", ".join(f"CASE WHEN {sql} THEN c_custkey END AS v_{n}" for n, *_, sql in _CONDITIONS) + " FROM customer")
def cond_each_operator(spark, sf_dir):
    df = given(spark, sf_dir, "customer")
    return df.select("c_custkey", *[F.when(Condition("customer", c, op, v).to_column(lambda _, x: F.col(x)), F.col("c_custkey")).alias(f"v_{n}") for n, c, op, v, _ in _CONDITIONS])


@query("deny_unknown_recipient", "SELECT CASE WHEN 1 = 0 THEN c_custkey END AS c_custkey, CASE WHEN 1 = 0 THEN c_name END AS c_name FROM customer")
def deny_unknown_recipient(spark, sf_dir):
    return enforced(spark, sf_dir, "strict").sql("SELECT c_custkey, c_name FROM customer", principal=Principal("solicitation", "stranger"))


@query("deny_unmapped_column", "SELECT c_custkey, CASE WHEN 1 = 0 THEN c_name END AS c_name FROM customer")
def deny_unmapped_column(spark, sf_dir):
    store = MetadataStore(spark)
    store.register_table(demo.protected(sf_dir, "customer"))
    store.install_policy(Policy("p", (Rule("p", "x", "y", "identity"),), {("customer", "c_custkey"): "identity"}), check_key=False)
    return protect(store.tables["customer"], Principal("x", "y"), store=store).select("c_custkey", "c_name")


@query("clause_syntax", oracle.over(("customer",), "SELECT c_custkey, c_name FROM {customer}", semantics="table"))
def clause_syntax(spark, sf_dir):
    return enforced(spark, sf_dir).sql("SELECT c_custkey, c_name FROM customer FOR PURPOSE solicitation RECIPIENT external_charity")


@query("two_policies", f"SELECT 'base' AS policy_id, c_custkey, CASE WHEN {h('c_custkey', 2, 50)} THEN c_name END AS c_name FROM customer WHERE {h('c_custkey', 3, 90)} UNION ALL SELECT 'open', c_custkey, c_name FROM customer")
def two_policies(spark, sf_dir):
    store = _store(spark, sf_dir)
    opened = Policy("open", tuple(Rule("open", demo.CHARITY.purpose, demo.CHARITY.recipient, c) for c in ("identity", "personal", "contact")), {("customer", c): k for k, cs in demo.CATEGORIES["customer"].items() for c in cs})
    store.install_policy(opened, check_key=False)
    each = [protect(store.tables["customer"], demo.CHARITY, store=store, policy_id=p).select(F.lit(p).alias("policy_id"), "c_custkey", "c_name") for p in (demo.POLICY, "open")]
    return each[0].unionByName(each[1])


@query("derived_key_choice", f"SELECT o_orderkey, CASE WHEN {h('o_orderkey', 7, 50)} OR {h('o_orderkey', 2, 50)} THEN 1 ELSE 0 END AS key_choice FROM orders")
def derived_key_choice(spark, sf_dir):
    df = demo.stored(spark, sf_dir, "orders")
    return df.select("o_orderkey", choices.derive_key_choice(df, ["link_choice", "commercial_choice"]).alias("key_choice"))


# --- semantics (B)


@query("withheld_flag", f"SELECT c_custkey, CASE WHEN {h('c_custkey', 2, 50)} THEN c_name END AS c_name, NOT ({h('c_custkey', 2, 50)}) AS c_name__withheld FROM customer WHERE {h('c_custkey', 3, 90)}")
def withheld_flag(spark, sf_dir):
    store = store_of(spark, sf_dir)
    return protect(store.tables["customer"], demo.CHARITY, store=store, placeholder="flag").select("c_custkey", "c_name", "c_name__withheld")


#: Choices of customers 0-3 for identity, personal and contact.
WORKED = [(0, 1, 1, 1), (1, 0, 0, 0), (2, 1, 0, 1), (3, 1, 1, 0)]
_WORKED = "w AS (SELECT c.*, v.i, v.p, v.t FROM customer c JOIN (VALUES (0, 1, 1, 1), (1, 0, 0, 0), (2, 1, 0, 1), (3, 1, 1, 0)) v(k, i, p, t) ON c.c_custkey = v.k)"
_WORKED_CELLS = "CASE WHEN i = 1 THEN c_custkey END AS c_custkey, CASE WHEN p = 1 THEN c_name END AS c_name, CASE WHEN p = 1 THEN c_acctbal END AS c_acctbal, CASE WHEN t = 1 THEN c_nationkey END AS c_nationkey, CASE WHEN t = 1 THEN c_mktsegment END AS c_mktsegment"


def worked(spark, sf_dir) -> tuple[MetadataStore, ProtectedTable]:
    def source(s):
        made = s.createDataFrame(WORKED, "k long, identity_choice int, personal_choice int, contact_choice int")
        return given(s, sf_dir, "customer").join(F.broadcast(made), F.col("c_custkey") == F.col("k")).drop("k")

    store = _store(spark, sf_dir, replace={"customer": lambda: demo.protected(sf_dir, "customer", source=source)})
    return store, store.tables["customer"]


@query("worked_strict", f"WITH {_WORKED} SELECT {_WORKED_CELLS} FROM w")
def worked_strict(spark, sf_dir):
    store, table = worked(spark, sf_dir)
    return protect(table, demo.CHARITY, store=store, semantics="strict")


@query("worked_table", f"WITH {_WORKED} SELECT {_WORKED_CELLS} FROM w WHERE i = 1")
def worked_table(spark, sf_dir):
    store, table = worked(spark, sf_dir)
    return protect(table, demo.CHARITY, store=store)


@query("worked_proj_table", f"WITH {_WORKED}, m AS (SELECT {_WORKED_CELLS} FROM w WHERE i = 1) SELECT c_name, c_acctbal FROM m")
def worked_proj_table(spark, sf_dir):
    return worked_table(spark, sf_dir).select("c_name", "c_acctbal")


@query("worked_proj_query", f"WITH {_WORKED}, m AS (SELECT {_WORKED_CELLS} FROM w) SELECT c_name, c_acctbal FROM m WHERE c_name IS NOT NULL OR c_acctbal IS NOT NULL")
def worked_proj_query(spark, sf_dir):
    store, table = worked(spark, sf_dir)
    return projection(table, demo.CHARITY, ["c_name", "c_acctbal"], store=store)


@query("key_forbidden_empty", oracle.over(("customer",), "SELECT c.c_custkey, p.c_custkey IS NOT NULL AS shown FROM customer c LEFT JOIN {customer} p ON p.c_custkey = c.c_custkey", "research_app", "table"))
def key_forbidden_empty(spark, sf_dir):
    """Every given customer, with whether research may see its row: the key is forbidden, so none is."""
    shown = enforced(spark, sf_dir, "table").sql("SELECT c_custkey, c_name, c_nationkey, c_acctbal, c_mktsegment FROM customer", app="research_app")
    return given(spark, sf_dir, "customer").select("c_custkey").join(shown.select("c_custkey", F.lit(True).alias("shown")), "c_custkey", "left").select("c_custkey", F.coalesce("shown", F.lit(False)).alias("shown"))


# --- rewrites (C)


@query("outer_query_literal", oracle.over(("customer",), "SELECT c_name, c_mktsegment FROM {customer}", keep=("c_name", "c_mktsegment")))
def outer_query_literal(spark, sf_dir):
    store = store_of(spark, sf_dir)
    return protect_query(store.tables["customer"], demo.CHARITY, store=store, projected=["c_name", "c_mktsegment"], key_match="any")


@query("decompose_recompose", oracle.over(("orders",), "SELECT o_orderkey, o_custkey, o_totalprice, o_orderdate FROM {orders}", semantics="table"))
def decompose_recompose(spark, sf_dir):
    store = store_of(spark, sf_dir)
    table = store.tables["orders"]
    return baselines.recompose(baselines.decompose(table, demo.CHARITY, store=store), table, ["order_identity"]).select("o_orderkey", "o_custkey", "o_totalprice", "o_orderdate")


# --- views (D)

_TABLE_CUSTOMER = oracle.over(("customer",), "SELECT c_custkey, c_name, c_nationkey, c_acctbal, c_mktsegment FROM {customer}", semantics="table")


@query("view_redirect", _TABLE_CUSTOMER)
def view_redirect(spark, sf_dir):
    session = spark.newSession()
    views.Views(store_of(spark, sf_dir), session).redirect(session, demo.CHARITY)
    return session.sql("SELECT c_custkey, c_name, c_nationkey, c_acctbal, c_mktsegment FROM customer")


@query("view_eager", _TABLE_CUSTOMER)
def view_eager(spark, sf_dir):
    held = views.Views(store_of(spark, sf_dir))
    row = held.install_all(demo.POLICY).where(f"table_name = 'customer' and recipient = '{demo.CHARITY.recipient}'").first()
    return spark.table(row["view_name"])


@query("view_lazy", _TABLE_CUSTOMER)
def view_lazy(spark, sf_dir):
    held = views.Views(store_of(spark, sf_dir))
    held.get_or_create("customer", demo.CHARITY)
    return held.get_or_create("customer", demo.CHARITY)


@query("view_map", " UNION ALL ".join(f"SELECT '{p.purpose}' AS purpose, '{p.recipient}' AS recipient, '{t}' AS table_name, count(*) AS n_rows FROM {t} WHERE {_seen(app, t, '#')}" for app, p in demo.APPS.items() for t, cats in demo.CATEGORIES.items() if cats and demo.KEYS[t]))
def view_map(spark, sf_dir):
    """The map of all views, with the rows of the given tables that each shows."""
    made = views.Views(store_of(spark, sf_dir)).install_all(demo.POLICY)
    counts = [_counts(spark.table(r.view_name), {r.view_name: F.count("*")}) for r in made.collect()]
    return made.join(reduce(DataFrame.unionByName, counts).toDF("view_name", "n_rows"), "view_name").select("purpose", "recipient", "table_name", "n_rows")


@query("view_materialized", _TABLE_CUSTOMER)
def view_materialized(spark, sf_dir):
    return views.Views(store_of(spark, sf_dir)).materialize("customer", demo.CHARITY, scratch(spark, "view"))


@query("view_refresh", _TABLE_CUSTOMER)
def view_refresh(spark, sf_dir):
    held, path = views.Views(store_of(spark, sf_dir)), scratch(spark, "view")
    held.materialize("customer", demo.CHARITY, path, partition_by=("c_nationkey",))
    return held.refresh("customer", demo.CHARITY, mode="partition", changed=F.col("c_nationkey") < 3)


# --- choice storage (E)

_LAYOUT_COLUMNS = "o_orderkey, o_custkey, o_totalprice, o_orderdate"
_LAYOUT = oracle.over(("orders",), f"SELECT {_LAYOUT_COLUMNS} FROM {{orders}}", semantics="table")
_NAMES = ["identity_choice", "link_choice", "commercial_choice"]
_IDS = {c: i for i, c in enumerate(_NAMES)}
_KEY = ("o_orderkey",)


def layout(spark, sf_dir, kind: str) -> DataFrame:
    """Orders under table semantics with the same choices stored in another way."""
    whole = lambda s: demo.stored(s, sf_dir, "orders")
    bare = lambda s: given(s, sf_dir, "orders")
    single = lambda: choices.to_single_external(whole(spark), _KEY, _NAMES, _IDS)
    made = {
        "internal": lambda: demo.protected(sf_dir, "orders"),
        "null_coded": lambda: demo.protected(sf_dir, "orders", source=lambda s: choices.to_null_coded(whole(s), _NAMES), storage=choices.InternalChoices(null_coded=True)),
        "multi": lambda: demo.protected(sf_dir, "orders", source=bare, hidden_columns=(), storage=choices.MultiExternal(_KEY, {c: (lambda c=c: choices.to_multi_external(whole(spark), _KEY, [c])[c]) for c in _NAMES})),
        "single": lambda: demo.protected(sf_dir, "orders", source=bare, hidden_columns=(), storage=choices.SingleExternal(_KEY, single, _IDS)),
        "folded": lambda: demo.protected(sf_dir, "orders", source=bare, hidden_columns=(), storage=choices.SingleExternal(_KEY, single, _IDS, folded=True)),
        "set": lambda: demo.protected(sf_dir, "orders", source=lambda s: choices.to_sets(whole(s), _NAMES, _IDS), hidden_columns=("choices",), storage=choices.SetChoices("choices", _IDS)),
        "set_external": lambda: demo.protected(sf_dir, "orders", source=bare, hidden_columns=(), storage=choices.SetChoices("choices", _IDS, lambda: choices.sets_from_single(single(), _KEY), _KEY)),
        "bitmap": lambda: demo.protected(sf_dir, "orders", source=lambda s: choices.to_bitmap(whole(s), _NAMES, _IDS), hidden_columns=("choice_bits",), storage=choices.BitmapChoices("choice_bits", _IDS)),
        "refusals": lambda: demo.protected(sf_dir, "orders", source=bare, hidden_columns=(), storage=choices.MultiExternal(_KEY, {c: (lambda c=c: choices.to_refusals(whole(spark), _KEY, [c])[c]) for c in _NAMES}, frozenset(_NAMES))),
    }[kind]
    store = _store(spark, sf_dir, replace={"orders": made})
    return protect(store.tables["orders"], demo.CHARITY, store=store).select(*_LAYOUT_COLUMNS.split(", "))


for _name, _kind in {
    "store_internal": "internal", "store_null_coded": "null_coded", "store_multi_external": "multi", "store_single_external": "single", "store_single_folded": "folded",
    "store_set_valued": "set", "store_set_external": "set_external", "store_bitmap": "bitmap", "store_opt_out": "refusals",
}.items():
    query(_name, _LAYOUT)(lambda spark, sf_dir, kind=_kind: layout(spark, sf_dir, kind))


@query("choice_view", oracle.over(("orders",), "SELECT o_orderkey, o_custkey, o_totalprice FROM {orders}", semantics="table"))
def choice_view(spark, sf_dir):
    whole = demo.stored(spark, sf_dir, "orders")
    held = choices.MultiExternal(_KEY, choices.to_multi_external(whole, _KEY, _NAMES))
    link, money = (Condition("orders", c, "=", 1) for c in _NAMES[1:])
    df, flags = choices.choice_view(given(spark, sf_dir, "orders"), demo.protected(sf_dir, "orders"), [Condition("orders", _NAMES[0], "=", 1)], [link, money], held)
    return df.select("o_orderkey", F.when(flags[link], F.col("o_custkey")).alias("o_custkey"), F.when(flags[money], F.col("o_totalprice")).alias("o_totalprice"))


@query("containment", f"SELECT o_orderkey FROM orders WHERE {h('o_orderkey', 7, 50)} AND {h('o_orderkey', 2, 50)}")
def containment(spark, sf_dir):
    return choices.to_sets(demo.stored(spark, sf_dir, "orders"), _NAMES, _IDS).where(choices.contains_all(F.col("choices"), [1, 2])).select("o_orderkey")


@query("unpivot_choices", " UNION ALL ".join(f"SELECT o_orderkey, {i} AS choice_id FROM orders WHERE {h('o_orderkey', m, p)}" for i, (m, p) in enumerate(((3, 90), (7, 50), (2, 50)))))
def unpivot_choices(spark, sf_dir):
    return choices.to_single_external(demo.stored(spark, sf_dir, "orders"), _KEY, _NAMES, _IDS)


@query("pivot_choices", f"SELECT * FROM (SELECT o_orderkey, CASE WHEN {h('o_orderkey', 3, 90)} THEN 1 ELSE 0 END AS identity_choice, CASE WHEN {h('o_orderkey', 7, 50)} THEN 1 ELSE 0 END AS link_choice, CASE WHEN {h('o_orderkey', 2, 50)} THEN 1 ELSE 0 END AS commercial_choice FROM orders) t WHERE identity_choice + link_choice + commercial_choice > 0")
def pivot_choices(spark, sf_dir):
    return choices.internal_from_single(unpivot_choices(spark, sf_dir), _KEY, _IDS)


# --- baselines and measures (F, G)


@query("baseline_post_mask", f"SELECT CASE WHEN {h('c_custkey', 2, 50)} THEN c_name END AS c_name, CASE WHEN {h('c_custkey', 2, 50)} THEN c_acctbal END AS c_acctbal FROM customer WHERE c_acctbal > 5000")
def baseline_post_mask(spark, sf_dir):
    store = store_of(spark, sf_dir)
    return baselines.post_mask(store.tables["customer"], demo.CHARITY, F.col("c_acctbal") > 5000, ["c_name", "c_acctbal"], store=store)


@query("leak_audit", f"SELECT c_custkey FROM customer WHERE c_acctbal > 5000 AND NOT ({h('c_custkey', 2, 50)})")
def leak_audit(spark, sf_dir):
    store = store_of(spark, sf_dir)
    return baselines.leaked_rows(store.tables["customer"], demo.CHARITY, F.col("c_acctbal") > 5000, "c_acctbal", store=store)


@query("baseline_fetch_all", oracle.over(("customer",), "SELECT c_custkey, c_acctbal FROM {customer} WHERE c_acctbal > 5000", semantics="table"))
def baseline_fetch_all(spark, sf_dir):
    store = store_of(spark, sf_dir)
    return baselines.fetch_elsewhere(store.tables["customer"], demo.CHARITY, lambda rows: rows.c_acctbal > 5000, store=store).select("c_custkey", "c_acctbal")


@query("selectivity_table", " UNION ALL ".join(f"SELECT '{n}' AS choice, round(avg(CASE WHEN {h('o_orderkey', m, p)} THEN 1.0 ELSE 0.0 END), 6) AS share FROM orders" for n, m, p in (("identity_choice", 3, 90), ("link_choice", 7, 50), ("commercial_choice", 2, 50))))
def selectivity_table(spark, sf_dir):
    df = demo.stored(spark, sf_dir, "orders").agg(*[F.round(F.avg(F.col(c).cast("double")), 6).alias(c) for c in _NAMES])
    return df.select(F.explode(F.map_from_arrays(F.array(*map(F.lit, _NAMES)), F.array(*_NAMES))).alias("choice", "share"))


@query("effective_selectivity", f"SELECT round(avg(CASE WHEN {h('o_orderkey', 5, 10)} OR {h('o_orderkey', 6, 10)} THEN 1.0 ELSE 0.0 END), 6) AS measured, round(1 - (1 - 0.1) * (1 - 0.1), 6) AS predicted FROM orders")
def effective_selectivity(spark, sf_dir):
    both = F.expr(f"({h('o_orderkey', 5, 10)}) or ({h('o_orderkey', 6, 10)})")
    return given(spark, sf_dir, "orders").agg(F.round(F.avg(F.when(both, 1.0).otherwise(0.0)), 6).alias("measured"), F.lit(round(measures.effective_selectivity([0.1, 0.1]), 6)).alias("predicted"))


# --- workloads (W)

_B = ", ".join(synth.BENCH_COLUMNS)


def _bench(cells: dict[str, str | None], where: str = "", columns: tuple[str, ...] = synth.BENCH_COLUMNS) -> str:
    text = ", ".join(c if cells.get(c) is None else f"CASE WHEN {cells[c]} THEN {c} END AS {c}" for c in columns)
    return f"WITH {synth.BENCH_SQL} SELECT {text} FROM bench {where}"


def _u(i: int, p: int) -> str:
    return h("unique2", i, p)


for _share, _tag in ((1, "a01"), (10, "a10"), (50, "a50"), (100, "a100")):
    query(f"w1_overhead_{_tag}", _bench({}, f"WHERE unique1 * 100 < {_share} * (SELECT count(*) FROM orders)"))(lambda spark, sf_dir, a=_share: workloads.w1(spark, sf_dir, a))
for _share, _tag in ((10, "a10"), (100, "a100")):
    query(f"raw_select_{_tag}", _bench({}, f"WHERE unique1 * 100 < {_share} * (SELECT count(*) FROM orders)"))(
        lambda spark, sf_dir, a=_share: baselines.raw(spark, {"bench": lambda s: synth.bench_rel(s, sf_dir).select(*synth.BENCH_COLUMNS)}, f"SELECT {_B} FROM bench WHERE unique1 * 100 < {a * synth.order_count(spark, sf_dir)}")
    )
for _i, _p in enumerate(synth.PERCENT):
    query(f"w3_choice_s{_p:02d}", _bench(dict.fromkeys(synth.BENCH_COLUMNS, _u(_i, _p)), f"WHERE {_u(_i, _p)}"))(lambda spark, sf_dir, i=_i: workloads.w3(spark, sf_dir, i))

_G = {"choice_1": _u(1, 10), "choice_2": _u(2, 50), "choice_3": _u(3, 90), "choice_5": _u(5, 10), "choice_6": _u(6, 10), "choice_7": _u(7, 50)}


def _cells(groups: dict[str, tuple[list[str], str | None]]) -> dict[str, str]:
    return {c: _G[choice] for cols, choice in groups.values() if choice in _G for c in cols}


for _k in (2, 4):
    _any = " OR ".join(f"({_G[c]})" for _, c in workloads.GROUPS[:_k])
    query(f"w4_table_k{_k}", _bench(_cells(workloads.grouped(_k)), f"WHERE {_any}"))(lambda spark, sf_dir, k=_k: workloads.w4_table(spark, sf_dir, k))
for _k in (1, 2):
    _cols = tuple(c for cols, _ in workloads.GROUPS[:_k] for c in cols)
    _any = " OR ".join(f"({_G[c]})" for _, c in workloads.GROUPS[:_k])
    query(f"w4_query_p{_k}", _bench(_cells(workloads.grouped(4)), f"WHERE {_any}", _cols))(lambda spark, sf_dir, p=_k: workloads.w4_query(spark, sf_dir, p))
query("w5_disjunction", _bench(_cells(workloads.grouped(4)), f"WHERE ({_G['choice_5']}) OR ({_G['choice_6']})", ("onepercent", "tenpercent", "twentypercent")))(workloads.w5)
_W6 = _bench(_cells(workloads.grouped(4)), f"WHERE ({_G['choice_1']}) OR ({_G['choice_5']})", ("unique1", "onepercent", "tenpercent"))
query("w6_case", _W6)(lambda spark, sf_dir: workloads.w6(spark, sf_dir, "case"))
query("w6_outer", _W6)(lambda spark, sf_dir: workloads.w6(spark, sf_dir, "outer"))
_W7 = _bench(dict.fromkeys(synth.BENCH_COLUMNS, _u(2, 50)), f"WHERE {_u(2, 50)}")


@query("w7_view_equals_rewrite", _W7)
def w7_view_equals_rewrite(spark, sf_dir):
    store, _ = workloads.bench_store(spark, workloads.bench_source(sf_dir), workloads.one_category("choice_2"), workloads.choice_names(8))
    return views.Views(store).get_or_create("bench", workloads.WHO)


@query("w8_materialized", _W7)
def w8_materialized(spark, sf_dir):
    store, _ = workloads.bench_store(spark, workloads.bench_source(sf_dir), workloads.one_category("choice_2"), workloads.choice_names(8))
    return views.Views(store).materialize("bench", workloads.WHO, scratch(spark, "bench-view"))


_W9 = _bench(dict.fromkeys(synth.BENCH_COLUMNS, _u(2, 50)), f"WHERE {_u(2, 50)} AND unique1 * 100 < 10 * (SELECT count(*) FROM orders)")
for _layout in ("internal", "multi", "single", "folded"):
    query(f"w9_{_layout}", _W9)(lambda spark, sf_dir, x=_layout: workloads.w9(spark, sf_dir, x))
for _width in (50, 100):
    query(f"w10_wide{_width}", _bench(dict.fromkeys(synth.BENCH_COLUMNS, _u(1, 10)), f"WHERE {_u(1, 10)}"))(lambda spark, sf_dir, n=_width: workloads.w10(spark, sf_dir, n))
for _k in (1, 2, 4, 8):
    query(f"w11_outer_k{_k}", _bench(_cells(workloads.grouped(_k)), f"WHERE {_u(3, 90)}"))(lambda spark, sf_dir, k=_k: workloads.w11(spark, sf_dir, k))


# --- operators that SQL has no word for (J)


@query("join_range_date", oracle.over(("orders", "lineitem"), "SELECT o.o_orderkey, count(*) AS pairs, CAST(sum(l.l_linenumber) AS BIGINT) AS numbers, min(l.l_shipdate) AS first_shipped, max(l.l_shipdate) AS last_shipped FROM {orders} o JOIN {lineitem} l ON l.l_shipdate >= o.o_orderdate AND l.l_shipdate < o.o_orderdate + INTERVAL 3 DAY GROUP BY o.o_orderkey"))
def join_range_date(spark, sf_dir):
    """All pairs of an order and a line shipped within three days of its date, counted for each order.

    Lines are totalled by instant and orders by date before they meet, so the range join sees every
    instant once; its work follows pairs of instants (days, in the given tables), not pairs of rows.
    """
    session = enforced(spark, sf_dir, "strict")
    o = session.table("orders", app="charity_app").select("o_orderkey", "o_orderdate")
    l = session.table("lineitem", app="charity_app").groupBy("l_shipdate").agg(F.count("*").alias("n"), F.sum("l_linenumber").alias("numbers"))
    dates = o.select("o_orderdate", (F.col("o_orderdate") + F.expr("INTERVAL 3 DAY")).alias("until")).distinct()
    met = range_join(l, dates, "l_shipdate", "o_orderdate", "until", width_days=3).groupBy("o_orderdate")
    met = met.agg(F.sum("n").alias("n"), F.sum("numbers").alias("numbers"), F.min("l_shipdate").alias("first"), F.max("l_shipdate").alias("last"))
    return o.join(met, "o_orderdate").groupBy("o_orderkey").agg(F.sum("n").alias("pairs"), F.sum("numbers").alias("numbers"), F.min("first").alias("first_shipped"), F.max("last").alias("last_shipped"))


@query("join_interval_events", oracle.over(("events",), "SELECT a.event_id AS first_id, b.event_id AS second_id FROM {events} a JOIN {events} b ON a.user_id = b.user_id AND a.event_id < b.event_id AND abs(epoch_us(a.ts) - epoch_us(b.ts)) <= 3600000000"))
def join_interval_events(spark, sf_dir):
    ev = enforced(spark, sf_dir, "strict").table("events", app="charity_app")
    a = ev.select("user_id", F.col("event_id").alias("first_id"), F.col("ts").alias("first_ts"))
    b = ev.select("user_id", F.col("event_id").alias("second_id"), F.col("ts").alias("second_ts"))
    return interval_join(a, b, ["user_id"], "first_ts", "second_ts", 3600).where("first_id < second_id").select("first_id", "second_id")


@query("join_asof", oracle.over(("events",), "SELECT a.event_id, max(b.ts) AS signup_at FROM (SELECT * FROM {events} WHERE event_type = 'purchase') a LEFT JOIN (SELECT * FROM {events} WHERE event_type = 'signup') b ON a.user_id = b.user_id AND b.ts <= a.ts GROUP BY a.event_id"))
def join_asof(spark, sf_dir):
    ev = enforced(spark, sf_dir, "strict").table("events", app="charity_app")
    bought = ev.where("event_type = 'purchase'").select("event_id", "user_id", "ts")
    signed = ev.where("event_type = 'signup'").select("user_id", F.col("ts").alias("at"))
    return asof_join(bought, signed, "user_id", "ts", "at", bucket="WEEK").select("event_id", F.col("r_at").alias("signup_at"))


# --- user functions see masked values only (L)


@query("udf_sees_masked", oracle.over(("customer",), "SELECT c_custkey, c_acctbal * 2 AS twice FROM {customer}", semantics="table"))
def udf_sees_masked(spark, sf_dir):
    twice = udf(lambda x: None if x is None else x * 2, "double")
    df = enforced(spark, sf_dir, "table", barrier=True).table("customer", app="charity_app")
    return df.select("c_custkey", twice("c_acctbal").alias("twice"))


@query("udaf_masked_mean", oracle.over(("customer",), "SELECT c_mktsegment, round(avg(c_acctbal), 4) AS mean FROM {customer} GROUP BY c_mktsegment", semantics="table"))
def udaf_masked_mean(spark, sf_dir):
    @pandas_udf("double")
    def mean(x: pd.Series) -> float:
        return x.mean()

    df = enforced(spark, sf_dir).table("customer", app="charity_app")
    return df.groupBy("c_mktsegment").agg(F.round(F.nanvl(mean("c_acctbal"), F.lit(None).cast("double")), 4).alias("mean"))


@query("udtf_explode_tags", oracle.over(("customer",), "SELECT c_custkey, CAST(unnest(string_split(c_name, '#')) AS VARCHAR) AS piece FROM {customer} WHERE c_name IS NOT NULL", semantics="table"))
def udtf_explode_tags(spark, sf_dir):
    from pyspark.sql.functions import udtf

    @udtf(returnType="piece: string")
    class Pieces:
        def eval(self, text: str):
            for piece in (text or "").split("#") if text is not None else ():
                yield (piece,)

    session = enforced(spark, sf_dir)
    df = session.table("customer", app="charity_app")
    df.sparkSession.udtf.register("pieces", Pieces)
    df.createOrReplaceTempView("protected_customer")
    return df.sparkSession.sql("SELECT c_custkey, piece FROM protected_customer, LATERAL pieces(c_name)")


# --- streams (M)


def _stream(spark, sf_dir, semantics="table", source=None) -> DataFrame:
    import os.path

    store = store_of(spark, sf_dir)
    path = f"{sf_dir}/events.parquet"
    sdf = spark.readStream.schema(given(spark, sf_dir, "events").schema).option("pathGlobFilter", "*.parquet").parquet(path if not os.path.isfile(path) else sf_dir + "/events.parque[t]")
    return streaming.protect_stream(streaming.with_choices(sdf, "events"), store.tables["events"], demo.CHARITY, store=store, semantics=semantics, event_time="ts")


def _timed(sdf: DataFrame) -> DataFrame:
    """Watermarks need timestamps with a zone."""
    return sdf.withColumn("ts", F.col("ts").cast("timestamp"))


@query("stream_mask_events_run", _strict("events", "event_id, user_id, event_type, value"))
def stream_mask_events_run(spark, sf_dir):
    return streaming.run_available_now(_stream(spark, sf_dir).select("event_id", "user_id", "event_type", "value"))


@query("stream_static_choices", _strict("events", "event_id, user_id"))
def stream_static_choices(spark, sf_dir):
    chosen = given(spark, sf_dir, "events").select("user_id").distinct().where(F.expr(h("user_id", 2, 50)))
    sdf = streaming.flagged_by(_stream(spark, sf_dir, "strict").select("event_id", "user_id", "event_type"), chosen, "user_id", "opted")
    return streaming.run_available_now(sdf.select("event_id", F.when(F.col("opted"), F.col("user_id")).alias("user_id")))


@query("stream_choice_updates", oracle.over(("events",), "SELECT user_id, choice_id, value, changed_at FROM (SELECT user_id, CAST(event_id % 3 AS INT) AS choice_id, CAST(event_id % 2 AS INT) AS value, ts AS changed_at, row_number() OVER (PARTITION BY user_id, event_id % 3 ORDER BY ts DESC, event_id % 2) AS k FROM {events} WHERE event_type = 'signup' AND user_id IS NOT NULL) t WHERE k = 1"))
def stream_choice_updates(spark, sf_dir):
    sdf = _stream(spark, sf_dir, "strict").where("event_type = 'signup' and user_id is not null")
    updates = sdf.select("user_id", (F.col("event_id") % 3).cast("int").alias("choice_id"), (F.col("event_id") % 2).cast("int").alias("value"), F.col("ts").alias("changed_at"))
    path = scratch(spark, "choices")
    streaming.apply_choice_updates(updates, ["user_id", "choice_id"], "changed_at", path, scratch(spark, "choices-state"))
    return streaming.current_choices(spark, path)


@query("win_session", oracle.over(("events",), "WITH g AS (SELECT user_id, ts, CASE WHEN ts < lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM {events} WHERE user_id IS NOT NULL), s AS (SELECT user_id, ts, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM g) SELECT user_id, min(ts) AS begin, count(*) AS n FROM s GROUP BY user_id, k"))
def win_session(spark, sf_dir):
    ev = enforced(spark, sf_dir, "strict").table("events", app="charity_app").where("user_id is not null")
    return ev.groupBy("user_id", F.session_window("ts", "30 minutes").alias("w")).agg(F.count("*").alias("n")).select("user_id", F.col("w.start").alias("begin"), "n")


@query("stream_late_data", oracle.over(("events",), "SELECT date_trunc('day', ts) AS begin, event_type, count(user_id) AS seen FROM {events} GROUP BY date_trunc('day', ts), event_type HAVING date_trunc('day', ts) + INTERVAL 1 DAY <= (SELECT max(ts) - INTERVAL 2 DAY FROM events)"))
def stream_late_data(spark, sf_dir):
    sdf = _timed(_stream(spark, sf_dir)).withWatermark("ts", "2 days")
    counted = sdf.groupBy(F.window("ts", "1 day"), "event_type").agg(F.count("user_id").alias("seen"))
    return streaming.run_available_now(counted.select(F.col("window.start").alias("begin"), "event_type", "seen"))


@query("stream_dedup", _strict("events", "event_id, user_id"))
def stream_dedup(spark, sf_dir):
    sdf = _timed(_stream(spark, sf_dir)).withWatermark("ts", "1 day").dropDuplicatesWithinWatermark(["event_id"])
    return streaming.run_available_now(sdf.select("event_id", "user_id"))


@query("stream_join", oracle.over(("events",), "SELECT a.user_id, CAST(a.ts AS TIMESTAMP) AS signed, CAST(b.ts AS TIMESTAMP) AS bought FROM {events} a JOIN {events} b ON a.user_id = b.user_id AND a.event_type = 'signup' AND b.event_type = 'purchase' AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 1 DAY"))
def stream_join(spark, sf_dir):
    a = _timed(_stream(spark, sf_dir)).where("event_type = 'signup'").select(F.col("user_id").alias("u"), F.col("ts").alias("signed")).withWatermark("signed", "1 day")
    b = _timed(_stream(spark, sf_dir)).where("event_type = 'purchase'").select(F.col("user_id").alias("v"), F.col("ts").alias("bought")).withWatermark("bought", "1 day")
    near = a.join(b, F.expr("u = v and bought >= signed and bought <= signed + interval 1 day"))
    return streaming.run_available_now(near.select(F.col("u").alias("user_id"), "signed", "bought"))


@query("stream_query_semantics", oracle.over(("events",), "SELECT user_id, value FROM {events}", keep=("user_id", "value")))
def stream_query_semantics(spark, sf_dir):
    return streaming.run_available_now(discard_all_null(_stream(spark, sf_dir, "strict").select("user_id", "value")))


# --- further work (N)


@query("policy_versions", f"SELECT o_orderkey, CASE WHEN o_orderkey % 2 = 0 OR {h('o_orderkey', 2, 50)} THEN o_totalprice END AS o_totalprice FROM orders")
def policy_versions(spark, sf_dir):
    """Rows with even keys were collected under an open policy, the others under the present one."""
    store = _store(spark, sf_dir)
    store.install_policy(Policy("open", (Rule("open", demo.CHARITY.purpose, demo.CHARITY.recipient, "commercial"),), {("orders", "o_totalprice"): "commercial"}), check_key=False, allow_unmapped_key=True)
    seen = audit.versioned_condition(store, demo.CHARITY, "orders", "o_totalprice", {0: "open", 1: demo.POLICY})
    df = demo.stored(spark, sf_dir, "orders").withColumn("policy_version", F.col("o_orderkey") % 2)
    return df.select("o_orderkey", F.when(seen, F.col("o_totalprice")).alias("o_totalprice"))


@query("guard_update", f"SELECT c_custkey FROM customer WHERE {h('c_custkey', 3, 90)} AND {h('c_custkey', 2, 50)}")
def guard_update(spark, sf_dir):
    """Every customer as a changed row."""
    store = store_of(spark, sf_dir)
    return audit.guard_update(store.tables["customer"], demo.CHARITY, ["c_name"], given(spark, sf_dir, "customer").select("c_custkey"), store=store)


#: Each event stands for a query of one application for one column.
_ASKED = "CASE event_id % 3 WHEN 0 THEN 'charity_app' WHEN 1 THEN 'billing_app' ELSE 'research_app' END AS app, 'customer' AS table_name, CASE event_type WHEN 'purchase' THEN 'c_acctbal' WHEN 'signup' THEN 'c_name' ELSE 'c_custkey' END AS column_name"
_APP_ROWS = ", ".join(f"('{a}', '{p.purpose}', '{p.recipient}')" for a, p in demo.APPS.items())
_VERDICT_ROWS = ", ".join(f"('{a}', '{c}', '{v}')" for a, vs in (("charity_app", ("condition",) * 3), ("billing_app", ("allow",) * 3), ("research_app", ("forbid", "condition", "condition"))) for c, v in zip(("c_custkey", "c_name", "c_acctbal"), vs, strict=True))


@query("audit_report", f"""WITH asked AS (SELECT {_ASKED} FROM events UNION ALL SELECT 'charity_app', 'customer', 'c_name'), a AS (SELECT * FROM (VALUES {_APP_ROWS}) x(app, purpose, recipient)), v AS (SELECT * FROM (VALUES {_VERDICT_ROWS}) y(app, column_name, verdict))
SELECT table_name, column_name, purpose, recipient, verdict, count(*) AS n_queries FROM asked JOIN a USING (app) JOIN v USING (app, column_name) GROUP BY ALL""")
def audit_report(spark, sf_dir):
    """Log of one query of the session and of one query for each given event, by column."""
    store = store_of(spark, sf_dir)
    session = EnforcedSession(spark, store)
    session.audit = audit.AuditLog(spark, scratch(spark, "audit"))
    session.sql("SELECT c_name FROM customer", app="charity_app")
    asked = given(spark, sf_dir, "events").selectExpr("cast(unix_micros(cast(ts as timestamp)) / 1e6 as double) AS at", *_ASKED.split(", "))
    session.audit.record_all(asked.withColumn("text", F.concat(F.lit("SELECT "), "column_name", F.lit(" FROM "), "table_name")), store)
    return session.audit.report().drop("last_at")
