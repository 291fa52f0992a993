"""The worked policy on the given tables: three applications with their rules and choices (FIXTURES §4)."""

from __future__ import annotations

from collections.abc import Callable
from functools import partial

from pyspark.sql import DataFrame, SparkSession

from disclosure import synth
from disclosure.catalog import MetadataStore
from disclosure.choices import InternalChoices
from disclosure.model import Condition, Policy, Principal, ProtectedTable, Rule
from disclosure.sources import given

BILLING = Principal("insurance", "billing_office")
CHARITY = Principal("solicitation", "external_charity")
RESEARCH = Principal("research", "university")
APPS = {"billing_app": BILLING, "charity_app": CHARITY, "research_app": RESEARCH}
POLICY = "base"

#: Key and category -> columns of each table.
KEYS = {
    "customer": ("c_custkey",), "orders": ("o_orderkey",), "events": ("event_id",), "conversations": ("conv_id", "turn"), "documents": ("doc_id",),
    "embeddings": ("vec_id",), "pages": ("page_id",), "lineitem": (), "part": ("p_partkey",), "supplier": ("s_suppkey",), "nation": ("n_nationkey",),
    "region": ("r_regionkey",), "benchmark": ("item_id",), "labels": ("doc_id",),
}
CATEGORIES = {
    "customer": {"identity": ["c_custkey"], "personal": ["c_name", "c_acctbal"], "contact": ["c_nationkey", "c_mktsegment"]},
    "orders": {"order_identity": ["o_orderkey"], "link": ["o_custkey"], "commercial": ["o_totalprice"], "timing": ["o_orderdate"], "handling": ["o_orderstatus", "o_orderpriority"]},
    "conversations": {"thread": ["conv_id"], "position": ["turn"], "speaker": ["role"], "talk": ["text"]},
    "events": {"event_identity": ["event_id"], "person": ["user_id"], "behaviour": ["event_type", "ts"], "payload": ["value", "props"]},
    "documents": {"reference": ["doc_id"], "content": ["text", "n_chars"], "provenance": ["lang", "source"]},
    "embeddings": {"vector_identity": ["vec_id"], "vector": ["embedding"], "class": ["label"]},
    "pages": {"page_identity": ["page_id"], "address": ["url"], "body": ["html"]},
    "lineitem": {"amounts": ["l_quantity", "l_extendedprice", "l_discount", "l_tax"], "refs": ["l_orderkey", "l_partkey", "l_suppkey", "l_linenumber"], "status": ["l_returnflag", "l_linestatus", "l_shipdate"]},
    "part": {"public_part": ["p_partkey", "p_name", "p_brand", "p_type", "p_size", "p_retailprice"]},
    "supplier": {"public_supplier": ["s_suppkey", "s_name", "s_nationkey", "s_acctbal"]},
    "nation": {"public_nation": ["n_nationkey", "n_name", "n_regionkey"]},
    "region": {"public_region": ["r_regionkey", "r_name"]},
    "benchmark": {}, "labels": {},
}
#: Stored choices: table -> name -> (donor key, multiplier, percent).
CHOICES = {
    "customer": {"identity_choice": ("c_custkey", 3, 90), "personal_choice": ("c_custkey", 2, 50), "contact_choice": ("c_custkey", 5, 10)},
    "orders": {"identity_choice": ("o_orderkey", 3, 90), "link_choice": ("o_orderkey", 7, 50), "commercial_choice": ("o_orderkey", 2, 50)},
    "conversations": {"thread_choice": ("conv_id", 3, 90), "talk_choice": ("conv_id", 2, 50)},
    "events": {"person_choice": ("user_id", 2, 50), "payload_choice": ("user_id", 1, 10)},
    "embeddings": {"vector_choice": ("vec_id", 2, 50)},
    "pages": {"address_choice": ("page_id", 1, 10), "body_choice": ("page_id", 2, 50)},
    "lineitem": {"amounts_choice": ("l_orderkey", 2, 50)},
}


def _own(table: str, column: str, op: str = "=", value: object = 1) -> Condition:
    return Condition(table, column, op, value)


#: What the charity may see: category -> condition, or None without one; a category that is not listed is forbidden.
CHARITY_RULES: dict[str, Condition | None] = {
    "identity": _own("customer", "identity_choice"), "personal": _own("customer", "personal_choice"), "contact": _own("customer", "contact_choice"),
    "order_identity": _own("orders", "identity_choice"), "link": _own("orders", "link_choice"), "commercial": _own("orders", "commercial_choice"), "timing": None,
    "thread": _own("conversations", "thread_choice"), "position": _own("conversations", "role", "<>", "system"), "speaker": None, "talk": _own("conversations", "talk_choice"),
    "event_identity": None, "person": _own("events", "person_choice"), "behaviour": None, "payload": _own("events", "payload_choice"),
    "reference": None, "content": Condition("labels", "quality", "=", 1, ("doc_id",)), "provenance": None,
    "vector_identity": None, "vector": _own("embeddings", "vector_choice"),
    "page_identity": None, "address": _own("pages", "address_choice"), "body": _own("pages", "body_choice"),
    "amounts": _own("lineitem", "amounts_choice"), "refs": None, "status": None,
    "public_part": None, "public_supplier": None, "public_nation": None, "public_region": None,
}
RESEARCH_RULES: dict[str, Condition | None] = {"personal": _own("customer", "c_acctbal", ">", 0.0), "contact": None}


def stored(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A given table with its choices as columns beside the data."""
    df = given(spark, sf_dir, name)
    return df.withColumns({c: synth.choice(*where) for c, where in CHOICES.get(name, {}).items()})


def protected(sf_dir: str, name: str, **more) -> ProtectedTable:
    """The table as registered; `more` replaces fields, such as the storage."""
    fields = {
        "name": name, "key": KEYS[name], "source": lambda s: stored(s, sf_dir, name), "hidden_columns": tuple(CHOICES.get(name, {})), "storage": InternalChoices(),
    }
    return ProtectedTable(**(fields | more))


def rules(policy_id: str = POLICY) -> tuple[Rule, ...]:
    billing = [Rule(policy_id, BILLING.purpose, BILLING.recipient, c) for cats in CATEGORIES.values() for c in cats]
    charity = [Rule(policy_id, CHARITY.purpose, CHARITY.recipient, c, x) for c, x in CHARITY_RULES.items()]
    research = [Rule(policy_id, RESEARCH.purpose, RESEARCH.recipient, c, x) for c, x in RESEARCH_RULES.items()]
    return tuple(billing + charity + research)


def policy(policy_id: str = POLICY, extra: tuple[Rule, ...] = ()) -> Policy:
    categories = {(t, c): k for t, cats in CATEGORIES.items() for k, cols in cats.items() for c in cols}
    return Policy(policy_id, rules(policy_id) + extra, categories, dict(APPS))


def store(spark: SparkSession, sf_dir: str, replace: dict[str, Callable[[], ProtectedTable]] | None = None, extra: tuple[Rule, ...] = (), check_key: bool = False) -> MetadataStore:
    """The worked policy, installed over the given tables; keys are checked by the tests, not at each query."""
    out = MetadataStore(spark)
    for name in CATEGORIES:
        table = protected(sf_dir, name)
        if name == "documents":
            # labels are read in the scan's own session
            table = protected(sf_dir, name, storage=InternalChoices(others={"labels": partial(given, spark, sf_dir, "labels")}))
        out.register_table((replace or {}).get(name, lambda t=table: t)())
    out.install_policy(policy(extra=extra), check_key=check_key)
    return out
