"""Policies from JSON, CSV or XML documents (A1)."""

from __future__ import annotations

import json

from pyspark.sql import SparkSession

from disclosure.model import Condition, Policy, PolicyError, Principal, Rule

_COND = "struct<table:string,column:string,op:string,value:string,choice_key:string,polarity:string>"
_JSON = f"policy_id string, semantics string, categories array<struct<table:string,column:string,category:string>>, rules array<struct<purpose:string,recipient:string,category:string,condition:{_COND}>>, apps array<struct<app:string,purpose:string,recipient:string>>"
_CSV = "policy_id string, purpose string, recipient string, category string, cond_table string, cond_column string, cond_op string, cond_value string, choice_key string, polarity string"


def _condition(table, column, op, value, choice_key, polarity) -> Condition | None:
    filled = [x is not None for x in (table, column, op)]
    if not any(filled) and value is None:
        return None
    if not all(filled) or value is None and op != "is null":
        raise PolicyError("partly filled condition")
    return Condition(table, column, op, json.loads(value) if value is not None else None, tuple(choice_key.split(",")) if choice_key else None, polarity or "opt_in")


def from_dict(d: dict) -> Policy:
    """A policy from nested dictionaries, as they stand in a JSON document."""
    pid = d["policy_id"]
    rules = []
    for r in d.get("rules", []):
        c = r.get("condition")
        rules.append(Rule(pid, r["purpose"], r["recipient"], r["category"], _condition(*(c.get(k) for k in ("table", "column", "op", "value", "choice_key", "polarity"))) if c else None))
    categories: dict[tuple[str, str], str] = {}
    for x in d.get("categories", []):
        if categories.setdefault((x["table"], x["column"]), x["category"]) != x["category"]:
            raise PolicyError(f"{x['table']}.{x['column']} is in two categories")
    return Policy(pid, tuple(rules), categories, {a["app"]: Principal(a["purpose"], a["recipient"]) for a in d.get("apps", [])}, d.get("semantics") or "table")


def read_policy(spark: SparkSession, path: str, fmt: str = "json", categories: str | None = None) -> Policy:
    """One policy document: whole JSON or XML, or CSV of rules plus CSV of (policy_id, table, column, category)."""
    if fmt == "json":
        row = spark.read.schema(_JSON).json(path, multiLine=True).first()
    elif fmt == "xml":
        row = spark.read.format("xml").schema(_JSON).option("rowTag", "policy").load(path).first()
    elif fmt == "csv":
        rules = spark.read.schema(_CSV).csv(path, header=True).collect()
        cats = spark.read.schema("policy_id string, table string, column string, category string").csv(categories, header=True).collect()
        grants = tuple(Rule(r.policy_id, r.purpose, r.recipient, r.category, _condition(r.cond_table, r.cond_column, r.cond_op, r.cond_value, r.choice_key, r.polarity)) for r in rules)
        return Policy(cats[0].policy_id, grants, {(c.table, c.column): c.category for c in cats})
    else:
        raise ValueError(f"unknown format {fmt!r}")
    return from_dict(row.asDict(recursive=True))
