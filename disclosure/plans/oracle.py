"""SQL of what each application may see, written out apart from the engine, for comparison."""

from __future__ import annotations

from disclosure.synth import choice_sql as h

_QUALITY = "EXISTS (SELECT 1 FROM labels l WHERE l.doc_id = documents.doc_id AND l.quality = 1)"
#: table -> column -> test of visibility; True: always, False: never. `#` is the row test of table semantics.
CHARITY = {
    "customer": {
        "#": h("c_custkey", 3, 90), "c_custkey": h("c_custkey", 3, 90), "c_name": h("c_custkey", 2, 50), "c_nationkey": h("c_custkey", 5, 10),
        "c_acctbal": h("c_custkey", 2, 50), "c_mktsegment": h("c_custkey", 5, 10),
    },
    "orders": {
        "#": h("o_orderkey", 3, 90), "o_orderkey": h("o_orderkey", 3, 90), "o_custkey": h("o_orderkey", 7, 50), "o_orderstatus": False,
        "o_totalprice": h("o_orderkey", 2, 50), "o_orderdate": True, "o_orderpriority": False,
    },
    "conversations": {
        "#": f"{h('conv_id', 3, 90)} AND role <> 'system'", "conv_id": h("conv_id", 3, 90), "turn": "role <> 'system'", "role": True, "text": h("conv_id", 2, 50),
    },
    "events": {
        "#": True, "event_id": True, "ts": True, "user_id": h("user_id", 2, 50), "event_type": True, "value": h("user_id", 1, 10), "props": h("user_id", 1, 10),
    },
    "documents": {"#": True, "doc_id": True, "text": _QUALITY, "lang": True, "source": True, "n_chars": _QUALITY},
    "embeddings": {"#": True, "vec_id": True, "embedding": h("vec_id", 2, 50), "label": False},
    "pages": {"#": True, "page_id": True, "url": h("page_id", 1, 10), "html": h("page_id", 2, 50)},
    "lineitem": {
        "#": True, "l_orderkey": True, "l_partkey": True, "l_suppkey": True, "l_linenumber": True, "l_quantity": h("l_orderkey", 2, 50),
        "l_extendedprice": h("l_orderkey", 2, 50), "l_discount": h("l_orderkey", 2, 50), "l_tax": h("l_orderkey", 2, 50),
        "l_returnflag": True, "l_linestatus": True, "l_shipdate": True,
    },
    "part": dict.fromkeys(["#", "p_partkey", "p_name", "p_brand", "p_type", "p_size", "p_retailprice"], True),
    "supplier": dict.fromkeys(["#", "s_suppkey", "s_name", "s_nationkey", "s_acctbal"], True),
    "nation": dict.fromkeys(["#", "n_nationkey", "n_name", "n_regionkey"], True),
    "region": dict.fromkeys(["#", "r_regionkey", "r_name"], True),
    "benchmark": {"#": False, "item_id": False, "text": False},
}
RESEARCH = {"customer": {"#": False, "c_custkey": False, "c_name": "c_acctbal > 0", "c_nationkey": True, "c_acctbal": "c_acctbal > 0", "c_mktsegment": True}}
BILLING = {t: dict.fromkeys(cols, True) for t, cols in CHARITY.items() if t != "benchmark"}
SEEN = {"charity_app": CHARITY, "research_app": RESEARCH, "billing_app": BILLING}


def cell(column: str, test) -> str:
    if test is True:
        return column
    # a hidden column keeps its type
    return f"CASE WHEN {'1 = 0' if test is False else test} THEN {column} END AS {column}"


def masked(table: str, app: str = "charity_app", semantics: str = "strict", projected: tuple[str, ...] = (), name: str | None = None) -> str:
    """A common table expression p_<table> for one table as an application sees it."""
    seen = SEEN[app][table]
    columns = ", ".join(cell(c, t) for c, t in seen.items() if c != "#")
    keep = seen["#"] if semantics == "table" else True
    if semantics == "prefilter":
        tests = [seen[c] for c in projected]
        keep = True if True in tests or not tests else " OR ".join(f"({t})" for t in tests if t) or False
    where = "" if keep is True else f" WHERE {keep if keep else '1 = 0'}"
    return f"{name or 'p_' + table} AS (SELECT {columns} FROM {table}{where})"


def over(tables: tuple[str, ...], text: str, app: str = "charity_app", semantics: str = "strict", projected: dict[str, tuple[str, ...]] | None = None, keep: tuple[str, ...] = ()) -> str:
    """A query text with {table} names, over the masked tables; `keep` discards rows null in all these columns."""
    inner = text.format(**{t: f"p_{t}" for t in tables})
    ctes = ", ".join(masked(t, app, semantics, (projected or {}).get(t, ())) for t in tables)
    if keep:
        ctes += f", result AS ({inner})"
        inner = "SELECT * FROM result WHERE " + " OR ".join(f"{c} IS NOT NULL" for c in keep)
    if inner.lstrip().upper().startswith("WITH "):
        return f"WITH {ctes}, {inner.lstrip()[5:]}"
    return f"WITH {ctes} {inner}"
