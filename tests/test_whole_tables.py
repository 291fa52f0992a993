"""Registered queries that run over whole tables, against brute force."""

from bisect import bisect_left
from datetime import timedelta

from disclosure.plans import registry
from disclosure.plans.sqlqueries import enforced


def test_range_join_has_every_pair(spark, small):
    session = enforced(spark, small, "strict")
    orders = [tuple(r) for r in session.table("orders", app="charity_app").select("o_orderkey", "o_orderdate").collect()]
    lines = sorted(tuple(r) for r in session.table("lineitem", app="charity_app").select("l_shipdate", "l_linenumber").collect() if r.l_shipdate)
    days = [d for d, _ in lines]
    want = {}
    for key, day in orders:
        if day is None:
            continue
        met = lines[bisect_left(days, day) : bisect_left(days, day + timedelta(days=3))]
        if met:
            n, total, first, last = want.get(key, (0, 0, met[0][0], met[-1][0]))
            want[key] = (n + len(met), total + sum(x or 0 for _, x in met), min(first, met[0][0]), max(last, met[-1][0]))
    got = {r[0]: tuple(r)[1:] for r in registry.queries()["join_range_date"](spark, small).collect()}
    assert got == want and len(got) > 200 and max(k for k in got if k is not None) >= 200


def test_guarded_update_takes_every_customer(spark, small):
    hidden = lambda k, m: (k + 1) * m % 2147483647 % 100
    keys = [r.c_custkey for r in spark.read.parquet(f"{small}/customer.parquet").collect()]
    want = [k for k in keys if hidden(k, 1597334677) < 90 and hidden(k, 1220703125) < 50]
    assert sorted(r.c_custkey for r in registry.queries()["guard_update"](spark, small).collect()) == sorted(want)
    assert max(want) >= 100


def test_range_join_sees_each_instant_once(spark, tmp_path):
    """Work follows pairs of instants: many rows of one day are totalled before they meet (ten thousand million pairs here)."""
    day = "timestamp_ntz '1999-01-02 00:00:00'"
    tables = {"orders": (f"id o_orderkey, id o_custkey, 'F' o_orderstatus, 1D o_totalprice, {day} o_orderdate, '1' o_orderpriority", 50_000), "lineitem": (f"id l_orderkey, id l_partkey, id l_suppkey, cast(id % 7 as int) l_linenumber, 1D l_quantity, 1D l_extendedprice, 0D l_discount, 0D l_tax, 'A' l_returnflag, 'F' l_linestatus, {day} l_shipdate", 200_000)}
    for name in ("customer", "events", "conversations", "documents", "embeddings", "pages", "part", "supplier", "nation", "region", "benchmark", "labels"):
        (tmp_path / f"{name}.parquet").symlink_to(f"/root/testdata/sf0.001/{name}.parquet")
    for name, (columns, n) in tables.items():
        spark.range(n).selectExpr(*columns.split(", ")).write.parquet(str(tmp_path / f"{name}.parquet"))
    df = registry.queries()["join_range_date"](spark, str(tmp_path))
    assert "Aggregate [l_shipdate" in df._jdf.queryExecution().optimizedPlan().toString()  # else this test would run for minutes
    rows = df.collect()
    hidden = lambda k: (k + 1) * 1597334677 % 2147483647 % 100 >= 90
    shown = [k for k in range(50_000) if not hidden(k)]
    each = (200_000, sum(i % 7 for i in range(200_000)))
    want = dict.fromkeys(shown, each)
    want[None] = tuple(x * (50_000 - len(shown)) for x in each)
    assert {r[0]: (r.pairs, r.numbers) for r in rows} == want
