"""What the plans look like, and that the registry is whole."""

from collections import Counter

import pytest

from disclosure import demo, measures, workloads
from disclosure.catalog import MetadataStore
from disclosure.model import Condition, Policy, Principal, ProtectedTable, Rule
from disclosure.operators import asof_join, outer_join_null_split, salted_join, top_per_group
from disclosure.plans import registry
from disclosure.plans.sqlqueries import enforced, store_of
from disclosure.planner import Stats, TableFacts, choose_layout, choose_rewrite, table_facts, worth_skipping
from disclosure.policy_io import from_dict, read_policy
from disclosure.rewrite_case import protect
from disclosure.semantics import projection
from disclosure.session import EnforcedSession
from disclosure.sources import cluster

WHO = Principal("p", "r")


@pytest.fixture(scope="module")
def stored(spark, medium, tmp_path_factory):
    """Orders with choices as stored columns, sorted by total price."""
    path = str(tmp_path_factory.mktemp("stored") / "orders")
    df = demo.stored(spark, medium, "orders").selectExpr("*", "cast(o_totalprice as long) price")
    cluster(df, ["price"], path, files=8)
    store = MetadataStore(spark)
    store.register_table(ProtectedTable("t", ("o_orderkey",), lambda s: s.read.parquet(path), ("identity_choice", "link_choice", "commercial_choice")))
    rules = (Rule("q", "p", "r", "key", Condition("t", "identity_choice")), Rule("q", "p", "r", "price", Condition("t", "commercial_choice")), Rule("q", "p", "r", "link", Condition("t", "link_choice")))
    cats = {("t", "o_orderkey"): "key", ("t", "price"): "price", ("t", "o_totalprice"): "price", ("t", "o_custkey"): "link"}
    store.install_policy(Policy("q", rules, cats), check_key=False)
    return store


def pushed(df):
    return [line for line in measures.physical_plan(df).splitlines() if "PushedFilters" in line]


def test_no_shuffle_and_pushed_key_filter(stored):
    df = protect(stored.tables["t"], WHO, store=stored)
    plan = measures.physical_plan(df)
    assert "Exchange" not in plan and "EqualTo(identity_choice,1)" in plan


@pytest.mark.parametrize("kind", ["division", "raise_error", "python", "cast"])
def test_a_predicate_never_meets_a_hidden_row(spark, stored, kind):
    """The row filter stands before the user's conjuncts, so code that throws or tells sees shown rows only."""
    from pyspark.sql.functions import udf

    table = stored.tables["t"]
    hidden = table.source(spark).where("identity_choice = 0 and commercial_choice = 1").agg({"price": "min"}).first()[0]
    shown = protect(table, WHO, store=stored)
    assert shown.where(f"price = {hidden}").count() == 0

    def tells(value):
        if value == hidden:
            raise ValueError("a hidden row was seen")
        return True

    test = {
        "division": f"1 / (price - {hidden}) is not null", "raise_error": f"case when price = {hidden} then raise_error('seen') else true end",
        "cast": f"cast(case when price = {hidden} then 'x' else '1' end as int) = 1", "python": udf(tells, "boolean")("price"),
    }[kind]
    got = shown.where(test)
    want = shown.count() if kind != "division" else shown.where("price is not null").count()
    assert got.count() == want
    plan = measures.physical_plan(got)
    if kind == "python":
        assert "identity_choice" in plan[plan.index("EvalPython") :]  # the filter lies below the step that runs the function
    else:
        line = next(x for x in plan.splitlines() if "Filter (" in x)
        assert line.index("identity_choice") < line.index("price")


@pytest.mark.parametrize(("text", "shut"), [
    ("select o_orderkey from t where price > 5 and o_custkey in (1, 2)", False), ("select price + 1 p from t where o_orderkey < 100", False), ("select o_custkey, sum(price) s from t group by o_custkey having sum(price) > 10", False),
    ("select o_orderkey from t where 1 / price > 0", True), ("select * from (select 100 / price y from t) where y > 2", True), ("select a.o_orderkey from t a join t b on a.price % 7 = b.price", True),
    ("select o_orderkey from t where o_orderkey in (select cast(o_orderkey as int) from t where cast(price as string) like '1%')", True), ("with c as (select price / 2 h from t) select h from c where h > 1", True),
])
@pytest.mark.parametrize("rewrite", ["case", "outer", "view"])
def test_masks_hold_the_row_filter_under_other_tests(spark, stored, text, shut, rewrite):
    got, want = EnforcedSession(spark, stored, rewrite=rewrite).sql(text, principal=WHO), EnforcedSession(spark, stored, barrier=False).sql(text, principal=WHO)
    from disclosure import lineage

    assert lineage.predicates_are_plain(want) is not shut
    assert measures.leak_report(got, want) == {"leaked": 0, "suppressed": 0}
    inner = EnforcedSession(spark, stored)
    analysed = inner.sql(text, principal=WHO)._jdf.queryExecution().analyzed().toString()
    assert ("identity_choice" in analysed.split("CASE WHEN", 1)[1].split("THEN", 1)[0]) or not shut


def test_disjunction_is_pushed(stored):
    plan = measures.physical_plan(projection(stored.tables["t"], WHO, ["price", "o_custkey"], store=stored, mode="prefilter"))
    assert "Or(EqualTo(commercial_choice,1),EqualTo(link_choice,1))" in plan


def test_unused_masks_are_pruned(stored):
    plan = measures.physical_plan(protect(stored.tables["t"], WHO, store=stored).select("o_custkey"))
    assert "o_totalprice" not in plan and "commercial_choice" not in plan


def test_forbidden_column_folds_to_nothing(spark, small):
    df = enforced(spark, small).sql("select o_orderkey from orders where o_orderstatus = 'F'", app="charity_app")
    plan = measures.physical_plan(df)
    assert "LocalTableScan <empty>" in plan and "FileScan" not in plan


@pytest.mark.parametrize("test", ["price = 100000", "price >= 100000 and price < 120000"])
def test_pull_out_pushes_the_comparison(spark, stored, test):
    text = f"select o_orderkey, price from t where {test}"
    plain = EnforcedSession(spark, stored).sql(text, principal=WHO)
    pulled = EnforcedSession(spark, stored, pull=True).sql(text, principal=WHO)
    assert not any("(price," in x for x in pushed(plain)) and any("(price," in x for x in pushed(pulled))
    assert measures.leak_report(pulled, plain) == {"leaked": 0, "suppressed": 0}


@pytest.mark.parametrize("text", ["select o_orderkey from t where price = 1 or o_custkey = 2", "select o_orderkey from t where not price = 1", "select o_orderkey from t where price is null", "select a.o_orderkey from t a join t b on a.o_custkey = b.o_custkey where a.price = 3", "select x.k from (select 1 k) x left join t on x.k = t.o_orderkey where t.price is null"])
def test_pull_out_is_blocked(spark, stored, text):
    plain = EnforcedSession(spark, stored).sql(text, principal=WHO)
    pulled = EnforcedSession(spark, stored, pull=True).sql(text, principal=WHO)
    assert not any("(price," in x for x in pushed(pulled))
    assert measures.leak_report(pulled, plain) == {"leaked": 0, "suppressed": 0}


def test_view_and_rewrite_have_one_plan(spark, small):
    from disclosure.views import Views

    store = store_of(spark, small)
    a = Views(store).get_or_create("customer", demo.CHARITY)
    b = protect(store.tables["customer"], demo.CHARITY, store=store)
    assert a.sameSemantics(b)


def test_rewrite_cost_does_not_follow_the_data(spark, small, medium):
    for sf in (small, medium):
        session = EnforcedSession(spark, store_of(spark, sf))
        text = "select c_custkey, c_name, c_nationkey, c_acctbal, c_mktsegment from customer"
        measures.rewrite_ms(session, text, "charity_app")
        assert min(measures.rewrite_ms(session, text, "charity_app", fresh=False) for _ in range(3)) < 1000


def test_joins_counted(spark, small):
    assert measures.joins_in_plan(workloads.w11(spark, small, 4)) >= 3 and measures.joins_in_plan(workloads.w3(spark, small, 1)) == 0


def test_planner():
    assert choose_rewrite(Stats((0.1, 0.1))) == "case" and choose_rewrite(Stats((0.01, 0.01), True, False, True)) == "outer"
    assert choose_rewrite(Stats((0.01, 0.01), True, False, True), "table") == "case"
    assert choose_layout(5, False, True) == "internal" and choose_layout(50, False, True) == "bitmap" and choose_layout(5, True, True) == "single_folded"
    assert worth_skipping(0.1, True) and not worth_skipping(0.9, True)


@pytest.mark.parametrize(("text", "most"), [("select o_orderkey from t", 0), ("select o_totalprice from t", 1), ("select o_orderkey from t where o_custkey > 5", 1), ("select * from t", 2), ("with c as (select o_orderkey k, o_custkey from t) select k from c where exists (select 1 from t where price = k)", 4)])
def test_outer_joins_follow_the_categories_used(spark, stored, text, most):
    outer, case = (EnforcedSession(spark, stored, rewrite=r).sql(text, principal=WHO) for r in ("outer", "case"))
    assert measures.joins_in_plan(outer) <= most + ("exists" in text)
    assert outer.columns == case.columns and measures.leak_report(outer, case) == {"leaked": 0, "suppressed": 0}


def test_planner_feeds_on_facts(spark, stored):
    facts = table_facts(stored.tables["t"], WHO, store=stored)
    assert facts.shares["price"] == pytest.approx(0.5, abs=0.05) and facts.shares["link"] == pytest.approx(0.5, abs=0.05)
    text = "select price, o_custkey from t"
    rare = TableFacts({"price": 0.01, "link": 0.01}, frozenset({"price", "link"}), disjunction_skips=False, key_co_located=True)
    for known, joins in ((facts, 0), (rare, 1)):
        got = EnforcedSession(spark, stored, semantics="query", mode="auto", rewrite="auto", facts={"t": known}).sql(text, principal=WHO)
        assert measures.joins_in_plan(got) == joins
        assert measures.leak_report(got, EnforcedSession(spark, stored, semantics="query").sql(text, principal=WHO)) == {"leaked": 0, "suppressed": 0}


def test_policy_as_xml(spark, tmp_path):
    (tmp_path / "p.xml").write_text(
        "<policies><policy><policy_id>p</policy_id><semantics>table</semantics>"
        "<categories><table>t</table><column>k</column><category>key</category></categories><categories><table>t</table><column>v</column><category>val</category></categories>"
        "<rules><purpose>x</purpose><recipient>y</recipient><category>key</category></rules>"
        "<rules><purpose>x</purpose><recipient>y</recipient><category>val</category><condition><table>t</table><column>c</column><op>=</op><value>1</value></condition></rules>"
        "<apps><app>a</app><purpose>x</purpose><recipient>y</recipient></apps></policy></policies>"
    )
    got = read_policy(spark, str(tmp_path / "p.xml"), "xml")
    assert got.categories == {("t", "k"): "key", ("t", "v"): "val"} and got.apps == {"a": Principal("x", "y")}
    assert [r.condition for r in got.rules] == [None, Condition("t", "c", "=", 1)]


def test_metadata_in_a_database(spark, small, tmp_path):
    url = f"jdbc:derby:{tmp_path}/meta;create=true"
    given = store_of(spark, small)
    for name, df in given.as_dataframes().items():
        df.write.format("jdbc").options(url=url, dbtable=name).save()
    store = MetadataStore(spark, jdbc_url=url)
    for table in given.tables.values():
        store.register_table(table)
    store.load()
    text = "select c_name, c_acctbal from customer"
    got, want = (EnforcedSession(spark, s).sql(text, app="charity_app") for s in (store, given))
    assert store.policies() == given.policies() and measures.leak_report(got, want) == {"leaked": 0, "suppressed": 0}


def test_policy_documents(spark, tmp_path):
    d = {"policy_id": "p", "categories": [{"table": "t", "column": "k", "category": "key"}], "rules": [{"purpose": "x", "recipient": "y", "category": "key", "condition": {"table": "t", "column": "c", "op": "=", "value": "1"}}], "apps": [{"app": "a", "purpose": "x", "recipient": "y"}]}
    import json

    (tmp_path / "p.json").write_text(json.dumps(d, indent=1))
    assert read_policy(spark, str(tmp_path / "p.json")) == from_dict(d)
    with pytest.raises(ValueError):
        from_dict(d | {"rules": [{"purpose": "x", "recipient": "y", "category": "key", "condition": {"table": "t", "column": None, "op": "=", "value": "1"}}]})
    (tmp_path / "r.csv").write_text("policy_id,purpose,recipient,category,cond_table,cond_column,cond_op,cond_value,choice_key,polarity\np,x,y,key,t,c,=,1,,\n")
    (tmp_path / "c.csv").write_text("policy_id,table,column,category\np,t,k,key\n")
    got = read_policy(spark, str(tmp_path / "r.csv"), "csv", str(tmp_path / "c.csv"))
    assert got.rules == from_dict(d).rules and got.categories == from_dict(d).categories


def test_asof_join_with_and_without_buckets(spark):
    import datetime as dt
    import random

    rng = random.Random(3)
    at = lambda: dt.datetime(2024, 1, 1) + dt.timedelta(minutes=rng.randrange(40_000))
    left = [(i, rng.choice([1, 2, None]), rng.choice([at(), None])) for i in range(150)]
    right = [(rng.choice([1, 2, None]), at()) for _ in range(60)]
    l = spark.createDataFrame(left, "id long, g long, t timestamp")
    r = spark.createDataFrame(right, "g long, u timestamp")
    want = {i: max((u for h, u in right if g is not None and h == g and t is not None and u <= t), default=None) for i, g, t in left}
    for bucket in (None, "DAY"):
        assert {x.id: x.r_u for x in asof_join(l, r, "g", "t", "u", bucket=bucket).collect()} == want


def test_rows_without_partner_take_no_part_in_the_windows(spark):
    left = spark.sql("select id, case when id % 2 = 0 then id % 3 end g, timestamp '2024-01-01' t from range(40)")
    right = spark.sql("select id % 3 g, timestamp '2023-12-31' u, id v from range(3)")
    plan = measures.physical_plan(asof_join(left, right, "g", "t", "u"))
    window = plan[plan.index("Window") :]
    assert "isnotnull" in window or "IS NOT NULL" in window.upper()
    rows = asof_join(left, right, "g", "t", "u").collect()
    assert sorted(r.id for r in rows) == list(range(40)) and all((r.r_v is None) == (r.g is None) for r in rows)


def test_salts_do_not_depend_on_row_order(spark):
    big = spark.range(500).selectExpr("id", "id % 3 k")
    salt = lambda df: {r.id: r.s for r in df.selectExpr("id", "pmod(xxhash64(id, k), 4) s").collect()}
    assert salt(big) == salt(big.orderBy("id", ascending=False)) and "rand(" not in measures.physical_plan(salted_join(big, big.select("k").distinct(), "k", 4))


def test_skew_helpers(spark):
    big = spark.range(1000).selectExpr("id", "case when id % 3 = 0 then id % 7 else 0 end k")
    small = spark.createDataFrame([(i, f"v{i}") for i in range(5)], "k long, v string")
    for how in ("inner", "left"):
        assert Counter(map(tuple, salted_join(big, small, "k", 4, how).select("id", "k", "v").collect())) == Counter(map(tuple, big.join(small, "k", how).select("id", "k", "v").collect()))
    nulls = big.selectExpr("id", "case when id % 2 = 0 then k end k")
    assert Counter(map(tuple, outer_join_null_split(nulls, small, "k").select("id", "v").collect())) == Counter(map(tuple, nulls.join(small, "k", "left").select("id", "v").collect()))
    assert top_per_group(big, "k", [big.id.desc()], 2).groupBy("k").count().where("count > 2").count() == 0


def test_registry_has_sql_for_known_names_only():
    names = registry.queries()
    assert set(registry.oracle_sql()) <= set(names) and len(names) > 150
