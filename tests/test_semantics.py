"""Semantics, rewrites and layouts against the definitions."""

import random
from collections import Counter

import pytest
from pyspark.sql import functions as F

import bruteforce as bf
from disclosure import choices, demo, lineage, measures, views, workloads
from disclosure.catalog import MetadataStore
from disclosure.model import Condition, Policy, PolicyError, Principal, ProtectedTable, Rule, Verdict
from disclosure.plans import framequeries
from disclosure.plans.sqlqueries import enforced, store_of
from disclosure.rewrite_case import protect
from disclosure.rewrite_outer import protect_query, protect_table
from disclosure.semantics import discard_all_null, projection
from disclosure.session import EnforcedSession, split_clause

WHO = Principal("p", "r")
COLUMNS = ("k", "a", "b", "c")
ROWS_SQL = "k long, a string, b double, c int, ca int, cb int, ck int"


def made(spark, seed, n=120):
    """A random relation with random choices (some null) and a random policy over it."""
    rng = random.Random(seed)
    rows = [(i, rng.choice(["x", "y", None]), rng.choice([1.5, 2.0, float("nan"), None]), rng.choice([1, 2, None]), *[rng.choice([0, 1, None]) for _ in range(3)]) for i in range(n)]
    verdicts = {"key": rng.choice(["ck", "allow"]), "ga": rng.choice(["ca", "allow", "forbid"]), "gb": rng.choice(["cb", "ca", "forbid"])}
    rules = tuple(Rule("q", "p", "r", g, None if v == "allow" else Condition("t", v, "=", 1)) for g, v in verdicts.items() if v != "forbid")
    store = MetadataStore(spark)
    store.register_table(ProtectedTable("t", ("k",), lambda s: s.createDataFrame(rows, ROWS_SQL), ("ca", "cb", "ck")))
    store.install_policy(Policy("q", rules, {("t", "k"): "key", ("t", "a"): "ga", ("t", "b"): "gb", ("t", "c"): "gb"}))
    at = {"ca": 4, "cb": 5, "ck": 6}

    def test(verdict):
        return (lambda r: True) if verdict == "allow" else (lambda r: False) if verdict == "forbid" else (lambda r: r["#"][at[verdict]] == 1)

    visible = {"k": test(verdicts["key"]), "a": test(verdicts["ga"]), "b": test(verdicts["gb"]), "c": test(verdicts["gb"])}
    return store, [dict(zip(COLUMNS, r, strict=False)) | {"#": r} for r in rows], visible


def rows_of(df):
    return Counter(tuple((c, repr(v)) for c, v in r.asDict().items()) for r in df.collect())


def want(rows):
    return Counter(tuple((c, repr(v)) for c, v in r.items()) for r in rows)


@pytest.mark.parametrize("seed", range(6))
def test_definitions_and_rewrites(spark, seed):
    store, rows, visible = made(spark, seed)
    t = store.tables["t"]
    assert rows_of(protect(t, WHO, store=store, semantics="strict")) == want(bf.strict(rows, visible))
    by_table = want(bf.table(rows, visible, ("k",)))
    assert rows_of(protect(t, WHO, store=store)) == by_table
    assert rows_of(protect(t, WHO, store=store, barrier=True)) == by_table
    assert rows_of(protect_table(t, WHO, store=store)) == by_table
    by_query = want(bf.query(rows, visible, ("a", "c")))
    for mode in ("definition", "auto"):
        assert rows_of(projection(t, WHO, ["a", "c"], store=store, mode=mode)) == by_query
    # the outer-join form keeps natively null cells, as the pre-filter does
    pre = rows_of(projection(t, WHO, ["a", "c"], store=store, mode="prefilter"))
    for match in ("coalesce", "any"):
        assert rows_of(protect_query(t, WHO, store=store, projected=["a", "c"], key_match=match).select("a", "c")) == pre
    for q, sem in (("select a, c from t", "query"), ("select k, a, b, c from t", "table")):
        got = EnforcedSession(spark, store, semantics=sem).sql(q, principal=WHO)
        assert rows_of(got) == (by_query if sem == "query" else by_table)


def test_nan_is_a_value(spark):
    df = spark.createDataFrame([(float("nan"), None), (None, None)], "a double, b double")
    assert discard_all_null(df).count() == 1


def test_monotone_and_default_deny(spark):
    store, rows, _ = made(spark, 1)
    before = protect(store.tables["t"], WHO, store=store, semantics="strict")
    seen = before.select([F.count(c).alias(c) for c in COLUMNS]).first()
    policy = store.donor_policies()["q"]
    store.install_policy(Policy("q", (*policy.rules, Rule("q", "p", "r", "gb")), policy.categories))
    after = protect(store.tables["t"], WHO, store=store, semantics="strict").select([F.count(c).alias(c) for c in COLUMNS]).first()
    assert all(after[c] >= seen[c] for c in COLUMNS)
    nobody = protect(store.tables["t"], Principal("x", "y"), store=store, policy_id="q", semantics="strict")
    assert nobody.select([F.count(c) for c in COLUMNS]).first() == (0,) * 4 and nobody.schema == before.schema


def test_install_checks(spark):
    store = MetadataStore(spark)
    store.register_table(ProtectedTable("t", ("k",), lambda s: s.createDataFrame([(1, 2), (1, 3)], "k long, a long")))
    good = {("t", "k"): "key", ("t", "a"): "ga"}
    with pytest.raises(PolicyError, match="unique"):
        store.install_policy(Policy("p", (), good))
    with pytest.raises(PolicyError, match="no category"):
        store.install_policy(Policy("p", (), {("t", "a"): "ga"}), check_key=False)
    with pytest.raises(PolicyError, match="partly"):
        store.install_policy(Policy("p", (Rule("p", "x", "y", "ga", Condition("t", "", "=", 1)),), good), check_key=False)
    with pytest.raises(PolicyError, match="no columns"):
        store.install_policy(Policy("p", (), good | {("t", "z"): "ga"}), check_key=False)
    with pytest.raises(PolicyError):
        Condition("t", "a", "~", 1)


@pytest.mark.parametrize("query", ["delete from customer", "select 1; select 2", "select * from parquet.`/tmp/x`", "select input_file_name() from customer", "cache table customer", "create view v as select 1", "select * from nowhere", "show tables", "select * from orders for update"])
def test_side_doors_are_closed(spark, small, query):
    with pytest.raises(PolicyError):
        enforced(spark, small).sql(query, app="charity_app")


def test_unknown_application_gets_nothing(spark, small):
    with pytest.raises(PolicyError):
        enforced(spark, small).sql("select * from customer", app="other_app")
    with pytest.raises(PolicyError):
        enforced(spark, small).sql("select * from customer")


def test_clause_and_comments():
    text, who = split_clause("select 'for purpose x recipient y' -- for purpose a recipient b\n from t FOR PURPOSE `s p` RECIPIENT 'r';")
    assert who == Principal("s p", "r") and text.rstrip().endswith("from t")
    assert split_clause("select 1")[1] is None


def test_cte_may_take_a_table_name(spark, small):
    s = enforced(spark, small)
    got = s.sql("with orders as (select c_custkey from customer) select count(*) n from orders", app="charity_app").first()["n"]
    assert got == s.table("customer", app="charity_app").count()


def test_quoted_and_mixed_case_names(spark, small):
    s = enforced(spark, small)
    assert s.sql("select count(*) n from `Customer`", app="charity_app").first() == s.sql("select count(*) n from CUSTOMER c", app="charity_app").first()


def test_star_never_shows_choices(spark, small):
    assert enforced(spark, small).sql("select * from orders", app="charity_app").columns == ["o_orderkey", "o_custkey", "o_orderstatus", "o_totalprice", "o_orderdate", "o_orderpriority"]


def test_lineage(spark, small):
    s = enforced(spark, small, "strict")
    names = set(store_of(spark, small).tables)
    run = lambda q: s.sql(q, app="charity_app")
    assert lineage.projected_columns(run("select c_name, upper(c_mktsegment) u from customer where c_acctbal > 1"), names) == {"customer": {"c_name", "c_mktsegment"}}
    assert lineage.projected_columns(run("with x as (select c_name n from customer) select n from x union all select s_name from supplier"), names) == {"customer": {"c_name"}, "supplier": {"s_name"}}
    assert lineage.projected_columns(run("select count(*) n from customer"), names) == {"customer": set()}
    assert lineage.prefilter_is_exact(run("select distinct c_name from customer where c_acctbal > 1"), names)
    for q in ("select count(c_name) n from customer", "select coalesce(c_name, 'x') n from customer", "select a.c_name, b.c_name d from customer a join customer b on a.c_custkey = b.c_custkey", "select c_name, 1 one from customer", "select c_name from customer order by c_acctbal limit 3"):
        assert not lineage.prefilter_is_exact(run(q), names), q


def test_prefilter_differs_where_it_may(spark, medium):
    define, pre = enforced(spark, medium, "query"), enforced(spark, medium, "query", mode="prefilter")
    n = lambda s, q: s.sql(q, app="charity_app").count()
    join = "select c_name, o_totalprice from customer join orders on c_custkey = o_custkey"
    assert (n(define, join), n(pre, join)) == (5038, 1668)
    group = "select c_mktsegment, count(*) n from customer group by c_mktsegment"
    assert (n(define, group), n(pre, group)) == (6, 5)
    literal = "select c_name, 1 as one from customer"
    assert (n(define, literal), n(pre, literal)) == (1500, 744)
    none = enforced(spark, medium, "query", mode="prefilter", empty_projection="none")
    assert none.sql("select count(*) n from customer", app="charity_app").first()["n"] == 0


def test_golden_numbers(spark, medium):
    counts = lambda sem, q: tuple(enforced(spark, medium, sem).sql(q, app="charity_app").first())
    assert counts("strict", "select count(*), count(c_custkey), count(c_name), count(c_acctbal), count(c_nationkey) from customer") == (1500, 1354, 744, 744, 146)
    assert counts("table", "select count(*), count(c_name), count(c_nationkey) from customer") == (1354, 675, 134)
    assert counts("strict", "select count(*), count(o_orderkey), count(o_custkey), count(o_totalprice), count(o_orderdate), count(o_orderstatus) from orders") == (15000, 13511, 7495, 7499, 15000, 0)
    assert counts("strict", "select count(*), count(user_id), count(value), count(distinct user_id) from events") == (10000, 4730, 1086, 72)
    assert counts("strict", "select count(text) from documents") == (341,)
    strict = enforced(spark, medium, "strict").table("customer", app="charity_app")
    assert strict.distinct().count() == 1428


def test_hidden_values_do_not_interfere(spark):
    """Other raw values in hidden cells change nothing, errors included."""
    outs = []
    for secret in (1, 77):
        rows = [(1, secret, 0, 0), (2, 5, 1, 1), (3, secret, 1, 0)]
        store = MetadataStore(spark)
        store.register_table(ProtectedTable("t", ("k",), lambda s, rows=rows: s.createDataFrame(rows, "k long, v long, ck int, cv int"), ("ck", "cv")))
        store.install_policy(Policy("q", (Rule("q", "p", "r", "key", Condition("t", "ck")), Rule("q", "p", "r", "val", Condition("t", "cv"))), {("t", "k"): "key", ("t", "v"): "val"}))
        s = EnforcedSession(spark, store, barrier=True)
        outs.append([sorted(map(tuple, s.sql(q, principal=WHO).collect()), key=str) for q in ("select * from t", "select k from t where 1 / (v - 1) > 0", "select k from t where 1 / (k - 1) > 0", "select k from t order by v desc, k limit 1", "select k from t where v is null")])
    assert outs[0] == outs[1]


def test_user_functions_see_masked_values(spark, small, tmp_path):
    df = enforced(spark, small, "table", barrier=True).table("customer", app="charity_app")
    log = str(tmp_path / "seen")

    def note(key, value):
        with open(log, "a") as f:
            f.write(f"{key} {value}\n")
        return True

    df.where(F.udf(note, "boolean")("c_custkey", "c_acctbal")).count()
    store = store_of(spark, small)
    allowed = {(str(r.c_custkey), str(r.c_acctbal)) for r in protect(store.tables["customer"], demo.CHARITY, store=store).collect()}
    assert {tuple(x.split()) for x in open(log)} <= allowed | {("None", "None")}


@pytest.mark.parametrize("kind", ["internal", "null_coded", "multi", "single", "folded", "set", "set_external", "bitmap", "refusals"])
def test_layouts_agree(spark, small, kind):
    base = framequeries.layout(spark, small, "internal")
    assert measures.leak_report(framequeries.layout(spark, small, kind), base) == {"leaked": 0, "suppressed": 0}


def test_duplicate_external_keys_do_not_fan_out(spark, small):
    names, key = ["identity_choice", "link_choice", "commercial_choice"], ("o_orderkey",)
    held = {c: df.union(df).union(spark.createDataFrame([(None,), (10**9,)], "o_orderkey long")) for c, df in choices.to_multi_external(demo.stored(spark, small, "orders"), key, names).items()}
    table = demo.protected(small, "orders", source=lambda s: demo.given(s, small, "orders"), hidden_columns=(), storage=choices.MultiExternal(key, held))
    store = demo.store(spark, small, replace={"orders": lambda: table})
    base = store_of(spark, small)
    assert measures.leak_report(protect(table, demo.CHARITY, store=store), protect(base.tables["orders"], demo.CHARITY, store=base)) == {"leaked": 0, "suppressed": 0}


def test_views_follow_the_policy_and_data(spark, small, tmp_path):
    store = demo.store(spark, small)
    held, state = views.Views(store), ["one"]
    held.materialize("customer", demo.CHARITY, str(tmp_path / "v"), snapshot=lambda: state[0])
    assert held.read("customer", demo.CHARITY).count() == protect(store.tables["customer"], demo.CHARITY, store=store).count()
    state[0] = "two"
    with pytest.raises(PolicyError, match="stale"):
        held.read("customer", demo.CHARITY)
    held.refresh("customer", demo.CHARITY)
    assert held.read("customer", demo.CHARITY).count()
    store.drop_policy(demo.POLICY)
    with pytest.raises(PolicyError):
        held.read("customer", demo.CHARITY, policy_id=demo.POLICY)
    assert held.drop_stale()


def test_metadata_round_trip(spark, small, tmp_path):
    store = demo.store(spark, small)
    store.save(str(tmp_path / "meta"))
    other = MetadataStore(spark, path=str(tmp_path / "meta"))
    other.tables = dict(store.tables)
    other.load()
    for t, cats in demo.CATEGORIES.items():
        for cols in cats.values():
            for c in cols:
                assert other.column_verdict(demo.POLICY, demo.CHARITY, t, c) == store.column_verdict(demo.POLICY, demo.CHARITY, t, c)
    assert other.principal_of("charity_app") == (demo.POLICY, demo.CHARITY)
    assert store.verdict(demo.POLICY, demo.CHARITY, "orders", "handling") is Verdict.FORBID


def test_effective_selectivity(spark, medium):
    n = 15000
    got = workloads.w4_query(spark, medium, 2).count() / n
    want = measures.effective_selectivity([0.1, 0.1])
    assert abs(got - want) < 3 * (want * (1 - want) / n) ** 0.5


def test_every_type_is_masked(spark):
    df = spark.sql("select 1L k, cast(1 as decimal(5,2)) d, date'2020-01-01' x, timestamp'2020-01-01 00:00:00' t, array(1f) a, map('a', 1) m, named_struct('f', 1) s, interval 1 day i, binary('z') b, 0 c")
    store = MetadataStore(spark)
    store.register_table(ProtectedTable("t", ("k",), lambda s: df, ("c",)))
    cols = [c for c in df.columns if c not in ("k", "c")]
    store.install_policy(Policy("q", (Rule("q", "p", "r", "key"), Rule("q", "p", "r", "g", Condition("t", "c"))), {("t", "k"): "key"} | {("t", c): "g" for c in cols}))
    out = protect(store.tables["t"], WHO, store=store)
    assert [f.dataType for f in out.schema] == [f.dataType for f in df.drop("c").schema] and all(out.first()[c] is None for c in cols)
