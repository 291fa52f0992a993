"""Nested masks, SQL helpers, layouts on disk, audit, and the driver contract."""

import json
from types import SimpleNamespace

import pytest
from pyspark.errors import ParseException
from pyspark.sql import functions as F

import __spark_entry__ as entry
from disclosure import audit, choices, demo, functions, measures
from disclosure.masks import mask, mask_field, mask_json_key
from disclosure.model import PolicyError
from disclosure.plans.sqlqueries import enforced, store_of
from disclosure.session import EnforcedSession
from disclosure.sources import read_any, shared_root, write_any


def test_nested_masks(spark):
    df = spark.sql("select 1 c, named_struct('a', 1, 'b', 'x') s, '{\"k\": 1, \"z\": \"q\"}' j union all select 0, named_struct('a', 1, 'b', 'x'), '{\"k\": 1, \"z\": \"q\"}'")
    rows = {r.c: r for r in df.select("c", mask_field("s", "b", F.col("c") == 1), mask_json_key("j", "k", F.col("c") == 1)).collect()}
    assert rows[1].s.b == "x" and rows[0].s.b is None and rows[0].s.a == 1
    assert json.loads(rows[1].j) == {"k": 1, "z": "q"} and json.loads(rows[0].j) == {"z": "q"}


def test_placeholders(spark):
    df = spark.sql("select 1 c, 5 v union all select 0, 5 union all select 1, null")
    flags = df.select(*mask("v", df.schema["v"].dataType, F.col("c") == 1, placeholder="flag")).collect()
    assert sorted(map(str, flags)) == ["Row(v=5, v__withheld=False)", "Row(v=None, v__withheld=False)", "Row(v=None, v__withheld=True)"]
    boxed = df.select(*mask("v", df.schema["v"].dataType, None, forbidden=True, placeholder="struct")).first()
    assert boxed.v.value is None and boxed.v.withheld


def test_sql_helpers(spark):
    functions.register(spark)
    assert tuple(spark.sql("select choice_contains(array(1, 2), 2), choice_contains(null, 1), masked('x', false)").first()) == (True, False, None)


def test_layout_conversions_round_trip(spark, small):
    names, ids, key = ["identity_choice", "link_choice", "commercial_choice"], {"identity_choice": 0, "link_choice": 1, "commercial_choice": 2}, ("o_orderkey",)
    df = demo.stored(spark, small, "orders").select("o_orderkey", *names)
    single = choices.convert("internal", "single")(df, key, names, ids)
    back = choices.convert("single", "internal")(single, key, ids)
    assert measures.leak_report(back.select(df.columns), df.where(" or ".join(f"{c} = 1" for c in names))) == {"leaked": 0, "suppressed": 0}
    sets = choices.convert("single", "set")(single, key)
    direct = choices.to_sets(df, names, ids).where(F.size("choices") > 0)
    assert measures.leak_report(sets.select("o_orderkey", "choices"), direct.select("o_orderkey", "choices")) == {"leaked": 0, "suppressed": 0}


def test_every_layout_turns_back(spark, small):
    names, ids, key = ["identity_choice", "link_choice", "commercial_choice"], {"identity_choice": 0, "link_choice": 5, "commercial_choice": 2}, ("o_orderkey",)
    df = demo.stored(spark, small, "orders").select("o_orderkey", *names)
    keys, same = df.select("o_orderkey"), lambda got: measures.leak_report(got.select(df.columns), df) == {"leaked": 0, "suppressed": 0}
    to = lambda dst, *more: choices.convert("internal", dst)(df, *more)
    assert same(choices.convert("null_coded", "internal")(to("null_coded", names), names))
    assert same(choices.convert("set", "internal")(to("set", names, ids), ids))
    assert same(choices.convert("bitmap", "internal")(to("bitmap", names, ids), ids))
    assert same(choices.convert("multi", "internal")(keys, to("multi", key, names), key))
    assert same(choices.convert("refusals", "internal")(keys, to("refusals", key, names), key))
    single = to("single", key, names, ids)
    assert measures.leak_report(choices.convert("multi", "single")(to("multi", key, names), key, ids), single) == {"leaked": 0, "suppressed": 0}
    assert measures.leak_report(choices.convert("set", "single")(to("set", names, ids), key), single) == {"leaked": 0, "suppressed": 0}


def test_choice_tables_on_disk(spark, small, tmp_path):
    names, ids, key = ["identity_choice", "link_choice"], {"identity_choice": 0, "link_choice": 1}, ("o_orderkey",)
    single = choices.to_single_external(demo.stored(spark, small, "orders"), key, names, ids)
    choices.write(single, str(tmp_path / "single"), "single")
    read = spark.read.parquet(str(tmp_path / "single")).where("choice_id = 1")
    assert "PartitionFilters: [isnotnull(choice_id" in measures.physical_plan(read) and read.count() == single.where("choice_id = 1").count()
    assert measures.bytes_of(spark, str(tmp_path / "single")) > 0


@pytest.mark.parametrize("fmt", ["parquet", "orc", "json", "csv"])
def test_results_into_files(spark, small, tmp_path, fmt):
    df = enforced(spark, small).sql("select c_custkey, c_name, c_acctbal from customer", app="charity_app")
    write_any(df, str(tmp_path / fmt), fmt)
    back = read_any(spark, str(tmp_path / fmt), fmt, "c_custkey long, c_name string, c_acctbal double")
    assert measures.leak_report(back, df) == {"leaked": 0, "suppressed": 0}


def test_measures(spark, small):
    df = demo.given(spark, small, "orders")
    assert measures.io(df)["records_read"] == df.count() and measures.elapsed(df, 2, 1) > 0
    assert abs(measures.selectivity(df, F.col("o_orderkey") % 2 == 0) - 0.5) < 0.01 and measures.overhead(2, 1) == 2


def test_audit_names_columns(spark, small, tmp_path):
    session = EnforcedSession(spark, store_of(spark, small))
    session.audit = audit.AuditLog(spark, str(tmp_path / "log"))
    session.sql("select c_name n, count(*) k from customer group by c_name", app="charity_app")
    session.sql("select o_totalprice, o_orderstatus from orders", app="charity_app")
    got = {(r.table_name, r.column_name, r.verdict) for r in session.audit.report().collect()}
    assert got == {("customer", "c_name", "condition"), ("orders", "o_totalprice", "condition"), ("orders", "o_orderstatus", "forbid")}


def test_updates_are_guarded(spark, small):
    store = store_of(spark, small)
    with pytest.raises(PolicyError):
        audit.guard_update(store.tables["orders"], demo.CHARITY, ["o_orderstatus"], demo.given(spark, small, "orders").select("o_orderkey"), store=store)


REFUSED = [
    "SELECT * FROM secret", "SELECT * FROM secret WHERE 1 IN (WITH secret AS (SELECT 1 AS a) SELECT a FROM secret)",
    "SELECT * FROM secret WHERE EXISTS (WITH secret AS (SELECT 1 AS a) SELECT a FROM secret)", "WITH x AS (WITH secret AS (SELECT 1 AS a) SELECT a FROM secret) SELECT * FROM x, secret",
    "WITH x AS (SELECT * FROM secret), secret AS (SELECT 1 AS a) SELECT * FROM x", "WITH secret AS (SELECT * FROM secret) SELECT * FROM secret",
    "(WITH secret AS (SELECT 1 AS a) SELECT a FROM secret) UNION ALL SELECT a FROM secret", "SELECT (SELECT max(a) FROM secret) FROM customer", "TABLE secret", "FROM secret SELECT a",
    "FROM customer INSERT OVERWRITE DIRECTORY '{path}' USING parquet SELECT c_custkey", "FROM customer INSERT INTO secret SELECT c_custkey", "WITH s AS (SELECT 1 AS a) INSERT INTO secret SELECT a FROM s",
    "FROM customer INSERT INTO secret SELECT c_custkey INSERT INTO secret SELECT 2", "INSERT INTO secret VALUES (3)", "INSERT OVERWRITE secret SELECT 1", "CREATE TABLE t2 AS SELECT * FROM customer",
    "CREATE TEMPORARY VIEW v AS SELECT * FROM secret", "DROP TABLE secret", "SHOW TABLES", "DESCRIBE secret", "SET spark.sql.runSQLOnFiles=true", "CACHE TABLE secret", "EXPLAIN SELECT * FROM secret",
    "DELETE FROM customer", "UPDATE customer SET c_name = 'x'", "MERGE INTO secret USING customer ON a = c_custkey WHEN MATCHED THEN DELETE", "SELECT * FROM IDENTIFIER('secret')", "SELECT * FROM spark_catalog.default.secret",
    "SELECT * FROM parquet.`{path}`", "SELECT TRANSFORM(c_custkey) USING 'cat' AS (x) FROM customer", "SELECT java_method('java.lang.System', 'exit', 0)", "EXECUTE IMMEDIATE 'SELECT * FROM secret'",
    "BEGIN SELECT * FROM secret; END", "ADD JAR 'x.jar'", "USE default", "REFRESH TABLE secret", "SELECT 1; SELECT * FROM secret", "SELECT * FROM secret VERSION AS OF 1",
]


@pytest.fixture
def secret(spark, tmp_path):
    """A stored table that no policy knows."""
    spark.sql("DROP TABLE IF EXISTS secret")
    spark.createDataFrame([(1,), (2,)], "a long").write.option("path", str(tmp_path / "secret")).saveAsTable("secret")
    yield spark
    spark.sql("DROP TABLE IF EXISTS secret")


@pytest.mark.parametrize("rewrite", ["case", "outer"])
def test_only_the_secured_route(secret, small, tmp_path, rewrite):
    session = EnforcedSession(secret, store_of(secret, small), rewrite=rewrite)
    for text in REFUSED:
        with pytest.raises((PolicyError, ParseException)):
            session.sql(text.format(path=tmp_path / "out"), app="charity_app")
    assert secret.table("secret").count() == 2 and not (tmp_path / "out").exists()


def test_a_plan_with_a_foreign_leaf_is_refused(secret, small):
    session = EnforcedSession(secret, store_of(secret, small))
    inner, views = session._session(*session._who("charity_app", None))
    with pytest.raises(PolicyError, match="own|principal"):
        session._checked(inner.sql("select * from secret"), views)
    inner.sql("create temporary view borrowed as select * from secret")
    with pytest.raises(PolicyError, match="own|principal"):
        session._checked(inner.sql("select 1 x where exists (select 1 from borrowed)"), views)


def test_names_in_scope(spark, small):
    session = enforced(spark, small)
    want = session.sql("select c_custkey k from customer where c_custkey < 20", app="charity_app")
    for text in (
        "with a as (select c_custkey k from customer), b as (select k from a where k < 20) select k from b", "with customer as (select c_custkey k from customer) select k from customer where k < 20",
        "select k from (with a as (select c_custkey k from customer) select * from a) where k < 20", "select c_custkey k from customer where c_custkey in (with r as (select id from range(20)) select id from r)",
        "with recursive r(n) as (select 0 union all select n + 1 from r where n < 19) select c_custkey k from customer join r on n = c_custkey",
        "select k from (values (1)) v(x), lateral (select c_custkey k from customer where c_custkey < 19 + x)",
    ):
        assert measures.leak_report(session.sql(text, app="charity_app"), want) == {"leaked": 0, "suppressed": 0}, text


def test_principals_from_elsewhere(spark, small):
    who = {"now": "charity_app"}
    session = EnforcedSession(spark, store_of(spark, small), principal_resolver=lambda: who["now"])
    got = session.sql("select c_name from customer")
    assert measures.leak_report(got, enforced(spark, small).sql("select c_name from customer", app="charity_app")) == {"leaked": 0, "suppressed": 0}
    who["now"] = demo.CHARITY
    assert session.sql("select c_name from customer").count() == got.count()
    who["now"] = "nobody"
    with pytest.raises(PolicyError):
        session.sql("select c_name from customer")
    with pytest.raises(PolicyError):
        enforced(spark, small).sql("select c_name from customer")


def test_explain_policy_and_listing(spark, small):
    s = enforced(spark, small)
    verdicts = {r.column_name: r.verdict for r in s.explain_policy("select * from orders", app="charity_app").collect()}
    assert verdicts["o_orderdate"] == "allow" and verdicts["o_orderstatus"] == "forbid" and verdicts["o_totalprice"] == "condition"
    assert {"orders", "customer"} <= set(s.tables(app="charity_app"))


@pytest.mark.parametrize("rewrite", ["case", "outer", "view", "auto"])
def test_rewrites_of_the_session_agree(spark, small, rewrite):
    text = "select o.o_orderkey, c.c_name from orders o join customer c on o.o_custkey = c.c_custkey"
    got, want = (EnforcedSession(spark, store_of(spark, small), rewrite=r).sql(text, app="charity_app") for r in (rewrite, "case"))
    assert measures.leak_report(got, want) == {"leaked": 0, "suppressed": 0}


def test_an_unnamed_folder_is_an_error_on_a_cluster():
    conf, context = SimpleNamespace(get=lambda *_: None), SimpleNamespace(getCheckpointDir=lambda: None, master="yarn")
    with pytest.raises(RuntimeError, match="spark.checkpoint.dir"):
        shared_root(SimpleNamespace(conf=conf, sparkContext=context))


def test_contract(spark):
    assert entry.entry(spark).count() > 0
    assert set(entry.oracle_sql()) <= set(entry.queries())
