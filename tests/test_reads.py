"""Registered queries that read a given table through Spark, with the result of their SQL."""

from collections import Counter

import duckdb
import pytest

from disclosure import measures
from disclosure.plans import registry

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


@pytest.mark.parametrize("name", ["audit_report", "key_forbidden_empty", "meta_categories", "meta_rules", "query_prefilter_forbid", "resolve_categories", "resolve_verdicts", "view_map"])
def test_reads_given_rows(spark, small, name):
    before = measures._stages(spark)
    df = registry.queries()[name](spark, small)
    got = Counter(map(tuple, df.collect()))
    spark.sparkContext._jsc.sc().listenerBus().waitUntilEmpty(10_000)
    assert sum(v[1] for k, v in measures._stages(spark).items() if k not in before) >= 100
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{small}/{t}.parquet'")
    want = con.execute(registry.oracle_sql()[name])
    assert [c[0] for c in want.description] == df.columns
    assert got == Counter(want.fetchall()) and got
