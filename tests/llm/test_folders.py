"""Where intermediate tables go."""

from types import SimpleNamespace

import pytest

from disclosure.llm import common


def test_an_unnamed_folder_is_an_error_on_a_cluster():
    conf, context = SimpleNamespace(get=lambda *_: None), SimpleNamespace(getCheckpointDir=lambda: None, master="spark://host:7077")
    with pytest.raises(RuntimeError, match="spark.checkpoint.dir"):
        common.shared_dir(SimpleNamespace(conf=conf, sparkContext=context))


def test_groups_meet_their_rows_whatever_their_size(spark, monkeypatch):
    rows = spark.range(1000).selectExpr("id", "case when id < 600 then 0 else id % 50 end k")
    groups = rows.groupBy("k").count().withColumnRenamed("count", "n").where("k <> 7")
    want = sorted(tuple(r) for r in rows.join(groups, "k").select("id", "k", "n").collect())
    for most in (1, 3, 10**6):
        monkeypatch.setattr(common, "LARGE_GROUPS", most)
        got = common.join_groups(rows, groups, "k", "n", 1000, rows.groupBy("k").count().withColumnRenamed("count", "n"))
        assert sorted(tuple(r) for r in got.select("id", "k", "n").collect()) == want
