"""Streams give what the batch plans give."""

from collections import Counter

from pyspark.sql import functions as F

from disclosure import demo, streaming
from disclosure.plans import framequeries
from disclosure.plans.sqlqueries import enforced, store_of
from disclosure.synth import choice_sql


def bag(df):
    return Counter(map(tuple, df.collect()))


def test_masked_stream_equals_batch(spark, small):
    batch = enforced(spark, small).table("events", app="charity_app").select("event_id", "user_id", "event_type", "value")
    assert bag(framequeries.stream_mask_events_run(spark, small)) == bag(batch)


def test_static_choices(spark, small):
    batch = enforced(spark, small, "strict").table("events", app="charity_app").select("event_id", "user_id")
    assert bag(framequeries.stream_static_choices(spark, small)) == bag(batch)


def test_discard_in_stream(spark, small):
    batch = enforced(spark, small, "query").sql("select user_id, value from events", app="charity_app")
    assert bag(framequeries.stream_query_semantics(spark, small)) == bag(batch)


def test_dedup_keeps_each_event_once(spark, small):
    got = framequeries.stream_dedup(spark, small)
    assert got.count() == got.select("event_id").distinct().count() == demo.given(spark, small, "events").count()


def test_closed_windows_hold_batch_counts(spark, small):
    batch = enforced(spark, small).sql("select window.start begin, event_type, count(user_id) seen from events group by window(ts, '1 day'), event_type", app="charity_app")
    got = bag(framequeries.stream_late_data(spark, small))
    assert got and not got - bag(batch.select(F.col("begin").cast("timestamp"), "event_type", "seen"))


def test_stream_join_equals_batch(spark, small):
    ev = enforced(spark, small).table("events", app="charity_app").withColumn("ts", F.col("ts").cast("timestamp"))
    a = ev.where("event_type = 'signup'").select(F.col("user_id").alias("u"), F.col("ts").alias("signed"))
    b = ev.where("event_type = 'purchase'").select(F.col("user_id").alias("v"), F.col("ts").alias("bought"))
    batch = a.join(b, F.expr("u = v and bought >= signed and bought <= signed + interval 1 day")).select("u", "signed", "bought")
    assert bag(framequeries.stream_join(spark, small)) == bag(batch)


def test_choice_updates_over_several_batches(spark, tmp_path):
    rows = [(u, c, (u + c + n) % 2, n) for n in range(6) for u in range(5) for c in range(2) if (u + n) % 3]
    src = str(tmp_path / "in")
    for n in range(6):
        spark.createDataFrame([r for r in rows if r[3] == n] or [(99, 0, 0, n)], "user_id long, choice_id int, value int, changed_at int").coalesce(1).write.mode("append").parquet(src)
    sdf = spark.readStream.schema("user_id long, choice_id int, value int, changed_at int").option("maxFilesPerTrigger", 1).parquet(src)
    streaming.apply_choice_updates(sdf, ["user_id", "choice_id"], "changed_at", str(tmp_path / "out"), str(tmp_path / "state"))
    latest = {}
    for u, c, v, n in sorted(rows, key=lambda r: r[3]):
        latest[(u, c)] = v
    assert {(r.user_id, r.choice_id): r.value for r in streaming.current_choices(spark, str(tmp_path / "out")).where("user_id < 99").collect()} == latest


def test_choices_outlive_restarts_and_lost_files(spark, tmp_path):
    """A new checkpoint over a source without its old files loses no choice; a batch that comes again changes none."""
    schema, out = "user_id long, choice_id int, value int, changed_at int", str(tmp_path / "out")
    stream = lambda n: spark.readStream.schema(schema).parquet(str(tmp_path / f"in{n}"))
    spark.createDataFrame([(1, 0, 0, 5), (2, 0, 1, 5)], schema).write.parquet(str(tmp_path / "in0"))
    spark.createDataFrame([(2, 0, 0, 6), (1, 0, 1, 4)], schema).write.parquet(str(tmp_path / "in1"))
    for n, state in ((0, "a"), (1, "b"), (1, "c"), (0, "d")):
        streaming.apply_choice_updates(stream(n), ["user_id", "choice_id"], "changed_at", out, str(tmp_path / state))
    assert {(r.user_id, r.value) for r in streaming.current_choices(spark, out).collect()} == {(1, 0), (2, 0)}
    assert len(streaming._versions(spark, out)) == 2
    (tmp_path / "out" / "v99").mkdir()  # begun, not complete
    assert streaming.current_choices(spark, out).count() == 2


def test_event_time_warning(spark, small, caplog):
    store = store_of(spark, small)
    df = demo.stored(spark, small, "events")
    streaming.protect_stream(df, store.tables["events"], demo.CHARITY, store=store, event_time="user_id")
    assert "event time" in caplog.text
    assert df.where(F.expr(choice_sql("user_id", 2, 50))).count() == df.where("person_choice = 1").count()


def test_event_files_arriving_late_and_out_of_order(spark, small, tmp_path):
    """Day files in shuffled order: masks do not depend on arrival."""
    from disclosure.sources import SCHEMAS

    days = demo.given(spark, small, "events").withColumn("d", F.dayofyear("ts") % 3)
    for d in (2, 0, 1):
        days.where(F.col("d") == d).drop("d").coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    store = store_of(spark, small)
    sdf = streaming.with_choices(streaming.events_source(spark, str(tmp_path / "in")), "events")
    got = streaming.run_available_now(streaming.protect_stream(sdf, store.tables["events"], demo.CHARITY, store=store))
    assert bag(got) == bag(enforced(spark, small).table("events", app="charity_app"))
    for name, schema in SCHEMAS.items():
        read = demo.given(spark, small, name).schema
        assert [(f.name, f.dataType) for f in read] == [(f.name, f.dataType) for f in spark.createDataFrame([], schema).schema], name
