"""Protected streams: masks keep no state, so batch plans serve streams as they are (§2.M)."""

from __future__ import annotations

import logging
import uuid

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from disclosure import demo
from disclosure.catalog import MetadataStore
from disclosure.model import Principal, ProtectedTable, Verdict
from disclosure.rewrite_case import protect
from disclosure.sources import SCHEMAS, shared_root

log = logging.getLogger(__name__)


def events_source(spark: SparkSession, path: str) -> DataFrame:
    """Event files as a stream, with the declared schema."""
    return spark.readStream.schema(SCHEMAS["events"]).parquet(path)


def protect_stream(sdf: DataFrame, table: ProtectedTable, principal: Principal, *, store: MetadataStore, semantics: str = "table", event_time: str | None = None, policy_id: str | None = None) -> DataFrame:
    """A stream as a principal sees it. An event-time column that may be hidden makes rows vanish under a watermark: warned."""
    if event_time:
        verdict, _ = store.column_verdict(policy_id or store.policy_for(principal), principal, table.name, event_time)
        if verdict is not Verdict.ALLOW:
            log.warning("event time %s.%s is not always visible; rows without it are dropped by watermarks", table.name, event_time)
    return protect(table, principal, store=store, semantics=semantics, policy_id=policy_id, scan=sdf)


def with_choices(sdf: DataFrame, name: str) -> DataFrame:
    """The stored choices of a given table beside the stream's rows."""
    from disclosure import synth

    return sdf.withColumns({c: synth.choice(*where) for c, where in demo.CHOICES.get(name, {}).items()})


def _checkpoint(spark: SparkSession) -> str:
    return f"{shared_root(spark)}/stream-{uuid.uuid4().hex}"


def run_available_now(sdf: DataFrame, name: str | None = None, mode: str = "append") -> DataFrame:
    """Drain a stream once and return what it wrote; append streams go to Parquet, others to a memory table."""
    spark = sdf.sparkSession
    at = _checkpoint(spark)
    if mode == "append":
        query = sdf.writeStream.format("parquet").option("path", f"{at}/out").option("checkpointLocation", f"{at}/state").trigger(availableNow=True).start()
        query.awaitTermination()
        return spark.read.schema(sdf.schema).parquet(f"{at}/out")
    name = name or f"drained_{uuid.uuid4().hex}"
    query = sdf.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", f"{at}/state").trigger(availableNow=True).start()
    query.awaitTermination()
    return spark.table(name)


def flagged_by(sdf: DataFrame, choices: DataFrame, key: str, flag: str) -> DataFrame:
    """Stream-static left join with a table of keys that opted in, read again at each trigger; keys count once."""
    listed = choices.select(F.col(key).alias("__key"), F.lit(True).alias(flag)).distinct()
    return sdf.join(listed, F.col(key) == F.col("__key"), "left").drop("__key")


def latest_choices(updates: DataFrame, keys: list[str], at: str) -> DataFrame:
    """The last decision of each donor and choice in a batch of updates."""
    w = Window.partitionBy(*keys).orderBy(F.col(at).desc(), F.col("value").asc())
    return updates.withColumn("__n", F.row_number().over(w)).where("__n = 1").drop("__n")


def _versions(spark: SparkSession, path: str) -> list[int]:
    """Numbers of the completely written versions under a path."""
    jvm = spark.sparkContext._jvm
    root = jvm.org.apache.hadoop.fs.Path(path)
    fs = root.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())
    if not fs.exists(root):
        return []
    names = [s.getPath().getName() for s in fs.listStatus(root)]
    done = [int(n[1:]) for n in names if n[0] == "v" and n[1:].isdigit() and fs.exists(jvm.org.apache.hadoop.fs.Path(f"{path}/{n}/_SUCCESS"))]
    return sorted(done)


def apply_choice_updates(stream: DataFrame, keys: list[str], at: str, path: str, checkpoint: str, keep: int = 2) -> None:
    """Keep a table of latest choices: each micro-batch is merged with the table and written as a new version.

    `checkpoint` must outlive the query, so that a restart goes on where it stopped. Whatever the
    checkpoint says, a batch is merged with the newest version there is: a batch that comes twice
    changes nothing, and choices whose source files are gone stay. A version counts once it is
    written whole; the newest `keep` stay, for readers that are still at the one before.
    """

    def merge(batch: DataFrame, number: int) -> None:
        spark = batch.sparkSession
        known = _versions(spark, path)
        fresh = batch.unionByName(spark.read.schema(batch.schema).parquet(f"{path}/v{known[-1]}")) if known else batch
        new = known[-1] + 1 if known else 0
        latest_choices(fresh, keys, at).write.mode("overwrite").parquet(f"{path}/v{new}")
        for old in known[: max(0, len(known) + 1 - keep)]:
            gone = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(f"{path}/v{old}")
            gone.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(gone, True)

    query = stream.writeStream.foreachBatch(merge).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    query.awaitTermination()


def current_choices(spark: SparkSession, path: str) -> DataFrame:
    """The newest complete version."""
    return spark.read.parquet(f"{path}/v{_versions(spark, path)[-1]}")
