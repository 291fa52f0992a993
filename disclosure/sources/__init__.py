"""Sources and sinks: given tables with declared schemas, clustered layouts, and readers of usual formats."""

from __future__ import annotations

import tempfile

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Schemas of the given tables.
SCHEMAS = {
    "region": "r_regionkey int, r_name string",
    "nation": "n_nationkey int, n_name string, n_regionkey int",
    "customer": "c_custkey long, c_name string, c_nationkey int, c_acctbal double, c_mktsegment string",
    "supplier": "s_suppkey long, s_name string, s_nationkey int, s_acctbal double",
    "part": "p_partkey long, p_name string, p_brand string, p_type string, p_size int, p_retailprice double",
    "orders": "o_orderkey long, o_custkey long, o_orderstatus string, o_totalprice double, o_orderdate timestamp_ntz, o_orderpriority string",
    "lineitem": "l_orderkey long, l_partkey long, l_suppkey long, l_linenumber int, l_quantity double, l_extendedprice double, l_discount double, l_tax double, l_returnflag string, l_linestatus string, l_shipdate timestamp_ntz",
    "events": "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string",
    "documents": "doc_id long, text string, lang string, source string, n_chars long",
    "embeddings": "vec_id long, embedding array<float>, label int",
    "pages": "page_id long, url string, html string",
    "benchmark": "item_id long, text string",
    "labels": "doc_id long, quality int, toxic int",
    "conversations": "conv_id long, turn long, role string, text string",
}


def shared_root(spark: SparkSession) -> str:
    """The folder that the cluster names in spark.checkpoint.dir; on one machine that names none, a temporary one.

    Off one machine every executor would write to a disk of its own, so there an unnamed folder is an error.
    """
    named = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not named and not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    return named or tempfile.gettempdir()


def given(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One of the given tables; the files' own types are kept where they differ from the declared ones."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read_any(spark: SparkSession, path: str, fmt: str = "parquet", schema: str | None = None, **options) -> DataFrame:
    """Parquet, ORC, JSON, CSV, XML or text with a declared schema."""
    reader = spark.read.format(fmt).options(**options)
    return (reader.schema(schema) if schema else reader).load(path)


def write_any(df: DataFrame, path: str, fmt: str = "parquet", mode: str = "overwrite", partition_by: tuple[str, ...] = (), **options) -> None:
    """A protected result into any sink of Spark's writers; `noop` runs the query only."""
    writer = df.write.format(fmt).mode(mode).options(**options)
    writer = writer.partitionBy(*partition_by) if partition_by else writer
    writer.save() if fmt == "noop" else writer.save(path)


def cluster(df: DataFrame, columns: list[str], path: str, files: int | None = None, rows_per_group: int | None = None) -> None:
    """Write so that rows with like choices share row groups, which makes min/max skipping work (O2, O3)."""
    by = [F.col(c) for c in columns]
    dealt = df.repartitionByRange(files, *by) if files else df.repartitionByRange(*by)
    writer = dealt.sortWithinPartitions(*by).write.mode("overwrite")
    if rows_per_group:
        writer = writer.option("parquet.block.row.count.limit", str(rows_per_group))
    writer.parquet(path)
