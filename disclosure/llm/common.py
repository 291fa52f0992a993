"""Small helpers shared by the training-data operators."""

from __future__ import annotations

import atexit
import ctypes
import ctypes.util
import gc
import shutil
import tempfile
import uuid
from collections.abc import Callable
from contextlib import contextmanager

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

UPPER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
LOWER = UPPER.lower()


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One of the given Parquet tables."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that the cluster names in spark.checkpoint.dir.

    Only where the session names none and runs on one machine (tests), a temporary folder is set.
    """
    named = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not named:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        named = tempfile.mkdtemp(prefix="checkpoints-")
        atexit.register(shutil.rmtree, named, True)
        spark.sparkContext.setCheckpointDir(named)
    return named


def materialise(df: DataFrame, tag: str) -> DataFrame:
    """Write `df` once under the shared folder and read it back: cuts lineage, survives lost executors.

    The written folder is removed when the driver's JVM ends.
    """
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{tag}-{uuid.uuid4().hex}"
    jvm = spark.sparkContext._jvm
    target = jvm.org.apache.hadoop.fs.Path(path)
    target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).deleteOnExit(target)
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


@contextmanager
def released_shuffles(spark: SparkSession):
    """Inside, a finished write drops its shuffle files at once: what it wrote stands in for them."""
    key = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
    before = spark.conf.get(key, None)
    spark.conf.set(key, "true")
    try:
        yield
    finally:
        spark.conf.unset(key) if before is None else spark.conf.set(key, before)


#: Bytes of an Arrow batch between Spark and Python workers.
BATCH_BYTES = 2 << 20


def batched(df: DataFrame, function: Callable, schema) -> DataFrame:
    """mapInArrow with small batches, whose workers give memory back when a task ends.

    The session's own limit on the bytes of a batch is lowered where it is higher.
    """
    key = "spark.sql.execution.arrow.maxBytesPerBatch"
    held = df.sparkSession.conf.get(key, None) or ""
    if not held.rstrip("bB").isdigit() or not 0 < int(held.rstrip("bB")) <= BATCH_BYTES:
        df.sparkSession.conf.set(key, str(BATCH_BYTES))

    def run(batches):
        try:
            yield from function(batches)
        finally:
            release_memory()

    return df.mapInArrow(run, schema)


def release_memory() -> None:
    """Hand freed memory of this process back to the machine; workers live longer than tasks."""
    gc.collect()
    pa.default_memory_pool().release_unused()
    libc = ctypes.util.find_library("c")
    if libc and hasattr(trim := ctypes.CDLL(libc), "malloc_trim"):
        trim.malloc_trim(0)


def parts(spark: SparkSession) -> int:
    """Number of shuffle partitions of the session."""
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def lower_ascii(col):
    """Lower-case A-Z only."""
    return F.translate(col, UPPER, LOWER)


def place(docs: DataFrame, name: str) -> int:
    """Position of a column: the first with the very name, else the first that differs in case only."""
    names = docs.columns
    return names.index(name) if name in names else [n.lower() for n in names].index(name.lower())


def numbered(docs: DataFrame) -> DataFrame:
    """`docs` with its columns renamed c0, c1, ..., so that no name of the input clashes with a name used inside."""
    return docs.toDF(*[f"c{i}" for i in range(len(docs.columns))])


def picked(docs: DataFrame, **wanted: str) -> DataFrame:
    """The wanted columns alone under new names; other columns, whatever their names, do not matter."""
    own = numbered(docs)
    return own.select(*[F.col(f"c{place(docs, name)}").alias(new) for new, name in wanted.items()])


#: Row keys (16 bytes each) up to this many are broadcast, more are joined by a shuffle.
BROADCAST_KEYS = 1_000_000
#: At most so many groups are called large and broadcast; all others meet their rows by a shuffle.
LARGE_GROUPS = 100_000


def large_from(rows: int, groups: int | None = None) -> int:
    """Rows from which a group is large, so that at most `groups` (default: LARGE_GROUPS) of all groups can be."""
    return rows // (LARGE_GROUPS if groups is None else groups) + 2


def join_groups(rows: DataFrame, groups: DataFrame, key: str, size: str, total: int, sizes: DataFrame | None = None) -> DataFrame:
    """Inner join of rows with the group that each belongs to, one row a group; `size` counts a group's rows.

    Large groups, which counting bounds to LARGE_GROUPS, are broadcast, so their rows stay where
    they are; the rows of all other groups are shuffled by key, and none of those keys is heavy.
    Where rows may have a key that no group has, `sizes` gives the counts of all keys.
    """
    is_large = F.col(size) >= large_from(total)
    large = F.broadcast((groups if sizes is None else sizes).where(is_large).select(key))
    heavy = rows.join(F.broadcast(groups.where(is_large)), key)
    return heavy.unionByName(rows.join(large, key, "left_anti").join(groups.where(~is_large), key))


def row_key(id_col: str = "doc_id", text_col: str = "text"):
    """What tells rows apart, even where ids are null or repeat: id and a hash of the text."""
    return F.struct(F.col(id_col).cast("long").alias("id"), F.xxhash64(text_col).alias("mark"))


def without_rows(docs: DataFrame, keys: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Rows of `docs` whose key is not in `keys(key)`.

    Rows with a null id or text have keys like others; rows that repeat stay or go together; a key
    may be listed more than once; an empty table of keys keeps every row, an empty `docs` gives
    none. Columns of any name are kept as they are. Texts of any length count by their hash.
    """
    gone = materialise(keys.select(F.col("key.id").alias("gone_id"), F.col("key.mark").alias("gone_mark")).distinct(), "dropped-rows")
    if gone.count() <= BROADCAST_KEYS:
        gone = F.broadcast(gone)
    own = numbered(docs)
    met = F.col(f"c{place(docs, id_col)}").cast("long").eqNullSafe(F.col("gone_id")) & (F.xxhash64(f"c{place(docs, text_col)}") == F.col("gone_mark"))
    return own.join(gone, met, "left_anti").toDF(*docs.columns)
