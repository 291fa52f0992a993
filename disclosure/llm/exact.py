"""Exact dedup by deterministic block naming: blocks are sorted into integers, pairs of names are named again."""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import pyarrow as pa
import pyarrow.compute as pc
import xxhash
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from disclosure.llm.common import batched, join_groups, materialise, numbered, parts, picked, place, row_key, table, without_rows

#: Bytes of a block.
BLOCK = 8192
#: Bytes of distinct blocks that a worker holds to send copies of a block once.
FLUSH = 8 << 20
#: A name is level, partition and rank in this many bits for each of the last two.
RANK_BITS, PART_BITS = 34, 22

_OWNER = pa.struct([("row", pa.int64()), ("doc", pa.int64()), ("idx", pa.int32()), ("n", pa.int32()), ("sha", pa.string()), ("mark", pa.int64())])
_CUT = pa.schema([("key", pa.binary()), ("owners", pa.list_(_OWNER))])
_NAMED = pa.schema([("row", pa.int64()), ("doc", pa.int64()), ("idx", pa.int32()), ("n", pa.int32()), ("sha", pa.string()), ("mark", pa.int64()), ("name", pa.int64())])
_PAIR_NAMES = pa.schema([("a", pa.int64()), ("b", pa.int64()), ("name", pa.int64())])


def _cutter(block: int):
    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        row = TaskContext.get().partitionId() << 40
        owners: dict[bytes, list] = {}
        held = 0

        def flush():
            # copies met together travel as one block with several owners
            keys = list(owners)
            for at in range(0, len(keys), 1024):
                some = keys[at : at + 1024]
                lists = [[dict(zip(("row", "doc", "idx", "n", "sha", "mark"), o, strict=True)) for o in owners[k]] for k in some]
                yield pa.record_batch([pa.array(some, pa.binary()), pa.array(lists, pa.list_(_OWNER))], schema=_CUT)
            owners.clear()

        for batch in batches:
            for doc, text in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                given = text.as_buffer().to_pybytes() if text.is_valid else b""
                mark = xxhash.xxh64_intdigest(given, 42) if text.is_valid else 42  # as xxhash64 of the column
                mark -= (mark >> 63) << 64
                raw = given.lower()  # bytes.lower changes A-Z only
                n = max(1, -(-len(raw) // block))
                sha = hashlib.sha256(raw).hexdigest()
                for i in range(n):
                    part = raw[i * block : (i + 1) * block]
                    known = owners.setdefault(part, [])
                    held += 256 if known else 512 + len(part)
                    known.append((row, doc, i, n, sha if i == 0 else None, mark))
                    if held >= FLUSH:
                        yield from flush()
                        held = 0
                row += 1
        yield from flush()

    return cut


def _ranker(level: int, keys: int):
    """Names for sorted rows: equal keys, which stand next to each other, get one integer."""

    def rank(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        name = (level << (RANK_BITS + PART_BITS)) | (TaskContext.get().partitionId() << RANK_BITS)
        last = None
        for batch in batches:
            names = []
            for key in zip(*(batch.column(i).to_pylist() for i in range(keys)), strict=True):
                if key != last:
                    name, last = name + 1, key
                names.append(name)
            got = pa.array(names, pa.int64())
            if level:
                yield pa.record_batch([batch.column(0), batch.column(1), got], schema=_PAIR_NAMES)
                continue
            lists = batch.column(1)
            yield pa.record_batch([*lists.flatten().flatten(), got.take(pc.list_parent_indices(lists))], schema=_NAMED)

    return rank


def name_documents(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", block: int = BLOCK) -> DataFrame:
    """One integer name a row: equal for rows whose texts are equal after lower-casing A-Z, else different.

    Returns row, doc, sha (of the normalised text), mark (hash of the text as given) and name. Texts are cut into blocks of `block`
    bytes; blocks are dealt by hash, sorted, and numbered where they differ, so a name stands for
    the bytes themselves and cannot collide. Names of neighbouring blocks are paired and named
    again until each text has one; a name holds its level, hence texts of different block counts
    never share one. Null text counts as empty; null ids are kept; repeated rows have a name each;
    an empty table gives none; a text of any length is cut into as many blocks; no other column is
    read. A block that many rows share is sent once for each FLUSH of a worker's blocks.
    """
    spark = docs.sparkSession
    n = max(parts(spark), 1)
    if n >= 1 << PART_BITS:
        raise ValueError("too many shuffle partitions for the bits of a name")
    cut = batched(picked(docs, doc=id_col, text=text_col).select(F.col("doc").cast("long"), F.col("text").cast("binary")), _cutter(block), "key binary, owners array<struct<row:long,doc:long,idx:int,n:int,sha:string,mark:long>>")
    sorted_blocks = cut.repartition(n, "key").sortWithinPartitions("key")
    named = batched(sorted_blocks, _ranker(0, 1), "row long, doc long, idx int, n int, sha string, mark long, name long")
    named = materialise(named, "block-names")
    most = named.agg(F.max("n")).first()[0] or 1
    info = named.where("idx = 0").select("row", "doc", "sha", "mark")
    done = named.where("n = 1").select("row", "name")
    now = named.where("n > 1").select("row", "idx", "n", "name")
    level = 0
    while most > 1:
        level += 1
        half = (F.col("idx") / 2).cast("int")
        pair = now.groupBy("row", half.alias("idx")).agg(
            F.first(((F.col("n") + 1) / 2).cast("int")).alias("n"),
            F.max(F.when(F.col("idx") % 2 == 0, F.col("name"))).alias("a"),
            F.coalesce(F.max(F.when(F.col("idx") % 2 == 1, F.col("name"))), F.lit(-1)).alias("b"),
        )
        pair = materialise(pair, "name-pairs")
        # distinct pairs are few, even where one pair has a third of the rows
        distinct = pair.groupBy("a", "b").agg(F.lit(1).alias("one")).select("a", "b").repartition(n, "a", "b").sortWithinPartitions("a", "b")
        names = batched(distinct, _ranker(level, 2), "a long, b long, name long")
        now = materialise(pair.join(names, ["a", "b"]).select("row", "idx", "n", "name"), "pair-names")
        done = done.unionByName(now.where("n = 1").select("row", "name"))
        now = now.where("n > 1")
        most = -(-most // 2)
    if level:
        return info.join(done, "row")
    return named.select("row", "doc", "sha", "mark", "name")


def exact_groups(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", block: int = BLOCK) -> DataFrame:
    """Every row with the row that stays of its group of equal texts: the largest id, nulls lowest.

    Where rows repeat with the same id, exactly one of them stays. Null text equals empty text.
    Empty tables give empty results. Long texts are compared whole, block by block; columns other
    than the two are not read, whatever their names.
    """
    return _judged(docs, id_col, text_col, block).select(
        F.col("doc").alias(id_col), F.col("top.doc").alias("keep_id"), "group_size",
        (F.col("row") == F.col("top.row")).alias("kept"), F.col("sha").alias("text_sha256"),
    )


def _judged(docs: DataFrame, id_col: str, text_col: str, block: int) -> DataFrame:
    named = materialise(name_documents(docs, id_col, text_col, block), "identities")
    groups = materialise(named.groupBy("name").agg(F.max(F.struct("doc", "row")).alias("top"), F.count("*").alias("group_size")), "groups")
    return join_groups(named, groups, "name", "group_size", named.count())


def drop_copies(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", block: int = BLOCK) -> DataFrame:
    """`docs` with one row of each group of equal texts, the one that exact_groups keeps.

    Null text equals empty text, null ids rank lowest, and of rows that agree in id and text the one
    with the least hash of all columns stays. An empty table stays empty. Texts of any length are
    compared whole. All columns come out as they went in, whatever their names.
    """
    judged = materialise(_judged(docs, id_col, text_col, block).select(F.struct(F.col("doc").alias("id"), "mark").alias("key"), (F.col("row") == F.col("top.row")).alias("kept")), "judged")
    by_key = judged.groupBy("key").agg(F.max("kept").alias("kept"), F.count("*").alias("n"))
    out = without_rows(docs, by_key.where("not kept").select("key"), id_col, text_col)
    twins = materialise(by_key.where("kept and n > 1").select("key"), "twins")
    if not twins.limit(1).count():
        return out
    # identical rows cannot be told apart by key: of those, one stays
    single = without_rows(out, twins, id_col, text_col)
    own = numbered(out)
    again = own.withColumn("key", row_key(f"c{place(docs, id_col)}", f"c{place(docs, text_col)}")).join(twins, "key", "left_semi")
    one = again.groupBy("key").agg(F.min_by(F.struct(*own.columns), F.xxhash64(*own.columns)).alias("row"))
    return single.unionAll(one.select("row.*").toDF(*docs.columns))


def op9_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Exact groups of all `documents`."""
    return exact_groups(table(spark, sf_dir, "documents"))


SQL = {
    "op9_exact_dedup": """
WITH norm AS (
  SELECT doc_id, translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS t FROM documents),
groups AS (SELECT t, max(doc_id) AS keep_id, count(*) AS group_size FROM norm GROUP BY t)
SELECT n.doc_id, g.keep_id, g.group_size, n.doc_id = g.keep_id AS kept, sha256(n.t) AS text_sha256
FROM norm n JOIN groups g ON n.t = g.t
""",
}
