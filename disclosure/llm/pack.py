"""Harmonic packing of tokenised documents into sequences of bounded length."""

from __future__ import annotations

import zlib
from collections.abc import Iterator
from functools import cached_property, lru_cache

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from disclosure.llm.common import batched, materialise, picked, table

CAPACITY = 2048
END_ID = 1
#: A piece is kept whole where its class's bins are filled to this share at least; else it is cut.
FILL = 0.98
_PIECES = pa.schema([
    ("doc_id", pa.int64()), ("start", pa.int64()), ("length", pa.int64()), ("ids_crc32", pa.int64()), ("doc_tokens", pa.int64()),
    ("part", pa.int64()), ("k", pa.int32()), ("nth", pa.int64()),
])
_PIECES_SQL = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, part long, k int, nth long"


def cut_lengths(n: int, capacity: int = CAPACITY, fill: float = FILL) -> list[tuple[int, int]]:
    """(length, class) of the pieces of n ids: k pieces of class k share one sequence.

    Whole sequences first. A rest r belongs to class capacity // r; it stays whole if k such pieces
    fill a sequence well, else the largest piece of which k + 1 fill one is cut off.
    """
    out = [(capacity, 1)] * (n // capacity)
    rest = n % capacity
    while rest:
        k = capacity // rest
        if k * rest >= fill * capacity:
            out.append((rest, k))
            break
        piece = capacity // (k + 1)
        out.append((piece, k + 1))
        rest -= piece
    return out


class ByteTokenizer:
    """Ids of the given tokenizer file; ordinary texts go through the same vocabulary as ranks, which is faster."""

    def __init__(self, path: str | None = None, ranks: str | None = None):
        import base64
        import json

        from disclosure import _tokenizer_assets
        import tiktoken

        self._path = path or _tokenizer_assets.path("byte_bpe_50k.json")
        with open(self._path, encoding="utf-8") as f:
            self._special = [t["content"] for t in json.load(f)["added_tokens"]]
        self._fast = None
        if path is None or ranks is not None:
            with open(ranks or _tokenizer_assets.path("byte_bpe_50k.tiktoken"), "rb") as f:
                known = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
            self._fast = tiktoken.Encoding("ranks", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=known, special_tokens={})

    @cached_property
    def _exact(self):
        """The tokenizer file itself, read when a text first needs it."""
        from tokenizers import Tokenizer

        return Tokenizer.from_file(self._path)

    def __call__(self, text: str) -> list[int]:
        if self._fast is None or any(s in text for s in self._special):
            return self._exact.encode(text, add_special_tokens=False).ids
        return self._fast.encode_ordinary(text)


@lru_cache(maxsize=2)
def _tokenizer(path: str | None, ranks: str | None) -> ByteTokenizer:
    """One tokenizer a worker process."""
    return ByteTokenizer(path, ranks)


def _cutter(path: str | None, ranks: str | None, capacity: int, end_id: int, fill: float):
    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids_of, part, nth = _tokenizer(path, ranks), TaskContext.get().partitionId(), {}
        for batch in batches:
            rows = []
            for doc, text in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                ids = ids_of(text.as_py() or "")
                ids.append(end_id)
                raw, at = np.asarray(ids, "<u4").tobytes(), 0
                for length, k in cut_lengths(len(ids), capacity, fill):
                    rows.append((doc, at, length, zlib.crc32(raw[4 * at : 4 * (at + length)]), len(ids), part, k, nth.get(k, 0)))
                    nth[k] = nth.get(k, 0) + 1
                    at += length
            if rows:
                yield pa.record_batch([pa.array(c, f.type) for c, f in zip(zip(*rows, strict=True), _PIECES, strict=True)], schema=_PIECES)

    return cut


def _first_fit(pieces: list[tuple[int, int, int]], capacity: int) -> list[tuple[int, int, int]]:
    """(class, number, bin) of the few pieces whose class's last sequence stays unfilled, longest first."""
    room, out = [], []
    for length, k, nth in sorted(pieces, reverse=True):
        at = next((i for i, free in enumerate(room) if free >= length), None)
        if at is None:
            at = len(room)
            room.append(capacity)
        room[at] -= length
        out.append((k, nth, at))
    return out


def harmonic_pack(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", capacity: int = CAPACITY, end_id: int = END_ID, fill: float = FILL, tokenizer: str | None = None, ranks: str | None = None) -> DataFrame:
    """Pieces of every document with their places in sequences of at most `capacity` ids.

    Workers tokenise and cut their documents on their own and number the pieces class by class;
    numbers of a class run on from worker to worker, so k consecutive ones of class k form a
    sequence. The last, unfilled sequence of each class - fewer than k pieces, a number that does
    not depend on the data - is merged first-fit with those of the other classes. Null or empty
    text has the end id alone. Rows that repeat and null ids are packed like others; an empty
    table gives no pieces; no other column is read, whatever its name. A text's ids are held by the
    worker at once (4 bytes each) while it is cut.
    """
    spark = docs.sparkSession
    pieces = batched(picked(docs, id=id_col, text=text_col).select(F.col("id").cast("long"), F.col("text").cast("string")), _cutter(tokenizer, ranks, capacity, end_id, fill), _PIECES_SQL)
    pieces = materialise(pieces, "pieces")
    counts = pieces.groupBy("part", "k").agg(F.count("*").alias("n"))
    earlier = Window.partitionBy("k").orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    before = counts.select("part", "k", F.coalesce(F.sum("n").over(earlier), F.lit(0)).alias("before"))
    totals = {r["k"]: r["n"] for r in counts.groupBy("k").agg(F.sum("n").alias("n")).collect()}  # at most `capacity` classes
    base, ids = {}, 0
    for k in sorted(totals):
        base[k] = ids
        ids += totals[k] // k
    classes = spark.createDataFrame([(k, base[k], totals[k] // k * k) for k in totals], "k int, base long, filled long")
    numbered = pieces.join(before, ["part", "k"]).join(F.broadcast(classes), "k").withColumn("number", F.col("before") + F.col("nth")).drop("part", "nth", "before")
    numbered = materialise(numbered, "numbered-pieces")
    tail = numbered.where("number >= filled").select("length", "k", "number").collect()  # fewer than k of each class
    tails = spark.createDataFrame(_first_fit([tuple(r) for r in tail], capacity), "k int, number long, bin long")
    full = numbered.where("number < filled").withColumn("sequence_id", F.col("base") + F.expr("number div k"))
    rest = numbered.where("number >= filled").join(F.broadcast(tails), ["k", "number"]).withColumn("sequence_id", F.col("bin") + F.lit(ids)).drop("bin")
    inside = Window.partitionBy("sequence_id").orderBy("k", "number").rowsBetween(Window.unboundedPreceding, -1)
    return full.unionByName(rest).select(
        F.col("doc_id").alias(id_col), "start", "length", "ids_crc32", "doc_tokens", "sequence_id",
        F.coalesce(F.sum("length").over(inside), F.lit(0)).alias("offset"),
    )


def op4_pack(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All `documents` packed into sequences of 2048."""
    return harmonic_pack(table(spark, sf_dir, "documents"))


SQL: dict[str, str] = {}
