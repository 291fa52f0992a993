"""Near-duplicate removal by similarity of word shingles: wide SimHash fingerprints find candidates, whole shingle sets decide."""

from __future__ import annotations

import math
from collections.abc import Iterator
from fractions import Fraction
from functools import partial

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from disclosure.llm.common import BROADCAST_KEYS, batched, join_groups, materialise, picked
from disclosure.llm.simhash import components, drop_all_but_first, thinned, wide_keys, wide_links, wide_prints

#: Words of a shingle, and the least share of all shingles of two texts that both must have.
WORDS, SIMILARITY = 5, Fraction(4, 5)
#: Sets of up to so many shingles are also indexed by shingles, since few votes make fingerprints coarse.
FEW = 10
#: Texts, and bytes of shingle sets, of one block; larger groups are dealt out in pairs of blocks.
BLOCK, BLOCK_BYTES = 2000, 16 << 20
SEED = 42
_STEP, _MIX, _MIX2 = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xFF51AFD7ED558CCD), np.uint64(0xC4CEB9FE1A85EC53)
_SKETCH = pa.schema([("doc_id", pa.int64()), ("mark", pa.int64()), ("node", pa.int64()), ("prints", pa.binary()), ("few", pa.list_(pa.int64()))])
_SET = pa.schema([("component", pa.int64()), ("node", pa.int64()), ("shingles", pa.binary())])
_LINK = pa.schema([("a", pa.int64()), ("b", pa.int64())])


def shingle_set(raw: bytes, width: int = WORDS) -> np.ndarray:
    """Sorted hashes of the distinct word shingles of a text in UTF-8, A-Z lower-cased; a text of at most `width` words is one."""
    words = raw.lower().split()
    if not words:
        return np.zeros(0, np.uint64)
    one = np.array([xxhash.xxh64_intdigest(w, SEED) for w in words], np.uint64)
    span = min(width, len(one))
    h = np.full(len(one) - span + 1, span, np.uint64)
    for k in range(span):
        h = h * _STEP + one[k : len(one) - span + 1 + k]
    h = (h ^ (h >> np.uint64(33))) * _MIX
    h = (h ^ (h >> np.uint64(29))) * _MIX2
    return np.unique(h ^ (h >> np.uint64(32)))


def band_keys(shingles: np.ndarray) -> np.ndarray:
    """The posting lists of a set in the byte index of its fingerprints. An empty set has none."""
    return wide_keys(wide_prints(shingles))[0] if len(shingles) else np.zeros(0, np.int32)


def few_keys(shingles: np.ndarray, similarity: Fraction = SIMILARITY) -> np.ndarray:
    """Of a set of up to FEW shingles, the least ones, of which any set that is similar enough shares one."""
    n = len(shingles) if len(shingles) <= FEW else 0
    return shingles[: n - math.ceil(similarity * n) + 1 if n else 0].view(np.int64)


def _raw(text) -> bytes:
    return text.as_buffer().to_pybytes() if text.is_valid else b""


def _sketches(similarity: Fraction):
    def sketch(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            sets = [shingle_set(_raw(t)) for t in batch.column(2)]
            nodes = np.array([xxhash.xxh64_intdigest(s.tobytes(), SEED) for s in sets], np.uint64).view(np.int64)
            prints = pa.array([wide_prints(s).tobytes() if len(s) else None for s in sets], pa.binary())
            yield pa.record_batch([batch.column(0), batch.column(1), pa.array(nodes), prints, pa.array([few_keys(s, similarity) for s in sets], pa.list_(pa.int64()))], schema=_SKETCH)

    return sketch


def _sets(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        yield pa.record_batch([batch.column(0), batch.column(1), pa.array([shingle_set(_raw(t)).tobytes() for t in batch.column(2)], pa.binary())], schema=_SET)


def alike(sets: list[np.ndarray], side: np.ndarray, similarity: Fraction = SIMILARITY) -> list[tuple[int, int]]:
    """Links between sets that share at least `similarity` of their union, without circles.

    Entries of the same side other than 0 are not compared. Grows one component at a time.
    """
    size = np.array([len(s) for s in sets])
    starts = np.cumsum(size) - size
    codes = np.unique(np.concatenate(sets), return_inverse=True)[1]
    marked = np.zeros(codes.max() + 1, bool)
    num, den = similarity.numerator, similarity.denominator
    left, out = np.arange(len(sets)), []
    while len(left):
        front, left = [int(left[0])], left[1:]
        while front and len(left):
            x = front.pop()
            fits = (np.minimum(size[left], size[x]) * den >= np.maximum(size[left], size[x]) * num)
            if side[x]:
                fits &= side[left] != side[x]
            some = left[fits]
            if not len(some):
                continue
            own = codes[starts[x] : starts[x] + size[x]]
            marked[own] = True
            if len(some) * 4 < len(sets):
                part = np.concatenate([codes[starts[y] : starts[y] + size[y]] for y in some])
                shared = np.add.reduceat(marked[part], np.cumsum(size[some]) - size[some], dtype=np.int64)
            else:
                shared = np.add.reduceat(marked[codes], starts, dtype=np.int64)[some]
            marked[own] = False
            found = some[shared * den >= (size[x] + size[some] - shared) * num]
            left = left[~np.isin(left, found)]
            out += [(x, y) for y in found.tolist()]
            front += found.tolist()
    return out


def _verify(batches: Iterator[pa.RecordBatch], similarity: Fraction = SIMILARITY) -> Iterator[pa.RecordBatch]:
    """Links of each group of rows (component, i, j, node, side, shingles), which come sorted by group."""
    now, nodes, sides, sets = None, [], [], []

    def done():
        side, own = np.array(sides), []
        near = alike(sets, side, similarity) if len(sets) > 1 else []
        for block in (np.flatnonzero(side == s) for s in (-1, 1) if near):
            own += [(block[x], block[y]) for x, y in alike([sets[x] for x in block], np.zeros(len(block)), similarity)] if len(block) > 1 else []
        places = (tuple(np.array(x, np.int64).reshape(-1, 2).T) for x in (near, own))
        return pa.record_batch([pa.array(x) for x in thinned(np.array(nodes, np.int64), side, *places)], schema=_LINK)

    for batch in batches:
        groups = zip(*(batch.column(i).to_pylist() for i in range(5)), strict=True)
        for (c, i, j, node, side), held in zip(groups, batch.column(5), strict=True):
            if (c, i, j) != now:
                if now is not None:
                    yield done()
                now, nodes, sides, sets = (c, i, j), [], [], []
            nodes.append(node)
            sides.append(side)
            sets.append(np.frombuffer(held.as_buffer().to_pybytes(), np.uint64))
    if now is not None:
        yield done()


def _candidates(sketch: DataFrame) -> DataFrame:
    """(node, component) of all nodes that the byte index, or a least shingle of few, ties to another, chained."""
    nodes = materialise(sketch.select("node", "prints", "few").dropDuplicates(["node"]), "nodes")
    found = wide_links(nodes.where("prints is not null"))
    postings = nodes.select("node", F.explode("few").alias("least"))
    crowded = postings.groupBy("least").agg(F.min("node").alias("first"), F.max("node").alias("last"), F.count("*").alias("n"))
    crowded = materialise(crowded.where("first < last").select("least", "first", "n"), "crowded-shingles")
    met = join_groups(postings, crowded, "least", "n", FEW * nodes.count())
    found = components(found.unionByName(met.where("node <> first").select(F.col("node").alias("a"), F.col("first").alias("b"))))
    return found.unionByName(found.select(F.col("component").alias("node"), "component").distinct())


def links(sets: DataFrame, similarity: Fraction = SIMILARITY) -> DataFrame:
    """Links (a, b) that join the nodes of `sets(component, node, shingles)` of one component that are alike.

    They lead to the smallest node that a pair of blocks joins; see `simhash.thinned`.
    """
    blocks = F.ceil(F.greatest(F.count("*") / F.lit(BLOCK), F.sum(F.length("shingles")) / F.lit(BLOCK_BYTES))).cast("int")
    sizes = materialise(sets.groupBy("component").agg(blocks.alias("blocks"), F.count("*").alias("n")), "component-sizes")
    dealt = join_groups(sets, sizes, "component", "n", sets.count())
    own = F.pmod(F.xxhash64("node"), F.col("blocks")).cast("int").alias("own")
    dealt = dealt.select("component", "node", "shingles", own, F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)).alias("other"))
    # the two blocks of a pair meet in one group: side -1 and 1; a block with itself has side 0
    dealt = dealt.select("component", F.least("own", "other").alias("i"), F.greatest("own", "other").alias("j"), "node", F.signum(F.col("own") - F.col("other")).cast("int").alias("side"), "shingles")
    dealt = dealt.repartition("component", "i", "j").sortWithinPartitions("component", "i", "j")
    return batched(dealt, partial(_verify, similarity=similarity), "a long, b long")


def drop_alike(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", similarity: Fraction = SIMILARITY) -> DataFrame:
    """`docs` with one row of each component of texts that share `similarity` (0.8) of their five-word shingles.

    The row with the smallest id stays (nulls last), then the smallest text hash; rows that agree in
    id and text stay or go together. Texts without words, and null texts, are alike. Candidates come
    from the positional byte index over SimHash fingerprints, whose width is set for 0.8 and above;
    their whole shingle sets are compared, so no pair under `similarity` is linked.
    Texts of any length are sketched whole; an empty table stays empty; all columns come out as
    they went in, whatever their names.
    """
    keyed = picked(docs, doc_id=id_col, text=text_col).select(F.col("doc_id").cast("long"), F.xxhash64("text").alias("mark"), F.col("text").cast("binary"))
    sketch = materialise(batched(keyed, _sketches(similarity), "doc_id long, mark long, node long, prints binary, few array<long>"), "sketches")
    near = materialise(_candidates(sketch), "candidates")
    one = sketch.join(near, "node").groupBy("component", "node").agg(F.min(F.struct("doc_id", "mark")).alias("key"))
    one = materialise(one.select("component", "node", F.col("key.doc_id").alias("__id"), F.col("key.mark").alias("__mark")), "members")
    if one.count() <= BROADCAST_KEYS:
        one = F.broadcast(one)
    texts = keyed.join(one, F.col("doc_id").eqNullSafe(F.col("__id")) & (F.col("mark") == F.col("__mark"))).select("component", "node", "text")
    sets = materialise(batched(texts, _sets, "component long, node long, shingles binary"), "shingles")
    found = components(materialise(links(sets, similarity), "alike"))
    nodes = sketch.groupBy("node").agg(F.count("*").alias("copies")).join(found, "node", "left")
    nodes = materialise(nodes.select("node", "copies", F.coalesce("component", "node").alias("c")), "named-nodes")
    grouped = join_groups(sketch.select("doc_id", "mark", "node"), nodes, "node", "copies", sketch.count()).select("c", F.struct(F.col("doc_id").alias("id"), "mark").alias("key"))
    return drop_all_but_first(docs, materialise(grouped, "grouped"), id_col, text_col)
