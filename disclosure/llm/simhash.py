"""SimHash near-dedup through an inverted index of fingerprint bytes by position."""

from __future__ import annotations

import re
from collections.abc import Iterator
from fractions import Fraction
from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from disclosure.llm.common import BROADCAST_KEYS, batched, join_groups, materialise, picked, table, without_rows

SHINGLE, MAX_BITS, SEED = 4, 4, 42
#: Fingerprints of one posting list that a task compares at once. Longer lists are split by a fourth byte, which
#: near pairs share too; those still longer are dealt out in pairs of blocks.
BLOCK = 2000
#: Wide setting, for similarities at which one fingerprint is too coarse: fingerprints of a set of shingles, bytes of a
#: group whose position pairs are indexed, and bits of the first two fingerprints in which a pair may differ.
WIDE, GROUP, WIDE_BITS = 12, 4, 36
#: Wide posting lists up to this length are compared pair by pair, longer ones are thinned to a forest.
PAIRWISE = 128
_SPREAD = np.random.default_rng(SEED).integers(0, 1 << 64, WIDE, dtype=np.uint64, endpoint=False) | np.uint64(1)
_MIX = np.uint64(0xFF51AFD7ED558CCD)
_PLACES = np.array([(g + a, g + b) for g in range(0, WIDE * 8, GROUP) for a, b in combinations(range(GROUP), 2)])
_WIDE = pa.schema([("list", pa.int32()), ("node", pa.int64()), ("lo", pa.int64()), ("hi", pa.int64())])
_SPACE = re.compile(rb"[\x20\x09-\x0D]+")
_BITS = np.arange(64, dtype=np.uint64)
_PRINT = pa.schema([("doc_id", pa.int64()), ("mark", pa.int64()), ("fp", pa.int64())])
_LINK = pa.schema([("a", pa.int64()), ("b", pa.int64())])


def fingerprint(raw: bytes, width: int = SHINGLE) -> int:
    """Majority bits of the hashes of all word shingles of a text, given in UTF-8 and lower case."""
    words = raw.split()  # the same six white-space bytes as in the word pattern
    if not words:
        return 0
    hashed = xxhash.xxh64_intdigest
    if len(words) <= width:
        return hashed(b" ".join(words), SEED)
    line = b" ".join(words)
    ends = np.cumsum([len(w) + 1 for w in words]).tolist()
    starts = [0, *ends[:-1]]
    total, n = np.zeros(64, np.int64), len(words) - width + 1
    for at in range(0, n, 1 << 16):
        some = [hashed(line[a : b - 1], SEED) for a, b in zip(starts[at : min(n, at + (1 << 16))], ends[at + width - 1 :], strict=False)]
        total += np.unpackbits(np.array(some, "<u8").view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(0, dtype=np.int64)
    return int((np.uint64(1) << _BITS[total * 2 > n]).sum(dtype=np.uint64)) if (total * 2 > n).any() else 0


def _prints(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        fps = np.array([fingerprint(t.as_buffer().to_pybytes().lower()) if t.is_valid else 0 for t in batch.column(2)], np.uint64)
        yield pa.record_batch([batch.column(0), batch.column(1), pa.array(fps.view(np.int64))], schema=_PRINT)


def position_sets(bytes_: int = 8) -> list[tuple[int, ...]]:
    """Byte-position triples such that any four positions hold one of them: the posting lists of the index.

    Fingerprints that differ in four bits share four bytes at least, hence a whole triple. Positions
    fall into three groups; a triple lies in one group, or has two of a group and one of the next.
    """
    group = [i * 3 // bytes_ for i in range(bytes_)]
    return [t for t in combinations(range(bytes_), 3) if len({group[i] for i in t}) == 1 or any(sorted(group[i] for i in t) == sorted((g, g, (g + 1) % 3)) for g in range(3))]


def forest(fp: np.ndarray, side: np.ndarray, bits: int) -> list[tuple[int, int]]:
    """Links that join what is near in one posting list, without circles.

    Shared bytes are tallied by position; a pair that shares fewer than 8 - bits cannot be near and
    goes no further, the others are verified bit by bit. Entries of the same side other than 0 are
    not compared. Grows one component at a time, so memory is that of the list and work falls with
    every entry found.
    """
    own = fp.view(np.uint8).reshape(-1, 8)
    left, out = np.arange(len(fp)), []
    while len(left):
        front, left = [int(left[0])], left[1:]
        while front and len(left):
            x = front.pop()
            likely = tallied(own, left, x) >= 8 - bits
            if side[x]:
                likely &= side[left] != side[x]
            some = np.flatnonzero(likely)
            some = some[np.bitwise_count(fp[left[some]] ^ fp[x]) <= bits]
            found = left[some].tolist()
            left = np.delete(left, some)
            out += [(x, y) for y in found]
            front += found
    return out


def tallied(own: np.ndarray, others: np.ndarray, x: int) -> np.ndarray:
    """How many bytes each of the others shares with `x`, position by position."""
    return (own[others] == own[x]).sum(1, dtype=np.uint8)


def _linker(bits: int):
    """Links of each posting list (rows sorted by list), thinned to a forest: no list gives more links than entries."""

    def of(fp: np.ndarray, node: np.ndarray, side: np.ndarray) -> list[tuple[int, int]]:
        return [(int(node[i]), int(node[j])) for i, j in forest(np.ascontiguousarray(fp), side, bits)]

    def link(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[np.ndarray] | None = None

        def done(cols: list[np.ndarray]) -> pa.RecordBatch:
            key = np.stack(cols[:3], 1)
            cuts = np.flatnonzero((key[1:] != key[:-1]).any(1)) + 1
            edges = np.concatenate([[0], cuts, [len(key)]])
            many = np.flatnonzero(np.diff(edges) > 1)
            links = [x for g in many for x in of(*(c[edges[g] : edges[g + 1]] for c in cols[3:]))]
            return pa.record_batch([pa.array([a for a, _ in links], pa.int64()), pa.array([b for _, b in links], pa.int64())], schema=_LINK)

        for batch in batches:
            cols = [c.to_numpy(zero_copy_only=False) for c in batch.columns]
            cols[3] = cols[3].view(np.uint64)
            if held is not None:
                cols = [np.concatenate(x) for x in zip(held, cols, strict=True)]
            if not len(cols[0]):
                continue
            same = np.flatnonzero((cols[0] != cols[0][-1]) | (cols[1] != cols[1][-1]) | (cols[2] != cols[2][-1]))
            cut = same[-1] + 1 if len(same) else 0
            held = [c[cut:] for c in cols]
            if cut:
                yield done([c[:cut] for c in cols])
        if held is not None and len(held[0]):
            yield done(held)

    return link


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, hash of the text as given, fp) of every row; null text counts as empty."""
    return batched(picked(docs, doc=id_col, text=text_col).select(F.col("doc").cast("long"), F.xxhash64("text"), F.col("text").cast("binary")), _prints, "doc_id long, mark long, fp long")


def links(nodes: DataFrame, bits: int = MAX_BITS) -> DataFrame:
    """Links (a, b) between distinct fingerprints `nodes(fp, node)` that differ in at most `bits` bits.

    Links that close a circle inside one posting list are left out; connectedness is that of all.
    Entries of a list share three bytes by position, and near ones share a fourth: a list longer
    than BLOCK is replaced by the lists of its triples with each further position, so unlike entries
    part. What is longer still is compared in pairs of blocks. No links where there are no nodes;
    fingerprints and nodes must not be null and must be distinct.
    """
    if bits > 4:
        raise ValueError("the index guarantees pairs of up to four differing bits")
    byte = [F.shiftrightunsigned("fp", 8 * p).bitwiseAND(F.lit(255)) for p in range(8)]
    triples = position_sets()
    keys = [F.lit(i << 24).cast("long") + byte[a] + byte[b] * 256 + byte[c] * 65536 for i, (a, b, c) in enumerate(triples)]
    postings = nodes.select("fp", "node", F.explode(F.array(*keys)).alias("list"))
    crowded = materialise(postings.groupBy("list").agg(F.count("*").alias("n")).where(F.col("n") > BLOCK).select("list", F.lit(True).alias("long")), "long-lists")
    known = postings.join(crowded, "list", "left")
    index = F.shiftrightunsigned("list", 24)
    further = [F.when(~index.isin([i for i, t in enumerate(triples) if p in t]), ((F.col("list") * 8 + p) * 256 + byte[p]) + F.lit(1 << 60)) for p in range(8)]
    split = known.where("long").select("fp", "node", F.explode(F.array_compact(F.array(*further))).alias("list"))
    wide = split.groupBy("list").agg(F.count("*").alias("n")).where(F.col("n") > BLOCK).select("list", F.ceil(F.col("n") / BLOCK).cast("int").alias("blocks"))
    dealt = known.where("long is null").select("list", "fp", "node", F.lit(None).cast("int").alias("blocks")).unionByName(split.join(wide, "list", "left"))
    block = F.pmod(F.xxhash64("fp"), F.col("blocks")).cast("int")
    other = F.explode(F.when(F.col("blocks").isNull(), F.array(F.lit(0))).otherwise(F.sequence(F.lit(0), F.col("blocks") - 1))).alias("other")
    dealt = dealt.select("list", "fp", "node", F.coalesce(block, F.lit(0)).alias("own"), other)
    # the two blocks of a pair meet in one group: side -1 and 1; a block with itself has side 0
    dealt = dealt.select("list", F.least("own", "other").alias("i"), F.greatest("own", "other").alias("j"), "fp", "node", F.signum(F.col("own") - F.col("other")).cast("int").alias("side"))
    dealt = dealt.repartition("list", "i", "j").sortWithinPartitions("list", "i", "j")
    return batched(dealt, _linker(bits), "a long, b long").distinct()


def wide_prints(shingles: np.ndarray) -> np.ndarray:
    """WIDE fingerprints of a set of shingle hashes, each by the majority bits of the hashes mixed in its own way."""
    total = np.zeros(WIDE * 64, np.int64)
    for at in range(0, len(shingles), 255):  # sums of up to 255 bits fit a byte
        h = shingles[at : at + 255, None] * _SPREAD
        h = (h ^ (h >> np.uint64(32))) * _MIX
        h ^= h >> np.uint64(32)
        total += np.add.reduce(np.unpackbits(h.view(np.uint8), axis=1, bitorder="little"), axis=0, dtype=np.uint8)
    return np.packbits(total * 2 > len(shingles), bitorder="little").view(np.uint64)


def wide_keys(prints: np.ndarray) -> np.ndarray:
    """Posting lists of rows of wide fingerprints: every pair of positions of a group of bytes, with the two bytes there."""
    own = np.ascontiguousarray(prints).view(np.uint8).reshape(-1, WIDE * 8).astype(np.int32)
    return np.arange(len(_PLACES), dtype=np.int32) << 16 | own[:, _PLACES[:, 0]] << 8 | own[:, _PLACES[:, 1]]


def _wide_postings(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for at in range(0, len(batch), 256):
            some = batch.slice(at, 256)
            prints = np.frombuffer(b"".join(x.as_buffer().to_pybytes() for x in some.column(1)), np.uint64).reshape(-1, WIDE)
            n, each = len(_PLACES), [some.column(0).to_numpy(zero_copy_only=False), prints[:, 0].view(np.int64), prints[:, 1].view(np.int64)]
            yield pa.record_batch([pa.array(wide_keys(prints).ravel()), *[pa.array(np.repeat(x, n)) for x in each]], schema=_WIDE)


def _apart(lo: np.ndarray, hi: np.ndarray, x, y) -> np.ndarray:
    return np.bitwise_count(lo[x] ^ lo[y]) + np.bitwise_count(hi[x] ^ hi[y])


def _wide_pairs(starts: np.ndarray, size: np.ndarray, side: np.ndarray, lo: np.ndarray, hi: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Pairs of entries (by place) of one list each that may be near: all of short lists, a forest of long ones."""
    a, b = [], []
    short = size <= PAIRWISE
    first = np.concatenate([np.arange(0)] + [np.repeat(starts[short], size[short])])
    place = np.arange(len(first)) - np.repeat(np.cumsum(size[short]) - size[short], size[short])
    left = np.repeat(size[short], size[short]) - place - 1
    at, d = first + place, 0
    while len(at):
        d += 1
        at, left = at[left >= d], left[left >= d]
        near = at[_apart(lo, hi, at, at + d) <= WIDE_BITS]
        near = near[(side[near] == 0) | (side[near] != side[near + d])]
        a.append(near)
        b.append(near + d)
    for g in np.flatnonzero(~short):
        rest = np.arange(starts[g], starts[g] + size[g])
        while len(rest):
            front, rest = [rest[0]], rest[1:]
            while front and len(rest):
                x = front.pop()
                near = _apart(lo, hi, rest, x) <= WIDE_BITS
                if side[x]:
                    near &= side[rest] != side[x]
                found, rest = rest[near], rest[~near]
                a.append(np.full(len(found), x))
                b.append(found)
                front += found.tolist()
    return (np.concatenate([np.zeros(0, np.int64), *x]) for x in (a, b))


def stars(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Links that join what `a` and `b` join, each from a node to the smallest that it reaches: fewer than there are nodes."""
    nodes, at = np.unique(np.concatenate([a, b]), return_inverse=True)
    x, y = at[: len(a)], at[len(a) :]
    head = np.arange(len(nodes))
    while len(x):
        low, high = np.minimum(head[x], head[y]), np.maximum(head[x], head[y])
        x, y, low, high = (v[low < high] for v in (x, y, low, high))
        np.minimum.at(head, high, low)
        while (head[head] != head).any():
            head = head[head]
    far = np.flatnonzero(head != np.arange(len(nodes)))
    return nodes[far], nodes[head[far]]


def thinned(node: np.ndarray, side: np.ndarray, near: tuple, own: tuple) -> tuple[np.ndarray, np.ndarray]:
    """Stars for the links `near` (by place) of groups of nodes; links between two blocks tie the blocks' own components.

    `own` are the links inside the blocks that meet in pairs (side not 0). Each is found, and kept, where
    its block meets itself, so a pair of blocks adds no more links than their components need.
    """
    ends, (a, b) = node[np.stack(near)], stars(node[own[0]], node[own[1]])
    if len(a):
        at = np.minimum(np.searchsorted(a, ends), len(a) - 1)
        ends = np.where((a[at] == ends) & (side[near[0]] != 0), b[at], ends)
    return stars(*ends)


def _wide_link(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Links of posting lists (list, i, j, node, side, lo, hi), which come sorted by list.

    A group of near texts meets in many lists. In each its links lead to the smallest node there, so
    most lists give the same ones, and links grow with the texts of a group, not with their pairs.
    """
    held: list[np.ndarray] | None = None

    def done(cols: list[np.ndarray]) -> pa.RecordBatch:
        cuts = np.flatnonzero(np.any([c[1:] != c[:-1] for c in cols[:3]], axis=0)) + 1
        starts = np.concatenate([[0], cuts])
        size = np.diff(np.append(starts, len(cols[0])))
        node, side, lo, hi = cols[3], cols[4], cols[5].view(np.uint64), cols[6].view(np.uint64)
        near, own = tuple(_wide_pairs(starts, size, side, lo, hi)), (np.zeros(0, np.int64),) * 2
        if side.any():
            group = np.repeat(np.arange(len(starts)), size) * 2 + (side > 0)
            order = np.argsort(group, kind="stable")
            order = order[side[order] != 0]
            starts = np.flatnonzero(np.diff(group[order], prepend=-1))
            own = tuple(order[x] for x in _wide_pairs(starts, np.diff(np.append(starts, len(order))), np.zeros(len(order), np.int8), lo[order], hi[order]))
        return pa.record_batch([pa.array(x) for x in thinned(node, side, near, own)], schema=_LINK)

    for batch in batches:
        cols = [c.to_numpy(zero_copy_only=False) for c in batch.columns]
        if held is not None:
            cols = [np.concatenate(x) for x in zip(held, cols, strict=True)]
        if not len(cols[0]):
            continue
        other = np.flatnonzero((cols[0] != cols[0][-1]) | (cols[1] != cols[1][-1]) | (cols[2] != cols[2][-1]))
        cut = other[-1] + 1 if len(other) else 0
        held = [c[cut:] for c in cols]
        if cut:
            yield done([c[:cut] for c in cols])
    if held is not None and len(held[0]):
        yield done(held)


def _starred(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        yield pa.record_batch([pa.array(x) for x in stars(*(c.to_numpy(zero_copy_only=False) for c in batch.columns))], schema=_LINK)


def wide_links(nodes: DataFrame) -> DataFrame:
    """Links (a, b) between `nodes(node, prints)` that share two bytes of a group and are near in their first fingerprints.

    Lists longer than BLOCK are dealt out in pairs of blocks. Links of the lists that a task holds at
    once are replaced by links to the smallest node of each component, and those of two blocks by
    links between their components; then the links that start at a node meet and are thinned once
    more. Connectedness is that of all. No links where there are no nodes; nodes must be distinct
    and not null.
    """
    postings = batched(nodes.select("node", "prints"), _wide_postings, "list int, node long, lo long, hi long")
    crowded = materialise(postings.groupBy("list").agg(F.count("*").alias("n")).where(F.col("n") > BLOCK).select("list", F.ceil(F.col("n") / BLOCK).cast("int").alias("blocks")), "wide-lists")
    known = postings.join(F.broadcast(crowded) if crowded.count() <= BROADCAST_KEYS else crowded, "list", "left")
    block = F.coalesce(F.pmod(F.xxhash64("node"), F.col("blocks")), F.lit(0)).cast("int").alias("own")
    other = F.explode(F.sequence(F.lit(0), F.coalesce("blocks", F.lit(1)) - 1)).alias("other")
    dealt = known.select("list", "node", "lo", "hi", block, other)
    dealt = dealt.select("list", F.least("own", "other").alias("i"), F.greatest("own", "other").alias("j"), "node", F.signum(F.col("own") - F.col("other")).cast("int").alias("side"), "lo", "hi")
    dealt = dealt.repartition("list", "i", "j").sortWithinPartitions("list", "i", "j")
    found = batched(dealt, _wide_link, "a long, b long")
    return batched(found.repartition("a").sortWithinPartitions("a"), _starred, "a long, b long").distinct()


def components(edges: DataFrame) -> DataFrame:
    """(node, component) of every node in `edges(a, b)`: the smallest node that can be reached.

    Alternates two rewiring steps: every larger neighbour of a node, then every smaller one, is tied
    to the smallest neighbour. The edges are written to the shared folder after each round; the
    rounds grow with the logarithm of the graph.
    """
    now = materialise(edges.where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct(), "edges")
    seen = None
    while True:
        facts = now.agg(F.count("*"), F.sum(F.xxhash64("a", "b").bitwiseAND(F.lit((1 << 40) - 1)))).first()
        if not facts[0] or tuple(facts) == seen:
            return now.groupBy("a").agg(F.min("b").alias("b")).select(F.col("a").alias("node"), F.col("b").alias("component"))
        seen = tuple(facts)
        both = now.unionByName(now.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = both.groupBy("a").agg(F.least(F.min("b"), F.col("a")).alias("m"))
        far = both.join(least, "a").where("b > a").select(F.col("b").alias("a"), F.col("m").alias("b")).distinct()
        low = far.groupBy("a").agg(F.min("b").alias("m"))
        near = far.join(low, "a")
        now = near.where("b <> m").select(F.col("b").alias("a"), F.col("m").alias("b")).unionByName(near.select("a", F.col("m").alias("b"))).where("a <> b").distinct()
        now = materialise(now.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct(), "edges")


def near_groups(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", bits: int = MAX_BITS) -> DataFrame:
    """Fingerprint and component of every row; a component is named by its smallest id.

    Texts of four words or fewer are one shingle; texts without words, and null texts, have
    fingerprint zero and link like others. Equal fingerprints are one node, so copies cost nothing
    more. Null ids take part but never name a component, unless it has no other id; repeated rows
    come out as often as they go in. Long texts are hashed whole, some shingles at a time; an empty
    table gives no rows; columns other than the two are not read, whatever their names.
    """
    return _grouped(docs, id_col, text_col, bits).select(
        F.col("doc_id").alias(id_col), F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"),
        F.when(F.col("c") < F.lit(1 << 62), F.col("c")).alias("component_id"),
    )


def _grouped(docs: DataFrame, id_col: str, text_col: str, bits: int) -> DataFrame:
    prints = materialise(fingerprints(docs, id_col, text_col), "fingerprints")
    nodes = prints.groupBy("fp").agg(F.min("doc_id").alias("first"), F.count("*").alias("copies"))
    # a fingerprint whose ids are all null still needs a node of its own
    nodes = materialise(nodes.select("fp", F.coalesce("first", F.lit(1 << 62) + F.shiftrightunsigned("fp", 3)).alias("node"), "copies"), "nodes")
    found = components(links(nodes.select("fp", "node"), bits))
    named = materialise(nodes.join(found, "node", "left").select("fp", F.coalesce("component", "node").alias("c"), "copies"), "named")
    return join_groups(prints, named, "fp", "copies", prints.count())


def drop_near_copies(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", bits: int = MAX_BITS, similarity: Fraction | None = None) -> DataFrame:
    """`docs` with one row of each component: the one with the smallest id (nulls last), then the smallest text hash.

    Rows that agree in id and text stay or go together. Null and empty texts are alike; long texts
    are hashed whole; an empty table stays empty; all columns come out as they went in, whatever
    their names.

    With `similarity`, rows link where they share that much of their five-word shingles: the index
    is over wide fingerprints, and whole shingle sets decide on what it finds (see `resemblance`).
    """
    if similarity is not None:
        from disclosure.llm import resemblance

        return resemblance.drop_alike(docs, id_col, text_col, similarity)
    grouped = _grouped(docs, id_col, text_col, bits).select("c", F.struct(F.col("doc_id").alias("id"), "mark").alias("key"))
    return drop_all_but_first(docs, materialise(grouped, "grouped"), id_col, text_col)


def drop_all_but_first(docs: DataFrame, grouped: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """`docs` with the first row of each component of `grouped(c, key)`; ties in id and text stay together."""
    order = F.struct(F.col("key.id").isNull().alias("none"), F.col("key.id").alias("id"), F.col("key.mark").alias("mark"))
    heads = materialise(grouped.groupBy("c").agg(F.min(order).alias("head"), F.count("*").alias("n")).where("n > 1"), "heads")
    gone = join_groups(grouped, heads, "c", "n", grouped.count()).where((order != F.col("head")) | F.col("key.id").isNull() & (F.col("key.mark") != F.col("head.mark"))).select("key")
    return without_rows(docs, gone, id_col, text_col)


def op5_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Near-duplicate components of all `documents`."""
    return near_groups(table(spark, sf_dir, "documents"))


SQL: dict[str, str] = {}
