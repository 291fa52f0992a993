"""Repeated-substring removal with blockwise suffix sorting and a difference cover."""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from itertools import combinations

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from disclosure.llm.common import batched, join_groups, large_from, materialise, parts, picked, released_shuffles, table

#: Bytes of a repeat.
LENGTH = 50
#: Bytes of the strings whose least hash in a window of LENGTH bytes names the suffix bucket of the window's start.
SEED_BYTES = 12
#: Period of the difference cover: ties on so many bytes are settled by ranks of the cover sample.
PERIOD = 16
PIECE = 1 << 20
FLUSH = 24 << 20
#: Bytes of text meant for a suffix bucket, with the bytes that neighbouring buckets share (about 3.5 a start).
BUCKET_BYTES, SHARED = 3 << 20, 3.5
#: Seeds are counted in 2 ** bits slots of their hash, one for about SLOT_BYTES bytes of text, between the two bounds.
SLOT_BYTES, LEAST_BITS, MOST_BITS = 1 << 14, 12, 20
#: Runs of slots that travel as one row.
CHUNKS = 64
#: Starts of one bucket that are hashed and sorted at once; larger buckets are gone through in as many rounds.
STARTS = 32 << 20
#: Ids that stand for several different texts, up to this many, are broadcast; more are joined by a shuffle.
BROADCAST_IDS = 1_000_000
_MIX = [np.uint64(k) for k in (0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0x27D4EB2F165667C5, 0x85EBCA77C2B2AE63, 0xFF51AFD7ED558CCD, 0xC4CEB9FE1A85EC53)]
_BLOCKS = pa.schema([("bucket", pa.int64()), ("known", pa.bool_()), ("packed", pa.binary())])
_SPANS = pa.schema([("doc", pa.int64()), ("tag", pa.int64()), ("start", pa.int64()), ("stop", pa.int64())])
_OUT = pa.schema([("doc", pa.int64()), ("n_bytes", pa.int64()), ("n_removed", pa.int64()), ("n_spans", pa.int64()), ("kept_sha256", pa.string())])


def difference_cover(period: int = PERIOD) -> tuple[int, ...]:
    """Smallest set of residues whose differences give every residue modulo the period."""
    for size in range(1, period + 1):
        for rest in combinations(range(1, period), size - 1):
            cover = (0, *rest)
            if len({(a - b) % period for a in cover for b in cover}) == period:
                return cover
    raise AssertionError


def shift_table(period: int = PERIOD) -> np.ndarray:
    """[r, s]: least shift that brings places with residues r and s both onto the cover."""
    cover = set(difference_cover(period))
    return np.array([[next(d for d in range(period) if (r + d) % period in cover and (s + d) % period in cover) for s in range(period)] for r in range(period)])


def _words(raw: np.ndarray) -> np.ndarray:
    """The eight bytes that start at each place, as one little-endian integer."""
    return np.ndarray((len(raw) - 7,), "<u8", raw, strides=(1,))


def _mixed(x: np.ndarray) -> np.ndarray:
    x ^= x >> np.uint64(31)
    x *= _MIX[5]
    x ^= x >> np.uint64(29)
    return x


def seed_hashes(raw: np.ndarray) -> np.ndarray:
    """A hash of the SEED_BYTES bytes at each place."""
    w, n = _words(raw), len(raw)
    return _mixed(w[: n - SEED_BYTES + 1] * _MIX[0] + w[SEED_BYTES - 8 : n - 7] * _MIX[1])


def least_hashes(raw: np.ndarray, hot: np.ndarray | None = None) -> np.ndarray:
    """For each start of LENGTH bytes, the least hash among the seeds inside them.

    Seeds of `hot` slots (the highest bit set) rank after all others, so they name a window only
    where it has no other.
    """
    n, h = len(raw), seed_hashes(raw)
    if hot is not None:
        late = hot.take((h >> np.uint64(65 - len(hot).bit_length())).view(np.int64))
        h >>= np.uint64(1)
        h |= late
    width, span = 1, LENGTH - SEED_BYTES + 1
    while 2 * width <= span:
        h = np.minimum(h[:-width], h[width:])
        width *= 2
    return np.minimum(h[: n - LENGTH + 1], h[span - width : span - width + n - LENGTH + 1])


def _slot_counter(bits: int):
    """How often seeds of each slot occur in a task, in CHUNKS packed runs of slots."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(1 << bits, np.int64)
        for batch in batches:
            for text in batch.column(0):
                raw = np.frombuffer(text.as_buffer(), np.uint8)
                for at in range(0, len(raw) - SEED_BYTES + 1, PIECE):
                    part = raw[at : at + PIECE + SEED_BYTES - 1]
                    total += np.bincount((seed_hashes(part) >> np.uint64(64 - bits)).view(np.int64), minlength=1 << bits)
        press = zstandard.ZstdCompressor()
        yield pa.record_batch([pa.array(range(CHUNKS), pa.int32()), pa.array([press.compress(c.tobytes()) for c in total.reshape(CHUNKS, -1)], pa.binary())], names=["chunk", "counts"])

    return count


def _slot_adder(limit: int):
    """Slots whose counts, added over all tasks, pass the limit; rows come sorted by chunk."""

    def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        unpack, now, total = zstandard.ZstdDecompressor(), None, None

        def found():
            return pa.record_batch([pa.array(np.flatnonzero(total > limit) + now * len(total), pa.int32())], names=["slot"])

        for batch in batches:
            for chunk, packed in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                counts = np.frombuffer(unpack.decompress(packed.as_buffer()), np.int64)
                if chunk != now and now is not None:
                    yield found()
                now, total = chunk, counts + total if chunk == now else counts
        if now is not None:
            yield found()

    return add


def hot_slots(texts: DataFrame, total: int) -> np.ndarray | None:
    """Slots whose seeds occur so often that one of them could name more windows than a bucket is meant for.

    Counted over all texts; the driver sees at most half of the slots, whose number is bounded.
    The result has the highest bit set for these slots.
    """
    bits = min(MOST_BITS, max(LEAST_BITS, (total // SLOT_BYTES).bit_length()))
    limit = max(BUCKET_BYTES // (2 * LENGTH - SEED_BYTES), 2 * total >> bits)
    counted = batched(texts, _slot_counter(bits), "chunk int, counts binary").repartition("chunk").sortWithinPartitions("chunk")
    found = [r["slot"] for r in batched(counted, _slot_adder(limit), "slot int").collect()]
    if not found:
        return None
    out = np.zeros(1 << bits, np.uint64)
    out[found] = np.uint64(1 << 63)
    return out


def window_hashes(raw: np.ndarray) -> np.ndarray:
    """A hash of the LENGTH bytes at each start."""
    w, n = _words(raw), len(raw) - LENGTH + 1
    h = w[:n] * _MIX[0]
    for k in range(1, LENGTH // 8):
        h += w[8 * k : 8 * k + n] * _MIX[k]
    h += w[LENGTH - 8 : LENGTH - 8 + n] * _MIX[6]
    return _mixed(h)


def _cutter(n_buckets: int, hot: np.ndarray | None = None):
    """Cut texts into stretches of neighbouring starts with one bucket, and pack them bucket by bucket."""

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        press = zstandard.ZstdCompressor(level=3)
        held: dict[int, list] = {}
        size = 0

        def flush():
            rows, spans = [], []
            for bucket, got in held.items():
                meta, sizes = np.concatenate([m for m, _ in got], axis=1), np.concatenate([m[3] for m, _ in got])
                # of equal stretches only the least document's go on; in the others every byte is covered
                seen: dict[bytes, int] = {}
                which = np.array([seen.setdefault(t, len(seen)) for _, ts in got for t in ts])
                if len(seen) < len(which):
                    least = np.full(len(seen), np.iinfo(np.int64).max)
                    np.minimum.at(least, which, meta[0])
                    later = meta[0] > least[which]
                    if later.any():
                        spans.append(np.stack([*meta[:3, later], meta[2, later] + sizes[later]]))
                    texts = list(seen)
                    meta, body = meta[:, ~later], b"".join(texts[i] for i in which[~later].tolist())
                else:
                    body = b"".join(seen)
                head = np.array([meta.shape[1]], "<i8").tobytes()
                delta = np.diff(meta[:3], axis=1, prepend=0)
                rows.append((bucket, False, press.compress(head + delta.astype("<i8").tobytes() + meta[3].astype("<i8").tobytes() + body)))
            for n, got in enumerate(spans):
                # they only pass through, so any bucket does
                rows.append(((n * 7919 + int(got[0, 0])) % n_buckets, True, press.compress(np.diff(got, axis=1, prepend=0).astype("<i8").tobytes())))
            held.clear()
            for at in range(0, len(rows), 64):
                some = rows[at : at + 64]
                yield pa.record_batch([pa.array([r[i] for r in some], f.type) for i, f in enumerate(_BLOCKS)], schema=_BLOCKS)

        def pieces(batch):
            group, ids, offsets, n = [], [], [], 0
            for doc, tag, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2), strict=True):
                raw = text.as_buffer().to_pybytes()
                for at in range(0, max(len(raw) - LENGTH + 1, 0), PIECE):
                    part = raw[at : at + PIECE + LENGTH - 1]
                    group.append(part)
                    ids.append((doc, tag))
                    offsets.append(at)
                    n += len(part)
                    if n >= PIECE:
                        yield group, ids, offsets
                        group, ids, offsets, n = [], [], [], 0
            if group:
                yield group, ids, offsets

        for batch in batches:
            for group, ids, offsets in pieces(batch):
                text = b"".join(group)
                raw = np.frombuffer(text, np.uint8)
                sizes = np.array([len(g) for g in group])
                begin = np.cumsum(sizes) - sizes
                least = least_hashes(raw, hot)
                new = np.ones(len(least), bool)
                new[1:] = least[1:] != least[:-1]
                new[begin] = True
                ends = begin + sizes - LENGTH + 1  # one after the last start of each text
                dead = ends[:-1]  # places from there to the next text start no window
                new[dead] = True
                starts = np.flatnonzero(new)
                owner = np.searchsorted(begin, starts, "right") - 1
                stops = np.minimum(np.append(starts[1:], len(least)), ends[owner])
                live = starts < ends[owner]
                starts, stops, owner = starts[live], stops[live], owner[live]
                bucket = ((least[starts] * _MIX[2]) >> np.uint64(20)) % np.uint64(n_buckets)
                order = np.argsort(bucket, kind="stable")
                starts, stops, owner, bucket = starts[order], stops[order], owner[order], bucket[order]
                meta = np.stack([*np.array(ids).T[:, owner], starts - begin[owner] + np.array(offsets)[owner], stops - starts + LENGTH - 1])
                edges = np.flatnonzero(np.diff(bucket, prepend=bucket[:1] + np.uint64(1), append=bucket[-1:] + np.uint64(1)))
                first, last = starts.tolist(), (stops + LENGTH - 1).tolist()
                for a, b in zip(edges[:-1].tolist(), edges[1:].tolist(), strict=True):
                    held.setdefault(int(bucket[a]), []).append((meta[:, a:b], [text[s:e] for s, e in zip(first[a:b], last[a:b], strict=True)]))
                size += int(meta[3].sum()) + 32 * meta.shape[1]
                if size >= FLUSH:
                    yield from flush()
                    size = 0
        yield from flush()

    return cut


class SuffixBlock:
    """One suffix bucket: distinct stretches of text, the least document of each, and where each stands."""

    def __init__(self):
        self.known: dict[bytes, int] = {}
        self.where: list[np.ndarray] = []

    def add(self, packed: bytes) -> None:
        raw = zstandard.ZstdDecompressor().decompress(packed)
        n = int(np.frombuffer(raw, "<i8", 1)[0])
        delta = np.frombuffer(raw, "<i8", 3 * n, 8).reshape(3, n)
        sizes = np.frombuffer(raw, "<i8", n, 8 + 24 * n)
        at = 8 + 32 * n
        stops = (at + np.cumsum(sizes)).tolist()
        known = self.known
        which = [known.setdefault(raw[a:b], len(known)) for a, b in zip([at, *stops[:-1]], stops, strict=True)]
        self.where.append(np.stack([np.array(which), *np.cumsum(delta, axis=1)]))

    def spans(self) -> np.ndarray:
        """(doc, tag, start, stop) rows of all bytes that an earlier document covers, stretch by stretch."""
        which, doc, tag, start = np.concatenate(self.where, axis=1)
        sizes = np.array([len(t) for t in self.known])
        least = np.full(len(sizes), np.iinfo(np.int64).max)
        np.minimum.at(least, which, doc)
        out = []
        later = doc > least[which]  # another document has the whole stretch
        out.append(np.stack([doc[later], tag[later], start[later], start[later] + sizes[which[later]]], 1))
        first, place, stop = earlier_windows(list(self.known), sizes, least)
        if len(first):
            # runs of windows, for the places where the least document of the stretch stands
            own = np.flatnonzero(~later & np.isin(which, first))
            own = own[np.argsort(which[own], kind="stable")]
            lo, hi = np.searchsorted(which[own], first, "left"), np.searchsorted(which[own], first, "right")
            times = hi - lo
            run = np.repeat(np.arange(len(first)), times)
            at = own[np.repeat(lo, times) + np.arange(times.sum()) - np.repeat(np.cumsum(times) - times, times)]
            out.append(np.stack([doc[at], tag[at], start[at] + place[run], start[at] + stop[run]], 1))
        return np.concatenate(out)


def earlier_windows(texts: list[bytes], sizes: np.ndarray, least: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Runs (text, first byte, stop) of windows that stand in a text with a smaller document.

    Only suffixes whose window hash occurs in several texts are sorted; that they are equal is
    decided by the suffix order, not by the hash. Beyond STARTS bytes the hashes are dealt into
    classes, and one class is sorted at a time.
    """
    none = (np.zeros(0, np.int64),) * 3
    raw = np.frombuffer(b"".join(texts) + bytes(LENGTH + PERIOD + 8), np.uint8)
    begin = np.cumsum(sizes) - sizes
    n = int(sizes.sum())
    if n < LENGTH:
        return none
    rounds = -(-n // STARTS)
    met = [_earlier_of_class(raw, begin, sizes, least, n, k, rounds) for k in range(rounds)]
    places = np.sort(np.concatenate(met))
    if not len(places):
        return none
    owner = np.searchsorted(begin, places, "right") - 1
    cut = np.flatnonzero((owner[1:] != owner[:-1]) | (places[1:] > places[:-1] + LENGTH)) + 1
    a, b = np.append(0, cut), np.append(cut, len(places)) - 1
    return owner[a], places[a] - begin[owner[a]], places[b] - begin[owner[b]] + LENGTH


def _earlier_of_class(raw: np.ndarray, begin: np.ndarray, sizes: np.ndarray, least: np.ndarray, n: int, part: int, rounds: int) -> np.ndarray:
    """Places of the windows of one class of hashes that stand in a text with a smaller document."""
    kept, at_places = [], []
    for at in range(0, n, STARTS):
        stop = min(n, at + STARTS)
        some = window_hashes(raw[at : stop + LENGTH - 1])[: stop - at]
        lo, hi = np.searchsorted(begin + sizes, at, "right"), np.searchsorted(begin, stop, "left")
        edge = np.zeros(stop - at + 1, np.int64)
        np.add.at(edge, np.clip(begin[lo:hi] - at, 0, stop - at), 1)
        np.add.at(edge, np.clip(begin[lo:hi] + sizes[lo:hi] - LENGTH + 1 - at, 0, stop - at), -1)
        valid = np.cumsum(edge[:-1]) > 0
        if rounds > 1:
            valid &= (some >> np.uint64(32)) % np.uint64(rounds) == part
        inside = np.flatnonzero(valid)
        kept.append(some[inside])
        at_places.append(inside + at)
    hashes, places = np.concatenate(kept), np.concatenate(at_places)
    ordered = np.sort(hashes)
    twice = np.unique(ordered[1:][ordered[1:] == ordered[:-1]])
    if not len(twice):
        return places[:0]
    # most windows are ruled out by the low bits of the repeated hashes, before these are searched
    low = np.uint64((1 << 22) - 1)
    listed = np.zeros(1 << 22, bool)
    listed[twice & low] = True
    likely = np.flatnonzero(listed[hashes & low])
    near = np.searchsorted(twice, hashes[likely])
    near[near == len(twice)] = 0
    places = places[likely[twice[near] == hashes[likely]]]
    owner = np.searchsorted(begin, places, "right") - 1
    return places[least_of_equal(raw, places, least[owner]) < least[owner]]


def _sort_suffixes(raw: np.ndarray, places: np.ndarray, depth: int) -> tuple[np.ndarray, np.ndarray]:
    """Order of suffixes by their first bytes, and how many of them each shares with the one before (at most `depth`)."""
    big = _words(raw)
    keys = [big[places + at].byteswap() for at in range(0, depth, 8)]
    rest = depth % 8
    if rest:
        keys[-1] = keys[-1] >> np.uint64(8 * (8 - rest))
    order = np.lexsort(keys[::-1])
    shared = np.zeros(len(places), np.int64)
    open_ = np.ones(len(places), bool)
    open_[:1] = False
    for k, key in enumerate(keys):
        at = np.flatnonzero(open_)
        x = key[order[at]] ^ key[order[at - 1]]
        width = rest if rest and k == len(keys) - 1 else 8
        bits = np.zeros(len(at), np.int64)
        some = x != 0
        # the highest bit that differs tells how many leading bytes agree
        bits[some] = np.frexp((x[some] >> np.uint64(32)).astype(float))[1] + 32
        low = some & (x >> np.uint64(32) == 0)
        bits[low] = np.frexp(x[low].astype(float))[1]
        shared[at] += width - (bits + 7) // 8
        open_[at[some]] = False
    return order, shared


def least_of_equal(raw: np.ndarray, places: np.ndarray, docs: np.ndarray) -> np.ndarray:
    """For each place the least document among the places with the same LENGTH bytes.

    The suffixes at cover residues near the places are sorted first and keep, for every depth, the
    class of suffixes that agree so far. Places are then sorted by PERIOD bytes only; where they
    tie, both are moved to the cover by the shift of their residues and compared by class.
    """
    cover, shifts = difference_cover(), shift_table()
    wanted = np.zeros(len(raw), bool)
    for d in range(PERIOD):
        wanted[places + d] = True
    on_cover = np.zeros(PERIOD, bool)
    on_cover[list(cover)] = True
    sample = np.flatnonzero(wanted)
    sample = sample[on_cover[sample % PERIOD]]
    padded = np.concatenate([raw, np.zeros(LENGTH + 8, np.uint8)])
    order, shared = _sort_suffixes(padded, sample, LENGTH)
    rank = np.empty(len(sample), np.int64)
    rank[order] = np.arange(len(sample))
    head, same = _sort_suffixes(padded, places, PERIOD)
    tie = np.empty(len(places), np.int64)
    tie[head] = np.cumsum(same < PERIOD)
    of = np.full(len(raw), -1, np.int32)
    of[sample] = np.arange(len(sample), dtype=np.int32)
    residue = places % PERIOD
    members = [np.flatnonzero(residue == r) for r in range(PERIOD)]
    classes = {d: np.cumsum(shared < LENGTH - d) for d in range(PERIOD)}
    out = docs.copy()
    scale = np.int64(len(sample) + 1)
    for r in range(PERIOD):
        for s in range(r, PERIOD):
            d, x, y = int(shifts[r, s]), members[r], members[s]
            if not len(x) or not len(y):
                continue
            kx = tie[x] * scale + classes[d][rank[of[places[x] + d]]]
            ky = kx if r == s else tie[y] * scale + classes[d][rank[of[places[y] + d]]]
            for a, ka, b, kb in ((x, kx, y, ky), (y, ky, x, kx))[: 1 if r == s else 2]:
                by = np.lexsort((docs[b], kb))
                sorted_keys = kb[by]
                at = np.searchsorted(sorted_keys, ka)
                at[at == len(sorted_keys)] = 0
                equal = sorted_keys[at] == ka
                out[a[equal]] = np.minimum(out[a[equal]], docs[b][by[at[equal]]])
    return out


def _sorter(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """One suffix bucket at a time; rows come sorted by bucket."""
    now, block = None, None

    def done():
        found = block.spans()
        for at in range(0, len(found), 100_000):
            yield pa.record_batch([pa.array(np.ascontiguousarray(found[at : at + 100_000, i])) for i in range(4)], schema=_SPANS)

    for batch in batches:
        for bucket, known, packed in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2), strict=True):
            if known:
                got = np.cumsum(np.frombuffer(zstandard.ZstdDecompressor().decompress(packed.as_buffer()), "<i8").reshape(4, -1), axis=1)
                yield pa.record_batch([pa.array(c) for c in got], schema=_SPANS)
                continue
            if bucket != now:
                if block is not None:
                    yield from done()
                now, block = bucket, SuffixBlock()
            block.add(packed.as_buffer())
    if block is not None:
        yield from done()


def _remover(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        rows = []
        for doc, text, spans in zip(batch.column(0).to_pylist(), batch.column(1), batch.column(2), strict=True):
            raw = text.as_buffer().to_pybytes()
            got = np.sort(spans.values.to_numpy(zero_copy_only=False).view(np.uint64))
            start, stop = (got >> np.uint64(32)).astype(np.int64), (got & np.uint64(0xFFFFFFFF)).astype(np.int64)
            reach = np.maximum.accumulate(stop)
            cut = np.flatnonzero(start[1:] > reach[:-1]) + 1
            a, b = start[np.append(0, cut)].tolist(), reach[np.append(cut, len(start)) - 1].tolist()
            kept = b"".join(raw[x:y] for x, y in zip([0, *b], [*a, len(raw)], strict=True))
            rows.append((doc, len(raw), len(raw) - len(kept), len(a), hashlib.sha256(kept).hexdigest()))
        yield pa.record_batch([pa.array(c, f.type) for c, f in zip(zip(*rows, strict=True), _OUT, strict=True)] if rows else [pa.array([], f.type) for f in _OUT], schema=_OUT)


def remove_repeats(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """What is left of every document without the bytes covered by a LENGTH-byte string of an earlier one.

    Of a text with many copies, told by SHA-256, only the copy with the smallest id goes on. Starts
    are dealt to suffix buckets by the least seed hash of their window, so equal windows share a
    bucket and neighbouring starts mostly do; seeds that occur too often for a bucket rank last, so
    they name only windows made of such seeds, which are few. Workers keep one of the equal
    stretches that they meet together, the earliest document's; a bucket is sorted by one task in
    memory that the bucket's distinct text and STARTS bound. Null text counts as empty; a null id
    ranks after every other id, and removes nothing from other rows with null ids; rows that repeat
    an id remove nothing from each other; an empty table gives an empty result; other columns are
    not read, whatever their names. Texts are below 4 GiB, and cut into pieces.
    """
    spark = docs.sparkSession
    top = (1 << 63) - 1
    own = picked(docs, doc=id_col, text=text_col)
    base = own.select(F.coalesce(F.col("doc").cast("long"), F.lit(top)).alias("doc"), F.coalesce(F.col("text"), F.lit("")).cast("binary").alias("text"))
    base = base.withColumn("sha", F.sha2("text", 256))
    slim = materialise(base.select("doc", "sha", F.octet_length("text").cast("long").alias("n_bytes")), "texts")
    rows, total = slim.agg(F.count("*"), F.coalesce(F.sum("n_bytes"), F.lit(0))).first()
    texts = materialise(slim.groupBy("sha").agg(F.min("doc").alias("first"), F.count("*").alias("copies")), "distinct-texts")
    # an id that stands for several texts needs their hash to tell them apart; there is seldom any
    tag = F.xxhash64("sha")
    several = slim.groupBy("doc").agg(F.min(tag).alias("a"), F.max(tag).alias("b")).where("a <> b").select("doc")
    several = materialise(several, "shared-ids")
    shared = several.count()

    def keyed(df: DataFrame) -> DataFrame:
        if not shared:
            return df.withColumn("nth", F.lit(0).cast("long"))
        found = (F.broadcast(several) if shared <= BROADCAST_IDS else several).withColumn("many", F.lit(True))
        return df.join(found, "doc", "left").withColumn("nth", F.when(F.col("many"), tag).otherwise(F.lit(0))).drop("many")

    long = base.where(F.octet_length("text") >= LENGTH)
    hot = hot_slots(long.select("text"), total)
    n_buckets = max(parts(spark), int(total * SHARED) // BUCKET_BYTES + 1)
    common = F.broadcast(texts.where(F.col("copies") >= large_from(rows)).select("sha", "first"))
    some = keyed(long.join(common, "sha", "left").where("first is null or first = doc"))
    cut = batched(some.select("doc", "nth", "text"), _cutter(n_buckets, hot), "bucket long, known boolean, packed binary")
    dealt = cut.repartition(parts(spark), "bucket").sortWithinPartitions("bucket")
    spans = batched(dealt, _sorter, "doc long, nth long, start long, stop long")
    packed = F.shiftleft("start", 32).bitwiseOR(F.col("stop"))
    with released_shuffles(spark):
        removed = materialise(spans.select("doc", "nth", packed.alias("span")).groupBy("doc", "nth").agg(F.collect_set("span").alias("spans")), "spans")

    whole = (F.col("doc") > F.col("first")) & (F.col("n_bytes") >= LENGTH)
    state = join_groups(keyed(slim), texts, "sha", "copies", rows).select("doc", "nth", "sha", "n_bytes", whole.alias("whole"))
    state = materialise(state, "state")
    gone, rest = state.where("whole"), state.where("not whole").join(removed.select("doc", "nth"), ["doc", "nth"], "left_anti")
    none = hashlib.sha256(b"").hexdigest()
    zero, one = F.lit(0).cast("long"), F.lit(1).cast("long")
    untouched = gone.select("doc", "n_bytes", F.col("n_bytes").alias("n_removed"), one.alias("n_spans"), F.lit(none).alias("kept_sha256"))
    untouched = untouched.unionByName(rest.select("doc", "n_bytes", zero.alias("n_removed"), zero.alias("n_spans"), F.col("sha").alias("kept_sha256")))
    partly = removed.join(gone.select("doc", "nth").distinct(), ["doc", "nth"], "left_anti")
    touched = keyed(base).select("doc", "nth", "text").join(partly, ["doc", "nth"]).select("doc", "text", "spans")
    touched = batched(touched, _remover, "doc long, n_bytes long, n_removed long, n_spans long, kept_sha256 string")
    return untouched.unionByName(touched).select(F.when(F.col("doc") < top, F.col("doc")).alias(id_col), "n_bytes", "n_removed", "n_spans", "kept_sha256")


def op1_repeats(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All `documents` without the 50-byte strings of earlier ones."""
    return remove_repeats(table(spark, sf_dir, "documents"))


SQL = {
    "op1_repeats": """
WITH raw AS (SELECT doc_id, hex(encode(coalesce(text, ''))) AS h FROM documents),
bytes AS (SELECT doc_id, h, length(h) // 2 AS n FROM raw),
starts AS (SELECT doc_id, unnest(generate_series(0, n - 50)) AS i FROM bytes WHERE n >= 50),
windows AS (SELECT s.doc_id, s.i, substr(b.h, CAST(2 * s.i + 1 AS BIGINT), 100) AS w FROM starts s JOIN bytes b ON s.doc_id = b.doc_id),
firsts AS (SELECT w, min(doc_id) AS first FROM windows GROUP BY w),
later AS (SELECT x.doc_id, x.i FROM windows x JOIN firsts f ON x.w = f.w WHERE f.first < x.doc_id),
marked AS (SELECT doc_id, i, CASE WHEN i <= lag(i) OVER (PARTITION BY doc_id ORDER BY i) + 50 THEN 0 ELSE 1 END AS fresh FROM later),
numbered AS (SELECT doc_id, i, sum(fresh) OVER (PARTITION BY doc_id ORDER BY i ROWS UNBOUNDED PRECEDING) AS k FROM marked),
spans AS (SELECT doc_id, k, min(i) AS a, max(i) + 50 AS b FROM numbered GROUP BY doc_id, k),
gaps AS (
  SELECT s.doc_id, s.a, substr(d.h, CAST(2 * coalesce(lag(s.b) OVER (PARTITION BY s.doc_id ORDER BY s.a), 0) + 1 AS BIGINT),
         CAST(2 * (s.a - coalesce(lag(s.b) OVER (PARTITION BY s.doc_id ORDER BY s.a), 0)) AS BIGINT)) AS part
  FROM spans s JOIN bytes d ON s.doc_id = d.doc_id),
heads AS (SELECT doc_id, string_agg(part, '' ORDER BY a) AS kept FROM gaps GROUP BY doc_id),
cut AS (SELECT doc_id, count(*) AS n_spans, sum(b - a) AS n_removed, max(b) AS stop FROM spans GROUP BY doc_id)
SELECT d.doc_id, CAST(d.n AS BIGINT) AS n_bytes, CAST(coalesce(c.n_removed, 0) AS BIGINT) AS n_removed, CAST(coalesce(c.n_spans, 0) AS BIGINT) AS n_spans,
       sha256(unhex(coalesce(e.kept, '') || substr(d.h, CAST(2 * coalesce(c.stop, 0) + 1 AS BIGINT)))) AS kept_sha256
FROM bytes d LEFT JOIN cut c ON d.doc_id = c.doc_id LEFT JOIN heads e ON d.doc_id = e.doc_id
""",
}
