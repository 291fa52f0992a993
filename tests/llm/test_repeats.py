"""Repeat removal against brute force."""

import hashlib
import random

import numpy as np
import pytest

from disclosure.llm import repeats


def brute(rows, k=50):
    known: dict[bytes, int] = {}
    texts = [(d if d is not None else (1 << 63) - 1, (t or "").encode()) for d, t in rows]
    for d, b in texts:
        for i in range(len(b) - k + 1):
            known[b[i : i + k]] = min(known.get(b[i : i + k], d), d)
    out = []
    for (d, b), (own, _) in zip(texts, rows, strict=True):
        gone = np.zeros(len(b) + 2, bool)
        for i in range(len(b) - k + 1):
            if known[b[i : i + k]] < d:
                gone[i + 1 : i + k + 1] = True
        kept = bytes(c for c, g in zip(b, gone[1:-1], strict=True) if not g)
        out.append((own, len(b), int(gone.sum()), int((gone[1:] & ~gone[:-1]).sum()), hashlib.sha256(kept).hexdigest()))
    return sorted(out, key=str)


def made(seed, n=60):
    rng = random.Random(seed)
    words = [f"w{i}" for i in range(40)] + ["é", "ab" * 9]
    passages = [" ".join(rng.choices(words, k=rng.randint(8, 40))) for _ in range(6)] + ["a" * 70, "ab" * 60, "abc " * 40, "x" * 49]
    rows = []
    for i in range(n):
        parts = [" ".join(rng.choices(words, k=rng.randint(0, 30))) if rng.random() < 0.6 else rng.choice(passages) for _ in range(rng.randint(1, 6))]
        text = rng.choice(["", " "]).join(parts)
        rows.append((i, text[rng.randint(0, 3) :]))
    rows += [(n + j, rows[rng.randrange(n)][1]) for j in range(10)] + [(5, "repeated id " + passages[0]), (5, rows[5][1]), (None, passages[0] * 2), (None, passages[0] * 2), (300, None), (301, "")]
    return rows


@pytest.mark.parametrize("seed", range(3))
def test_made_rows(spark, seed, monkeypatch):
    monkeypatch.setattr(repeats, "BUCKET_BYTES", 1 << (10 + 4 * seed))
    monkeypatch.setattr(repeats, "BROADCAST_IDS", 10**6 if seed else 0)
    rows = made(seed)
    df = spark.createDataFrame(rows, "doc_id long, text string").withColumn("doc", repeats.F.lit(1)).repartition(3)
    assert sorted((tuple(r) for r in repeats.remove_repeats(df).collect()), key=str) == brute(rows)


def test_given_rows(spark, small):
    rows = [tuple(r) for r in spark.read.parquet(f"{small}/documents.parquet").select("doc_id", "text").collect()]
    assert sorted((tuple(r) for r in repeats.op1_repeats(spark, small).collect()), key=str) == brute(rows)
    assert repeats.remove_repeats(spark.createDataFrame([], "doc_id long, text string")).count() == 0


def test_long_text_in_pieces():
    rng = random.Random(1)
    long = bytes(rng.choices(range(97, 123), k=5000))
    old, repeats.PIECE = repeats.PIECE, 256
    try:
        import pyarrow as pa

        batch = pa.record_batch([pa.array([1, 2]), pa.array([0, 0]), pa.array([long, b"q" * 60 + long[1000:1400] + b"z" * 60], pa.binary())], names=["doc", "tag", "text"])
        packed = list(repeats._cutter(3)([batch]))
        rows = sorted(tuple(r.values()) for x in packed for r in x.to_pylist())
        spans = [r for x in repeats._sorter([pa.record_batch([pa.array(c, f.type) for c, f in zip(zip(*rows, strict=True), repeats._BLOCKS, strict=True)], schema=repeats._BLOCKS)]) for r in zip(*(c.to_pylist() for c in x.columns), strict=True)]
    finally:
        repeats.PIECE = old
    gone = {p for d, _, a, b in spans for p in range(a, b) if d == 2}
    assert gone == set(range(60, 460)) and all(d == 2 for d, *_ in spans)


@pytest.mark.parametrize("period", [3, 7, 16])
def test_cover_and_shifts(period):
    cover = set(repeats.difference_cover(period))
    table = repeats.shift_table(period)
    assert all((r + table[r, s]) % period in cover and (s + table[r, s]) % period in cover for r in range(period) for s in range(period))


def test_shared_prefixes():
    raw = np.frombuffer(b"banana bandana band" * 8 + bytes(80), np.uint8)
    places = np.arange(100)
    order, shared = repeats._sort_suffixes(raw, places, 50)
    text = raw.tobytes()
    cut = [text[p : p + 50] for p in places[order]]
    assert cut == sorted(cut)
    for (x, y), n in zip(zip(cut, cut[1:]), shared[1:], strict=False):
        assert n == next((i for i in range(50) if x[i] != y[i]), 50)


def dealt(texts, n_buckets, hot):
    """Bytes of distinct stretches by bucket."""
    import pyarrow as pa

    batch = pa.record_batch([pa.array(range(len(texts))), pa.array([0] * len(texts)), pa.array(texts, pa.binary())], names=["doc", "tag", "text"])
    held = {}
    for out in repeats._cutter(n_buckets, hot)([batch]):
        for bucket, known, packed in zip(*(out.column(i).to_pylist() for i in range(3)), strict=True):
            if not known:
                held.setdefault(bucket, repeats.SuffixBlock()).add(packed)
    return {b: sum(map(len, block.known)) for b, block in held.items()}


def test_a_seed_that_most_texts_share_makes_no_heavy_bucket(spark, monkeypatch):
    monkeypatch.setattr(repeats, "BUCKET_BYTES", 1 << 16)
    rng = random.Random(8)
    texts = []
    for _ in range(4000):
        raw = bytearray(rng.randbytes(240))
        raw[100:124] = b"the very common passage "
        texts.append(bytes(raw))
    hot = repeats.hot_slots(spark.createDataFrame([(t,) for t in texts], "text binary"), sum(map(len, texts)))
    assert (hot > 0).sum() >= 13
    plain, split = dealt(texts, 200, None), dealt(texts, 200, hot)
    assert max(plain.values()) > 20 * np.median(list(plain.values()))
    assert max(split.values()) < 3 * np.median(list(split.values()))


def test_classes_of_a_large_bucket(monkeypatch):
    rng = random.Random(4)
    words = [f"w{i}" for i in range(30)]
    texts = list(dict.fromkeys(" ".join(rng.choices(words, k=40)).encode() for _ in range(60)))
    texts += [t[20:90] + b"!" for t in texts[:30]]
    sizes, least = np.array([len(t) for t in texts]), np.array([rng.randrange(50) for _ in texts])
    want = [a.tolist() for a in repeats.earlier_windows(texts, sizes, least)]
    assert len(want[0]) >= 30
    monkeypatch.setattr(repeats, "STARTS", 700)
    assert [a.tolist() for a in repeats.earlier_windows(texts, sizes, least)] == want


def test_copies_below_and_above_the_bound(spark, monkeypatch):
    rows = made(7)
    rows += [(1000 + i, rows[3][1]) for i in range(30)]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    for groups in (1, 10**9):
        monkeypatch.setattr(repeats, "large_from", lambda n, groups=groups: n // groups + 2)
        assert sorted((tuple(r) for r in repeats.remove_repeats(df).collect()), key=str) == brute(rows)
