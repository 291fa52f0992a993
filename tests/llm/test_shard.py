"""Splitters against a plain sort, evenness, and settings of the histogram sort."""

import random
from bisect import bisect_left

import pytest

from disclosure.llm import shard


def nearest_rows(rows, targets):
    """Rows before each splitter: the row boundary nearest to its byte position, the lower of two."""
    edges, keys = [0], []
    for key, size in sorted(rows):
        if keys and keys[-1] == key:
            edges[-1] += size
            continue
        keys.append(key)
        edges.append(edges[-1] + size)
    out = []
    for t in targets:
        i = min(bisect_left(edges, t), len(edges) - 1)
        at = i - 1 if i and t - edges[i - 1] <= edges[i] - t else i
        out.append(edges[at])
    return out


@pytest.mark.parametrize("seed", range(4))
def test_splitters_are_those_of_a_sort(spark, seed):
    rng = random.Random(seed)
    keys = [rng.getrandbits(shard.KEY_BITS) if seed < 2 else rng.getrandbits(12) << 40 for _ in range(3000)]
    rows = [(k, rng.randint(1, 3000)) for k in keys]
    total = sum(s for _, s in rows)
    targets = [total * i // 7 for i in range(1, 7)]
    cell, cells = shard._probe(spark.createDataFrame(rows, "key long, size long"), len(rows), targets)
    starts, cuts = shard.splitters(cells, targets)
    below = [sum(cells[s][0] for s in starts[:c]) for c in cuts]
    assert below == nearest_rows(rows, targets)
    assert sum(b for b, _ in cells.values()) == total and sum(n for _, n in cells.values()) == len(rows)


def test_a_tolerance_saves_rounds(spark, monkeypatch):
    monkeypatch.setattr(shard, "FIRST_PROBES", 16)
    rng = random.Random(9)
    rows = [(rng.getrandbits(shard.KEY_BITS), rng.randint(1, 50)) for _ in range(4000)]
    total = sum(s for _, s in rows)
    targets, df = [total // 2], spark.createDataFrame(rows, "key long, size long")
    cells = {slack: shard._probe(df, len(rows), targets, slack)[1] for slack in (0, total // 500)}
    for slack, got in cells.items():
        starts, cuts = shard.splitters(got, targets)
        assert abs(sum(got[s][0] for s in starts[: cuts[0]]) - targets[0]) <= max(slack, 50)
    assert len(cells[total // 500]) < len(cells[0])


def test_shards_are_even(spark, medium):
    rows = shard.op3_shard(spark, medium).collect()
    total = sum(r.size for r in rows)
    small = max(r.size for r in rows if r.size <= total // (16 * shard.LARGE))
    sizes = [sum(r.size for r in rows if r.shard == s) for s in range(16)]
    assert max(abs(s - total / 16) for s in sizes) <= small
    assert {r.law for r in rows} == {"bytes"} and {r.grown_shard for r in rows} == {None}


def test_equal_texts_spread(spark):
    df = spark.createDataFrame([(i % 5, "the same text") for i in range(3200)], "doc_id long, text string")
    rows = shard.histogram_shards(df, 16).collect()
    counts = [sum(r.shard == s for r in rows) for s in range(16)]
    assert max(counts) - min(counts) <= 2
