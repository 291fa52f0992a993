"""The byte index over wide fingerprints, which finds the candidates of the pipeline's near-duplicate stage."""

from fractions import Fraction
from itertools import combinations

import corpus_pipeline
import numpy as np
import pytest

from disclosure.llm import resemblance, simhash


def test_stage_gets_its_candidates_from_the_index(spark, monkeypatch):
    seen = []
    monkeypatch.setattr(resemblance, "wide_links", lambda nodes: seen.append(nodes.count()) or simhash.wide_links(nodes))
    base = [f"w{i}" for i in range(60)]
    rows = [(1, " ".join(base)), (2, " ".join([*base[:-1], "x"])), (3, " ".join(reversed(base)))]
    docs = spark.createDataFrame([(d, t, "en", "s", 0) for d, t in rows], "doc_id long, text string, lang string, source string, n_chars long")
    assert sorted(r.doc_id for r in corpus_pipeline.keep_distant(spark, docs, "").collect()) == [1, 3]
    assert seen == [3]


def test_bits_of_pairs_at_the_threshold():
    """At 0.8 the first two fingerprints stay within WIDE_BITS; unlike sets do not."""
    rng = np.random.default_rng(2)
    far = 0
    for _ in range(500):
        x = rng.integers(0, 1 << 64, 190, dtype=np.uint64, endpoint=False)
        a, b, c = (simhash.wide_prints(y)[:2] for y in (x[:90], x[10:100], x[100:]))
        far += np.bitwise_count(a ^ b).sum() > simhash.WIDE_BITS
        assert np.bitwise_count(a ^ c).sum() > simhash.WIDE_BITS
    assert far <= 1


def test_few_shingles_share_a_key():
    for n in range(1, resemblance.FEW + 1):
        for m in range(n, resemblance.FEW + 1):
            for shared in combinations(range(n), max(1, n - 2)):
                a = np.arange(n, dtype=np.uint64)
                b = np.sort(np.concatenate([a[list(shared)], np.arange(100, 100 + m - len(shared), dtype=np.uint64)]))
                if len(shared) >= Fraction(4, 5) * (n + m - len(shared)):
                    assert set(resemblance.few_keys(a).tolist()) & set(resemblance.few_keys(b).tolist())


def test_long_and_short_lists_join_alike(monkeypatch):
    rng = np.random.default_rng(4)
    fp = np.concatenate([np.full((6, 2), v) ^ (np.uint64(1) << rng.integers(0, 64, (6, 2), dtype=np.uint64)) for v in rng.integers(0, 1 << 63, 3, dtype=np.uint64)])
    lo, hi = np.ascontiguousarray(fp[:, 0]), np.ascontiguousarray(fp[:, 1])
    for most in (2, 128):
        monkeypatch.setattr(simhash, "PAIRWISE", most)
        a, b = simhash._wide_pairs(np.array([0]), np.array([18]), np.zeros(18, np.int32), lo, hi)
        assert {(x // 6, y // 6) for x, y in zip(a.tolist(), b.tolist(), strict=True)} == {(0, 0), (1, 1), (2, 2)}
        assert len(a) == (15 if most == 2 else 45)


def near_nodes(spark, count):
    """Fingerprints that all lie near one another, and differ in most bytes from some others at least."""
    rng = np.random.default_rng(6)
    bits = np.unpackbits(np.frombuffer(rng.bytes(simhash.WIDE * 8), np.uint8)) ^ (rng.random((count, simhash.WIDE * 64)) < 0.05)
    nodes = rng.permutation(10**6)[:count].tolist()
    return spark.createDataFrame([(n, bytearray(np.packbits(x).tobytes())) for n, x in zip(nodes, bits, strict=True)], "node long, prints binary"), nodes


@pytest.mark.parametrize("block", [40, simhash.BLOCK])
def test_links_of_a_group_grow_with_its_texts(spark, monkeypatch, block):
    """All pairs of 120 are 7,140 and those of 240 are 28,680."""
    monkeypatch.setattr(simhash, "BLOCK", block)
    for count in (120, 240):
        docs, nodes = near_nodes(spark, count)
        found = simhash.wide_links(docs)
        assert {tuple(r) for r in simhash.components(found).collect()} == {(n, min(nodes)) for n in nodes if n > min(nodes)}
        assert found.count() <= 5 * count


def test_verified_links_of_a_group_grow_with_its_texts(spark, monkeypatch):
    """Ten blocks of a group of 100 sets that are all alike add a link a set, and one for each pair of blocks at most."""
    monkeypatch.setattr(resemblance, "BLOCK", 10)
    same = np.arange(50, dtype=np.uint64)
    rows = [(1, 1000 - n, bytearray(np.append(same, np.uint64(100 + n)).tobytes())) for n in range(100)]
    found = resemblance.links(spark.createDataFrame(rows, "component long, node long, shingles binary")).distinct()
    assert {tuple(r) for r in simhash.components(found).collect()} == {(n, 901) for n in range(902, 1001)}
    assert found.count() <= 100 + 45


def test_stars_and_blocks_join_what_links_join():
    rng = np.random.default_rng(7)
    for _ in range(200):
        n, most = rng.integers(2, 40), rng.integers(1, 40)
        a, b = rng.integers(0, n, (2, most))
        node, side = rng.permutation(1000)[:n], rng.integers(0, 2, n) * 2 - 1
        head = {x: {x} for x in node.tolist()}
        for x, y in zip(node[a].tolist(), node[b].tolist(), strict=True):
            both = head[x] | head[y]
            head |= dict.fromkeys(both, both)
        x, y = simhash.stars(node[a], node[b])
        assert dict(zip(x.tolist(), y.tolist(), strict=True)) == {k: min(v) for k, v in head.items() if k != min(v)}
        own = side[a] == side[b]
        u, v = simhash.thinned(node, side, (a[~own], b[~own]), (a[own], b[own]))
        x, y = simhash.stars(np.concatenate([node[a[own]], u]), np.concatenate([node[b[own]], v]))
        assert dict(zip(x.tolist(), y.tolist(), strict=True)) == {k: min(v) for k, v in head.items() if k != min(v)}
