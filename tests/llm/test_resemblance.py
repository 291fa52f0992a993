"""The near-duplicate stage of the pipeline against brute force on whole shingle sets."""

from collections import defaultdict

import corpus_pipeline
import numpy as np
import pytest

from disclosure.llm import resemblance

DOCS = "doc_id long, text string, lang string, source string, n_chars long"


def brute_shingles(text):
    words = (text or "").encode().lower().split()
    return {tuple(words[i : i + 5]) for i in range(max(1, len(words) - 4))} if words else set()


def brute_kept(rows):
    """Ids that stay, and the pairs of 0.8 or more."""
    sets = {d: brute_shingles(t) for d, t in rows}
    having = defaultdict(list)
    for d, s in sets.items():
        for x in s:
            having[x].append(d)
    shared = defaultdict(int)
    for ids in having.values():
        for i, a in enumerate(ids):
            for b in ids[i + 1 :]:
                shared[a, b] += 1
    pairs = [(a, b) for (a, b), n in shared.items() if 5 * n >= 4 * (len(sets[a]) + len(sets[b]) - n)]
    head = {d: d for d in sets}

    def top(d):
        while head[d] != d:
            d = head[d]
        return d

    for a, b in pairs:
        a, b = sorted((top(a), top(b)))
        head[b] = a
    return {d for d in head if head[d] == d}, pairs


def variants(rng, count, words, changed):
    base = [f"w{i}" for i in rng.integers(0, 5000, words)]
    out = []
    for _ in range(count):
        copy = list(base)
        for at in rng.choice(words, changed, replace=False):
            copy[at] = f"x{rng.integers(0, 10**9)}"
        out.append(" ".join(copy))
    return out


@pytest.mark.parametrize("name", ["small", "medium"])
def test_given_documents(spark, request, name):
    sf_dir = request.getfixturevalue(name)
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").where("text rlike '[a-z]'")
    want, pairs = brute_kept([(r.doc_id, r.text) for r in docs.collect()])
    assert pairs
    assert {r.doc_id for r in corpus_pipeline.keep_distant(spark, docs, sf_dir).collect()} == want


@pytest.mark.parametrize("block", [3, resemblance.BLOCK])
def test_near_copies_of_all_distances(spark, small, monkeypatch, block):
    monkeypatch.setattr(resemblance, "BLOCK", block)
    rng = np.random.default_rng(5)
    texts = [t for changed in (1, 2, 3, 4, 6, 9) for _ in range(4) for t in variants(rng, 4, 120, changed)] + ["a b c", "A  b C", "a b d"]
    rows = list(enumerate(texts))
    docs = spark.createDataFrame([(d, t, "en", "s", len(t)) for d, t in rows], DOCS)
    want, pairs = brute_kept(rows)
    assert len(pairs) > 20
    assert {r.doc_id for r in corpus_pipeline.keep_distant(spark, docs, small).collect()} == want


def test_odd_rows(spark, small):
    rows = [(None, "one two"), (3, "one two"), (3, "one two"), (5, "ONE two"), (6, None), (7, ""), (8, " \t")]
    docs = spark.createDataFrame([(d, t, "en", "s", 0) for d, t in rows], DOCS)
    assert sorted(((r.doc_id, r.text) for r in corpus_pipeline.keep_distant(spark, docs, small).collect()), key=lambda x: x[0]) == [(3, "one two"), (3, "one two"), (6, None)]
    assert corpus_pipeline.keep_distant(spark, docs.limit(0), small).count() == 0


def test_recall_of_the_bands_at_the_threshold():
    """Of pairs of sets at exactly 0.8, nearly all meet in a band."""
    rng = np.random.default_rng(1)
    met = 0
    for _ in range(1000):
        x = rng.integers(0, 1 << 64, 100, dtype=np.uint64, endpoint=False)
        met += bool(set(resemblance.band_keys(x[:90])) & set(resemblance.band_keys(x[10:])))
    assert met >= 998
