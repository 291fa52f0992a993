"""Toxicity: segments, weights, calibration and scores against plain Python, and the edge cases."""

import math
import random
import zlib
from collections import Counter

import pytest

from disclosure.llm import toxicity

DOCS = "doc_id long, text string"
LABELS = "doc_id long, toxic int"


def brute_segments(scores):
    """Maximal scoring segments by definition: the best one (the shortest, then first), then the same to its left and right."""
    best = None
    for i in range(len(scores)):
        total = 0
        for j in range(i, len(scores)):
            total += scores[j]
            if total > 0 and (best is None or (total, i - j) > (best[0], best[1] - best[2])):
                best = (total, i, j)
    if best is None:
        return []
    _, i, j = best
    left, right = brute_segments(scores[:i]), brute_segments(scores[j + 1 :])
    return left + [best] + [(s, a + j + 1, b + j + 1) for s, a, b in right]


@pytest.mark.parametrize("seed", range(40))
def test_segments_are_the_maximal_ones(seed):
    rng = random.Random(seed)
    scores = [rng.randint(-400, 300) for _ in range(rng.randint(1, 40))]
    before, listed = 0, []
    for i, s in enumerate(scores):
        if s > 0:
            listed.append((i, float(before), float(before + s)))
        before += s
    assert sorted((a, b, s) for s, a, b in toxicity.segments(listed)) == sorted((a, b, float(s)) for s, a, b in brute_segments(scores))


def made(seed=1, n=600):
    rng = random.Random(seed)
    rows, labels = [], []
    for i in range(n):
        toxic = i % 4 == 0
        words = rng.choices([f"word{k}" for k in range(80)], k=rng.randint(5, 60))
        if toxic:
            at = rng.randrange(len(words))
            words[at:at] = rng.choices(["filth", "scumbags", "vermin", "idiots"], k=rng.randint(2, 6))
        rows.append((i, " ".join(words)))
        labels.append((i, int(toxic)))
    return rows, labels


def brute_weights(pairs):
    """Weights from (text, toxic) pairs, straight from the counts."""
    toxic, clean = Counter(), Counter()
    for text, label in pairs:
        own = {f for w in set(text.lower().split()) for f in toxicity.features(w) if f}
        (toxic if label else clean).update(own)
    tokens = [t for t in toxic | clean if toxic[t] + clean[t] >= 3]
    nt, nc = sum(toxic[t] for t in tokens), sum(clean[t] for t in tokens)
    out = {}
    for t in tokens:
        prior, all_ = 0.1 * (toxic[t] + clean[t]), 0.1 * (nt + nc)
        odds = lambda y, n, p=prior, a=all_: math.log((y + p) / (n + a - y - p))
        delta = odds(toxic[t], nt) - odds(clean[t], nc)
        if abs(delta) / math.sqrt(1 / (toxic[t] + prior) + 1 / (clean[t] + prior)) >= 3:
            out[t] = delta
    return out


def test_weights_and_chance_constant(spark):
    rows, labels = made()
    docs, marks = spark.createDataFrame(rows, DOCS), spark.createDataFrame(labels, LABELS)
    sample, rates = toxicity.labelled_sample(docs, marks, "doc_id", "text", 8000, 16_000)
    held = [(r.text, r.toxic, r.quarter) for r in sample.collect()]
    assert rates == (1.0, 1.0) and Counter((t, y) for t, y, _ in held) == Counter((t, dict(labels)[i]) for i, t in rows)
    want = brute_weights([(t, y) for t, y, q in held if q > 0])
    model = toxicity.fit_toxicity(docs, marks)
    assert set(model.weights) == set(want) and all(model.weights[t] == pytest.approx(want[t]) for t in want)
    assert {"filth", "scumbags"} <= set(want)
    chance = words = 0
    for t, y, q in held:
        if q == 0 and y == 0:
            scores = []
            for w in t.lower().split():
                word, stem = toxicity.features(w)
                scores.append(want.get(word, want.get(stem, 0.0)) - toxicity.DRIFT)
            words += len(scores)
            chance += sum(s >= 2.0 for s, _, _ in brute_segments(scores))
    assert model.k == pytest.approx(max(1e-4, (chance + 0.5) * math.exp(2.0) / words))


def test_the_model_is_that_of_the_data(spark):
    rows, labels = made()
    rows += [(1000 + i, rows[i][1]) for i in range(40)] + [(i, rows[i + 1][1]) for i in range(10)]  # copies, and ids with two texts
    labels += [(1000 + i, i % 2) for i in range(40)] + [(3, 1), (3, 0)]
    got = []
    for n in (2, 7):
        docs, marks = spark.createDataFrame(rows[::-1] if n == 7 else rows, DOCS).repartition(n), spark.createDataFrame(labels, LABELS).repartition(n)
        got.append(toxicity.fit_toxicity(docs, marks))
    assert got[0].weights == got[1].weights and got[0].k == got[1].k and got[0].coef == got[1].coef


def test_odd_rows(spark):
    rows, labels = made()
    long = " ".join(["word1 word2 word3"] * 60_000)
    odd = [(2000, None), (2001, ""), (2002, "filth vermin scumbags idiots filth"), (2002, "filth vermin scumbags idiots filth"), (None, "word1"), (2003, long), (2004, long + " filth vermin scumbags idiots filth vermin")]
    docs = spark.createDataFrame([(*r, "x") for r in [*rows, *odd]], DOCS + ", toxic string")
    marks = spark.createDataFrame([*labels, (2000, None), (None, 1), (2001, 0)], LABELS)
    model = toxicity.fit_toxicity(docs, marks)
    got = toxicity.score_toxicity(docs, model).collect()
    assert Counter(r.doc_id for r in got) == Counter(d for d, _ in [*rows, *odd])
    by = {}
    for r in got:
        by.setdefault(r.doc_id, []).append((r.score, r.passages))
    assert by[2000] == by[2001] and len(set(by[2002])) == 1 and len(by[2002]) == 2 and by[2002][0][0] > 0.5
    assert by[2003][0][0] < 0.5 and by[2003][0][1] == ""
    first, stop = map(int, by[2004][0][1].split(":"))
    assert 179_990 < first <= 180_001 and stop == 180_006
    assert all(0 <= s <= 1 for v in by.values() for s, _ in v)
    empty = spark.createDataFrame([], DOCS)
    none = toxicity.fit_toxicity(empty, spark.createDataFrame([], LABELS))
    assert none.weights == {} and toxicity.score_toxicity(empty, model).count() == 0
    assert len({r.score for r in toxicity.score_toxicity(docs, none).collect()}) == 1
    assert toxicity.fit_toxicity(docs, marks.where("toxic = 0")).weights == {}


def area(scored):
    """Area under the curve of (score, label) pairs, ties counted half."""
    good, bad = [s for s, y in scored if y], [s for s, y in scored if not y]
    return sum((g > b) + (g == b) / 2 for g in good for b in bad) / (len(good) * len(bad))


def test_held_out_quality(spark):
    sf_dir = "/root/testdata/sf0.1"
    got = {r.doc_id: r for r in toxicity.op6_toxicity(spark, sf_dir).collect()}
    labels = {r.doc_id: r.toxic for r in spark.read.parquet(f"{sf_dir}/labels.parquet").collect()}
    assert all(r.held_out == (zlib.crc32(str(d).encode()) % 5 == 0) and r.predicted == (r.score >= 0.5) for d, r in got.items())
    held = [(got[d].score, y) for d, y in labels.items() if y is not None and zlib.crc32(str(d).encode()) % 5 == 0]
    assert sum(y for _, y in held) > 50
    assert area(held) > 0.95
    assert sum(s >= 0.5 for s, y in held if y) >= 0.85 * sum(y for _, y in held)
    assert sum(s >= 0.5 for s, y in held if not y) <= 0.01 * len(held)
