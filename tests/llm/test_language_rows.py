"""What the language model learns from, and what happens where it can learn nothing."""

import math

import corpus_pipeline
import numpy as np

from disclosure.llm import language

DOCS = "doc_id long, text string, lang string, source string, n_chars long"


def test_whole_texts_are_counted(spark, monkeypatch):
    monkeypatch.setattr(language, "CHUNK", 1000)
    long = "zzzz " * 5000 + "quick brown foxes " * 2000
    other = "der schnelle braune fuchs " * 50
    docs = spark.createDataFrame([(1, long, "en", "s", 0), (2, other, "de", "s", 0)], DOCS)
    got = language.fit_languages(docs)
    counts = np.stack([np.bincount(language.trigram_buckets(np.frombuffer(t.encode(), np.uint8)), minlength=1 << language.BUCKET_BITS) for t in (other, long)]).astype(float)
    assert got.names == ["de", "en"]
    assert np.allclose(got.table, language.LanguageModel(["de", "en"], counts).table)


def test_rows_stay_where_no_row_has_a_language(spark, small):
    rows = [(1, "some words", None), (2, None, None), (3, "12 34", None), (None, "é", None), (5, "", None)]
    docs = spark.createDataFrame([(d, t, lang, "s", 0) for d, t, lang in rows], DOCS)
    kept = corpus_pipeline.keep_known_languages(spark, docs, small)
    assert kept.columns == docs.columns
    assert {(r.doc_id, r.text) for r in kept.collect()} == {(1, "some words"), (None, "é")}


def plain_mixture(ll):
    """Expectation-maximisation of one text in plain Python, run until nothing moves."""
    like = [[math.exp((x - max(row)) * language.TEMPER) for x in row] for row in ll]
    k = len(like[0])

    def fit(pi):
        for _ in range(5000):
            new = [0.0] * k
            for row in like:
                mass = sum(a * b for a, b in zip(row, pi, strict=True))
                for j in range(k):
                    new[j] += row[j] * pi[j] / mass / len(like)
            if max(abs(a - b) for a, b in zip(new, pi, strict=True)) < 1e-9:
                break
            pi = new
        return pi, sum(math.log(sum(a * b for a, b in zip(row, pi, strict=True))) for row in like)

    pi, _ = fit([1 / k] * k)
    order = sorted(range(k), key=lambda j: -pi[j])
    best = None
    for size in range(1, k + 1):
        start = [max(pi[j], 1e-6) if j in order[:size] else 0.0 for j in range(k)]
        got, value = fit([x / sum(start) for x in start])
        value -= 0.5 * size * math.log(max(len(like), 2))
        if best is None or value > best[0]:
            best = (value, set(order[:size]), got)
    return best[1], best[2]


def test_mixtures_agree_with_plain_python():
    rng = np.random.default_rng(2)
    per = np.array([1, 5, 40, 0, 90, 200])
    parts = []
    for i, n in enumerate(per):
        part = rng.normal(0, 6, (n, 4))
        part[: n * 2 // 3, i % 4] += 25
        part[n * 2 // 3 :, (i + (i > 2)) % 4] += 25
        parts.append(part)
    pi, chosen = language.mixtures(np.concatenate(parts).astype(np.float32), per)
    for i, part in enumerate(parts):
        if not len(part):
            assert not chosen[i].any()
            continue
        want, share = plain_mixture(part.astype(np.float32).tolist())
        assert set(np.flatnonzero(chosen[i])) == want
        assert np.abs(pi[i] - share).max() < 0.02 and pi[i].argmax() == int(np.argmax(share))


def test_only_letters_make_a_language(spark, medium):
    model = language.fit_languages(spark.read.parquet(f"{medium}/documents.parquet"))
    texts = ["½ ² ③", "Ⅷ", "१२३", "_", "Ω", "中", "12a", "́"]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = {r.doc_id: r for r in language.identify(docs, model).collect()}
    assert [got[i].lang_pred == "und" for i in range(8)] == [True, True, True, True, False, False, False, True]
    assert all(got[i].score == 0 for i in (0, 1, 2, 3, 7))


def test_added_columns_replace_those_of_the_same_name(spark, medium):
    model = language.fit_languages(spark.read.parquet(f"{medium}/documents.parquet"))
    docs = spark.createDataFrame([(1, "some words", "x", 5.0, "q")], "doc_id long, text string, LANG_PRED string, score double, c0 string")
    out = language.with_language(docs, model)
    assert out.columns == ["doc_id", "text", "c0", "lang_pred", "score", "languages"]
    (row,) = out.collect()
    assert row.c0 == "q" and row.lang_pred in model.names and 0 <= row.score <= 1
