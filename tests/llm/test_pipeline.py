"""The pipeline, stage by stage, against brute force."""

from collections import Counter, defaultdict

import corpus_pipeline
from test_operators import EDGE, ascii_lower, brute_leaks
from test_resemblance import brute_shingles

from disclosure.llm import exact, pack, resemblance, simhash


def brute_near(rows):
    """One row of each component of texts that share 0.8 of their five-word shingles: the smallest id, nulls last."""
    sets = [brute_shingles(t) for _, t in rows]
    having = defaultdict(list)
    for i, s in enumerate(sets):
        for x in s or {()}:
            having[x].append(i)
    shared = Counter((a, b) for ids in having.values() for i, a in enumerate(ids) for b in ids[i + 1 :])
    head = list(range(len(rows)))

    def top(i):
        while head[i] != i:
            i = head[i]
        return i

    for (a, b), n in shared.items():
        if not sets[a] and not sets[b] or 5 * n >= 4 * (len(sets[a]) + len(sets[b]) - n):
            head[top(a)] = top(b)
    best = {}
    for i, r in enumerate(rows):
        best[top(i)] = min(best.get(top(i), r), r, key=lambda x: (x[0] is None, x[0] or 0))
    return list(best.values())


def brute_stages(docs, tests):
    out = [[r for r in docs if any(c.isalpha() for c in r[1] or "")]]
    groups = defaultdict(list)
    for r in out[-1]:
        groups[ascii_lower(r[1])].append(r)
    rank = lambda r: (r[0] is not None, r[0] or 0)
    out.append([max(g, key=rank) for g in groups.values()])
    out.append(brute_near(out[-1]))
    bad = {d for d, _ in brute_leaks(out[-1], tests)}
    out.append([r for r in out[-1] if r[0] not in bad])
    return out


def check(spark, docs, sf_dir, tests):
    want = brute_stages([(r.doc_id, r.text) for r in docs.collect()], tests)
    columns = docs.columns
    for (name, stage), rows in zip(corpus_pipeline.STAGES[:-1], want, strict=True):
        docs = corpus_pipeline.materialise(stage(spark, docs, sf_dir), "t")
        assert docs.columns == columns, name
        assert Counter((r.doc_id, r.text) for r in docs.collect()) == Counter(rows), name
    name, stage = corpus_pipeline.STAGES[-1]
    ids_of = pack.ByteTokenizer()
    pieces = Counter()
    for r in stage(spark, docs, sf_dir).collect():
        pieces[r.doc_id] += r.length
    assert pieces == Counter({d: len(ids_of(t)) + 1 for d, t in want[-1]})


def test_given_documents(spark, small):
    tests = [tuple(r) for r in spark.read.parquet(f"{small}/benchmark.parquet").collect()]
    check(spark, spark.read.parquet(f"{small}/documents.parquet"), small, tests)


def test_odd_rows(spark, small):
    tests = [tuple(r) for r in spark.read.parquet(f"{small}/benchmark.parquet").collect()]
    rows = [*EDGE, (20, tests[0][1], "en", "a", 1), (21, "some clean words that nobody else has written", None, None, None)]
    check(spark, spark.createDataFrame([(*r, 1.0) for r in rows], "doc_id long, text string, lang string, source string, n_chars long, score double"), small, tests)


CLASH = ["__id", "__mark", "__key", "key", "gone_id", "c0", "lang_pred", "score", "languages"]


def test_clashing_names(spark, small):
    tests = [tuple(r) for r in spark.read.parquet(f"{small}/benchmark.parquet").collect()]
    rows = [(*r, *[f"{i}-{c}" for c in CLASH]) for i, r in enumerate([*EDGE, (20, tests[0][1], "en", "a", 1), (21, "some clean words", None, None, None)])]
    schema = "doc_id long, text string, lang string, source string, n_chars long, " + ", ".join(f"{c} string" for c in CLASH)
    docs = spark.createDataFrame(rows, schema)
    check(spark, docs, small, tests)
    kept = docs
    for _, stage in corpus_pipeline.STAGES[:-1]:
        kept = corpus_pipeline.materialise(stage(spark, kept, small), "t")
        assert {tuple(r) for r in kept.collect()} <= set(rows)


def test_names_that_differ_in_case(spark):
    docs = spark.createDataFrame([(1, "a b", "x", 1), (2, "A b", "y", 2), (3, None, "z", 3)], "doc_id long, text string, TEXT string, DOC_ID int")
    for drop in (exact.drop_copies, resemblance.drop_alike, simhash.drop_near_copies):
        out = drop(docs)
        assert out.columns == docs.columns and {r[2] for r in out.collect()} == ({"y", "z"} if drop is exact.drop_copies else {"x", "z"})


def test_empty(spark, small):
    docs = spark.read.parquet(f"{small}/documents.parquet").limit(0)
    for _, stage in corpus_pipeline.STAGES:
        docs = stage(spark, docs, small)
        assert docs.count() == 0
        docs = docs if "text" in docs.columns else None
