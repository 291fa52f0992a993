"""Toxicity by maximum-scoring segments of token log-odds, calibrated by extreme values."""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from disclosure.llm.common import batched, materialise, picked, table

#: Bounds of the labelled sample, in rows; three quarters of it set the weights, the rest the calibration.
TOXIC_ROWS, CLEAN_ROWS = 8000, 16_000
#: Strength of the Dirichlet prior as a share of all counts, least z score of a weight, and cost of each token.
PRIOR, LEAST_Z, DRIFT = 0.1, 3.0, 0.05
#: Letters of a word's stem, which stands in where the word itself has no weight.
STEM = 5
#: Segments count as passages from this expected number of chance finds downwards.
PASSAGE_E = 0.05
_STRIP = ".,;:!?\"'()[]{}<>*_`~|/\\-+=#«»“”„…¿¡"
_SEEN = pa.schema([("token", pa.string()), ("toxic", pa.int64()), ("clean", pa.int64())])
_FACTS = pa.schema([("mark", pa.string()), ("toxic", pa.int32()), ("words", pa.int64()), ("best", pa.float64()), ("total", pa.float64()), ("chance", pa.int64())])
_OUT = pa.schema([("doc_id", pa.int64()), ("score", pa.float64()), ("passages", pa.string())])


def features(word: str) -> tuple[str, str]:
    """A stripped lower-case word and its stem (empty for short words)."""
    w = word.strip(_STRIP)
    return w, f"{w[:STEM]}*" if len(w) >= STEM else ""


def _counts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    seen: dict[str, list[int]] = {}
    for batch in batches:
        for toxic, text in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
            own = {f for w in set((text.as_py() or "").lower().split()) for f in features(w) if f}  # once a text: bursts count no more
            for f in own:
                seen.setdefault(f, [0, 0])[0 if toxic else 1] += 1
    items = list(seen.items())
    for at in range(0, len(items), 50_000):
        some = items[at : at + 50_000]
        yield pa.record_batch([pa.array([t for t, _ in some]), pa.array([n[0] for _, n in some], pa.int64()), pa.array([n[1] for _, n in some], pa.int64())], schema=_SEEN)


def segments(scores: list[tuple[int, float, float]]) -> list[tuple[float, int, int]]:
    """All maximal scoring segments (score, first, last) in linear time.

    `scores` has the tokens with a positive score: place, sum of all scores before it, and sum with it.
    """
    stack: list[tuple[float, float, int, int, int]] = []  # left sum, right sum, first, last, index of the nearest lower left sum
    for at, before, after in scores:
        left, right, first = before, after, at
        while True:
            j = len(stack) - 1
            while j >= 0 and stack[j][0] >= left:
                j = stack[j][4]
            if j < 0 or stack[j][1] >= right:
                break
            left, first = stack[j][0], stack[j][2]
            del stack[j:]
        stack.append((left, right, first, at, j))
    return [(right - left, first, last) for left, right, first, last, _ in stack]


class ToxicModel:
    """Token weights, the chance constant of segment scores, and the logistic calibration."""

    def __init__(self, weights: dict[str, float], k: float = 1.0, coef: tuple[float, float, float] = (-3.0, 0.0, 0.0)):
        self.weights, self.k, self.coef, self._memo = weights, k, coef, {}

    def _weight(self, token: str) -> float:
        word, stem = features(token)
        got = self.weights.get(word)
        got = (self.weights.get(stem, 0.0) if got is None else got) - DRIFT
        if len(self._memo) < 500_000:
            self._memo[token] = got
        return got

    def scan(self, text: str | None) -> tuple[int, list[tuple[float, int, int]]]:
        """Number of words and the maximal segments of a text."""
        words = (text or "").lower().split()
        memo, weigh = self._memo.get, self._weight
        scores = [s if (s := memo(w)) is not None else weigh(w) for w in words]
        if not scores or max(scores) <= 0:
            return len(words), []
        s = np.array(scores)
        after = np.cumsum(s)
        up = np.flatnonzero(s > 0)
        return len(words), segments(list(zip(up.tolist(), (after[up] - s[up]).tolist(), after[up].tolist(), strict=True)))

    def evidence(self, words: int, found: list[tuple[float, int, int]]) -> tuple[float, float, list[tuple[int, int]]]:
        """Evidence of the best segment and of all, as -log of chance, and the significant passages.

        Scores are natural log-odds, so the tail of a segment's score falls as exp(-score): k n exp(-s)
        segments of score s are expected by chance in n words.
        """
        expected = [(math.log(self.k * max(words, 1)) - s, a, b) for s, a, b in found]
        sure = [(e, a, b) for e, a, b in expected if e < math.log(PASSAGE_E)]
        best = min((e for e, _, _ in expected), default=50.0)
        p = -math.log(-math.expm1(-math.exp(min(best, 5.0)))) if best > -30 else -best
        return min(p, 60.0), min(sum(-e for e, _, _ in sure), 200.0), [(a, b + 1) for _, a, b in sorted(sure, key=lambda x: x[1])]

    def score(self, text: str | None) -> tuple[float, list[tuple[int, int]]]:
        best, total, passages = self.evidence(*self.scan(text))
        a, b, c = self.coef
        return 1 / (1 + math.exp(-max(-30.0, min(30.0, a + b * best + c * math.sqrt(total))))), passages


def _facts(model: ToxicModel):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = []
            for mark, toxic, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2), strict=True):
                n, found = model.scan(text.as_py())
                best, total, _ = model.evidence(n, found)
                rows.append((mark, toxic, n, best, total, sum(s >= 2.0 for s, _, _ in found)))
            if rows:
                yield pa.record_batch([pa.array(c, f.type) for c, f in zip(zip(*rows, strict=True), _FACTS, strict=True)], schema=_FACTS)

    return run


def _logistic(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """Coefficients by Newton's method with a little ridge."""
    w, ridge = np.zeros(x.shape[1]), np.diag([1e-6] + [1e-2] * (x.shape[1] - 1))
    for _ in range(30):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        step = np.linalg.solve((x * (p * (1 - p) + 1e-9)[:, None]).T @ x + ridge, x.T @ (y - p) - ridge @ w)
        w += np.clip(step, -5, 5)
        if np.abs(step).max() < 1e-6:
            break
    return w


def labelled_sample(docs: DataFrame, labels: DataFrame, id_col: str, text_col: str, toxic_rows: int, clean_rows: int) -> tuple[DataFrame | None, tuple[float, float]]:
    """(mark, toxic, quarter, text) of the drawn rows, one for each different text, and the rates of clean and toxic rows."""
    known = picked(labels, id=id_col, toxic="toxic").where("id is not null and toxic is not null").groupBy("id").agg(F.max("toxic").cast("int").alias("toxic"))
    known = materialise(known, "labels")
    sizes = {r["toxic"]: r["n"] for r in known.groupBy("toxic").agg(F.count("*").alias("n")).collect()}
    if not sizes.get(1) or not sizes.get(0):
        return None, (1.0, 1.0)
    rates = min(1.0, clean_rows / sizes[0]), min(1.0, toxic_rows / sizes[1])
    share = F.when(F.col("toxic") == 1, F.lit(rates[1])).otherwise(F.lit(rates[0]))
    draw = F.pmod(F.xxhash64(F.lit(11), "id"), F.lit(4_000_000))
    drawn = known.where(F.floor(draw / 4) < share * 1_000_000).select("id", "toxic", (draw % 4).alias("quarter"))
    own = picked(docs, id=id_col, text=text_col).select("id", F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    sample = own.join(F.broadcast(drawn), "id")  # bounded by the two numbers of rows
    # copies of one text are one witness, whose label is that of the smallest id
    one = sample.groupBy(F.sha2("text", 256).alias("mark")).agg(F.min(F.struct("id", "toxic", "quarter", "text")).alias("row"))
    return materialise(one.select("mark", "row.toxic", "row.quarter", "row.text"), "labelled"), rates


def token_weights(sample: DataFrame) -> dict[str, float]:
    """Log-odds with a Dirichlet prior of the tokens that are far from zero in standard errors."""
    first = batched(sample.select("toxic", "text"), _counts, "token string, toxic long, clean long")
    seen = first.groupBy("token").agg(F.sum("toxic").alias("t"), F.sum("clean").alias("c")).where("t + c >= 3")
    # tokens that can pass the threshold at all; the sample bounds their number
    n = seen.agg(F.sum("t"), F.sum("c")).first()
    if not n[0] or not n[1]:
        return {}
    prior, strength = F.lit(PRIOR) * (F.col("t") + F.col("c")), PRIOR * (n[0] + n[1])
    odds = lambda y, total: F.log((F.col(y) + prior) / (total + strength - F.col(y) - prior))
    delta = odds("t", float(n[0])) - odds("c", float(n[1]))
    z = delta / F.sqrt(1 / (F.col("t") + prior) + 1 / (F.col("c") + prior))
    return {r["token"]: r["d"] for r in seen.select("token", delta.alias("d"), z.alias("z")).where(F.abs("z") >= LEAST_Z).collect()}


def fit_toxicity(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", toxic_rows: int = TOXIC_ROWS, clean_rows: int = CLEAN_ROWS) -> ToxicModel:
    """Model from at most about `toxic_rows` and `clean_rows` labelled rows, drawn by a hash of the id.

    Weights are log-odds of the share of texts that have a token, with a Dirichlet prior in
    proportion to the token's overall count; only those far from zero in standard errors are kept.
    The data alone decide: of several labels of an id the largest counts, of equal texts the one with
    the smallest id (then the smaller label), and a document whose id repeats teaches with each text.
    Null labels and ids are left out; null texts are empty. Where a class is absent, or a table is
    empty, the model has no weights and one base score. `docs` is read once. Texts are read whole.
    """
    sample, rates = labelled_sample(docs, labels, id_col, text_col, toxic_rows, clean_rows)
    if sample is None:
        return ToxicModel({})
    weights = token_weights(sample.where("quarter > 0"))
    if not weights:
        return ToxicModel({})
    model = ToxicModel(weights)
    calibrate = sample.where("quarter = 0").select("mark", "toxic", "text")
    facts = "mark string, toxic int, words long, best double, total double, chance long"
    clean = batched(calibrate.where("toxic = 0"), _facts(model), facts).agg(F.sum("chance"), F.sum("words")).first()
    model.k = max(1e-4, ((clean[0] or 0) + 0.5) * math.exp(2.0) / max(clean[1] or 1, 1))
    rows = batched(calibrate, _facts(model), facts).select("mark", "toxic", "best", "total").collect()
    rows.sort(key=lambda r: r["mark"])  # one order of summing whatever the partitions
    y = np.array([r["toxic"] for r in rows], float)
    if 0 < y.sum() < len(y):
        x = np.array([(1.0, r["best"], math.sqrt(r["total"])) for r in rows])
        level, *slopes = _logistic(x, y)
        # the draw multiplies the odds of toxic rows by the ratio of the rates; scores are of the table as it is
        model.coef = (float(level) - math.log(rates[1] / rates[0]), *(float(v) for v in slopes))
    return model


def _scorer(model: ToxicModel):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            got = [model.score(t.as_py()) for t in batch.column(1)]
            yield pa.record_batch([batch.column(0), pa.array([s for s, _ in got], pa.float64()), pa.array([",".join(f"{a}:{b}" for a, b in p) for _, p in got], pa.string())], schema=_OUT)

    return run


def score_toxicity(docs: DataFrame, model: ToxicModel, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Probability and significant passages (first:last word, end exclusive) of every row; one pass, no shuffle.

    Null and empty texts have no evidence and get the calibrated base score. Repeated rows and null
    ids stay as they are; an empty table gives no rows. A text is read whole: its words are a list
    in the worker while it is scanned. No other column is read, whatever its name.
    """
    return batched(picked(docs, id=id_col, text=text_col).select(F.col("id").cast("long"), F.col("text").cast("string")), _scorer(model), "doc_id long, score double, passages string").withColumnRenamed("doc_id", id_col)


def op6_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Toxicity of all `documents`, learnt from four fifths of `labels`."""
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    fold = F.crc32(F.col("doc_id").cast("string").cast("binary")) % 5
    labels = table(spark, sf_dir, "labels").select("doc_id", "toxic").where(fold != 0)
    scored = score_toxicity(docs, fit_toxicity(docs, labels))
    return scored.select("doc_id", F.coalesce(fold == 0, F.lit(False)).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"), "passages")


SQL: dict[str, str] = {}
