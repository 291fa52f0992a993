"""Language ID by mixture inference: expectation-maximisation over n-gram likelihoods of text segments."""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

from disclosure.llm.common import batched, numbered, picked, place, table

#: Bound of the labelled sample for each language, in rows.
SAMPLE_ROWS = 1500
BUCKET_BITS = 16
#: Trigrams of a segment; overlapping trigrams repeat evidence, so log-likelihoods count a third.
SEGMENT, TEMPER = 32, 1 / 3
#: Expectation-maximisation stops where no proportion of a batch moves by more than SETTLED, at latest after ROUNDS.
ROUNDS, SETTLED, SMALL = 100, 1e-3, 0.02
CHUNK = 1 << 20
UNKNOWN = "und"
_ASCII_LETTER = re.compile("[A-Za-z]")
#: Bytes as features: A-Z lower-cased, other ASCII but letters a space.
_FOLD = np.arange(256, dtype=np.uint8)
_FOLD[65:91] += 32
_FOLD[[b for b in range(128) if not (97 <= _FOLD[b] <= 122)]] = 32
_NEW = (pa.string(), pa.float64(), pa.string())


def has_letter(text: str) -> bool:
    """Whether a text has a letter of any script; digits, fractions and numerals are none."""
    return _ASCII_LETTER.search(text) is not None or any(map(str.isalpha, text))


def trigram_buckets(raw: np.ndarray) -> np.ndarray:
    """Bucket of the trigram that starts at each byte but the last two."""
    x = _FOLD[raw].astype(np.uint32)
    code = x[:-2] * np.uint32(2654435761) + x[1:-1] * np.uint32(40503 * 65537 + 2) + x[2:] * np.uint32(2246822519)
    return code >> np.uint32(32 - BUCKET_BITS)


def _counter(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    counts: dict[str, np.ndarray] = {}
    for batch in batches:
        for lang, text in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
            raw = np.frombuffer(text.as_buffer(), np.uint8)
            for at in range(0, len(raw) - 2, CHUNK):
                got = np.bincount(trigram_buckets(raw[at : at + CHUNK + 2]), minlength=1 << BUCKET_BITS)
                counts[lang] = counts[lang] + got if lang in counts else got
    for lang, got in counts.items():
        at = np.flatnonzero(got)
        yield pa.record_batch([pa.array([lang] * len(at)), pa.array(at, pa.int32()), pa.array(got[at], pa.int64())], names=["lang", "bucket", "n"])


class LanguageModel:
    """Smoothed trigram log-likelihoods, one row a language."""

    def __init__(self, names: list[str], counts: np.ndarray):
        self.names = names
        if names:
            shared = counts.sum(0) + 0.01
            prior = 200.0 * shared / shared.sum()
            self.table = (np.log(counts + prior) - np.log(counts.sum(1, keepdims=True) + 200.0)).astype(np.float32)
            self.table -= self.table.max(0)

    def segments(self, raw: np.ndarray) -> np.ndarray:
        """Log-likelihoods (segment, language) of one text; no array outgrows the chunk."""
        parts = []
        for at in range(0, max(len(raw) - 2, 0), CHUNK):
            buckets = trigram_buckets(raw[at : at + CHUNK + 2])
            cuts = np.arange(0, len(buckets), SEGMENT)
            parts.append(np.stack([np.add.reduceat(t[buckets], cuts) for t in self.table], 1))
        return np.concatenate(parts) if parts else np.zeros((0, len(self.names)), np.float32)

    def many(self, raw: np.ndarray, starts: np.ndarray, sizes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Segments of several short texts that stand one after another in `raw`, and how many each has."""
        buckets = trigram_buckets(raw)
        n = np.maximum(sizes - 2, 0)
        per = -(-n // SEGMENT)
        first = np.repeat(starts, per) + SEGMENT * (np.arange(per.sum()) - np.repeat(np.cumsum(per) - per, per))
        last = np.minimum(first + SEGMENT, np.repeat(starts + n, per))
        cuts = np.stack([first, last], 1).ravel()
        tail = np.append(buckets, 0)  # reduceat needs every cut inside
        return np.stack([np.add.reduceat(t[tail], cuts)[::2] for t in self.table], 1) if len(cuts) else np.zeros((0, len(self.names)), np.float32), per


def mixtures(ll: np.ndarray, per: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Language proportions of each text and the chosen set, from its segments' log-likelihoods.

    Proportions come from expectation-maximisation. Where a second language has more than a trace,
    nested sets of the leading languages are fitted anew and the set with the best likelihood, less
    half the logarithm of the number of segments for each language, is kept.
    """
    docs, langs = len(per), ll.shape[1]
    starts = np.cumsum(per) - per
    full = per > 0
    pi = np.full((docs, langs), 1.0 / langs)
    if not full.any():
        return pi, np.zeros((docs, langs), bool)
    ll = (ll - ll.max(1, keepdims=True)) * TEMPER
    like, of = np.exp(ll), np.repeat(np.arange(docs), per)

    def fit(like, of, starts, per, pi):
        """Proportions at which the likelihood no longer rises, and its logarithm; settled texts drop out."""
        pi = pi.copy()
        live = np.arange(len(per))
        some, at, begin, n = like, of, starts, per
        for _ in range(ROUNDS):
            r = some * pi[live][at]
            r /= np.maximum(r.sum(1, keepdims=True), 1e-300)
            new = np.add.reduceat(r, begin, axis=0) / n[:, None]
            moves = np.abs(new - pi[live]).max(1) > SETTLED
            pi[live] = new
            if not moves.any():
                break
            if moves.sum() * 2 < len(moves):
                some, live, n = some[moves[at]], live[moves], n[moves]
                at, begin = np.repeat(np.arange(len(live)), n), np.cumsum(n) - n
        return pi, np.add.reduceat(np.log(np.maximum((like * pi[of]).sum(1), 1e-300)), starts)

    kept = np.flatnonzero(full)
    dense = np.repeat(np.arange(len(kept)), per[kept])
    got, _ = fit(like, dense, starts[kept], per[kept], pi[kept])
    order = np.argsort(-got, axis=1, kind="stable")
    sets = np.zeros_like(got, bool)
    sets[np.arange(len(kept)), order[:, 0]] = True
    mixed = np.flatnonzero(np.take_along_axis(got, order[:, 1:2], 1)[:, 0] > SMALL) if langs > 1 else np.array([], int)
    if len(mixed):
        rows = np.flatnonzero(np.isin(of, kept[mixed]))
        n = per[kept[mixed]]
        begin, owner = np.cumsum(n) - n, np.repeat(np.arange(len(mixed)), n)
        best = np.full(len(mixed), -np.inf)
        pick = got[mixed].copy()
        for size in range(1, langs + 1):
            allowed = np.zeros((len(mixed), langs), bool)
            np.put_along_axis(allowed, order[mixed, :size], True, 1)
            start = np.where(allowed, np.maximum(got[mixed], 1e-6), 0)
            p, fitted = fit(like[rows], owner, begin, n, start / start.sum(1, keepdims=True))
            value = fitted - 0.5 * size * np.log(np.maximum(n, 2))
            better = value > best
            best[better], pick[better] = value[better], p[better]
            sets[mixed[better]] = allowed[better]
        got[mixed] = pick
    pi[kept] = got
    chosen = np.zeros((docs, langs), bool)
    chosen[kept] = sets
    return pi, chosen


def _predictor(model: LanguageModel):
    """Adds three columns to batches whose first column is the text."""

    def predict(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = batch.column(0)
            out: list = [(UNKNOWN, 0.0, "")] * len(texts)
            lls, pers, rows = [], [], []
            group: list[tuple[int, bytes]] = []

            def flush():
                if group:
                    sizes = np.array([len(b) for _, b in group])
                    ll, per = model.many(np.frombuffer(b"".join(b for _, b in group) + b"  ", np.uint8), np.cumsum(sizes) - sizes, sizes)
                    lls.append(ll)
                    pers.append(per)
                    rows.extend(i for i, _ in group)
                    group.clear()

            held = 0
            for i, text in enumerate(texts):
                if not model.names or not text.is_valid or not has_letter(s := text.as_py()):
                    continue
                raw = s.encode()
                raw = raw if len(raw) > 2 else raw + b"  "
                if len(raw) > CHUNK:
                    flush()
                    held = 0
                    ll = model.segments(np.frombuffer(raw, np.uint8))
                    lls.append(ll)
                    pers.append(np.array([len(ll)]))
                    rows.append(i)
                    continue
                group.append((i, raw))
                held += len(raw)
                if held > CHUNK:
                    flush()
                    held = 0
            flush()
            for ll, per, at in zip(lls, pers, np.split(np.array(rows, int), np.cumsum([len(p) for p in pers])[:-1]) if rows else [], strict=True):
                pi, chosen = mixtures(ll, per)
                top = pi.argmax(1)
                for j, i in enumerate(at):
                    out[i] = (model.names[top[j]], float(min(1.0, pi[j, top[j]])), ",".join(n for n, c in zip(model.names, chosen[j], strict=True) if c))
            new = [pa.array(c, t) for c, t in zip(zip(*out, strict=True), _NEW, strict=True)] if out else [pa.array([], t) for t in _NEW]
            yield pa.RecordBatch.from_arrays([*batch.columns[1:], *new], names=[*batch.schema.names[1:], "lang_pred", "score", "languages"])

    return predict


def fit_languages(labelled: DataFrame, lang_col: str = "lang", text_col: str = "text", id_col: str = "doc_id", rows: int = SAMPLE_ROWS) -> LanguageModel:
    """Trigram model from the whole texts of at most about `rows` labelled rows a language, drawn by a hash of the id.

    Rows without language or text teach nothing; repeated rows count as often as they stand; rows
    with null ids are drawn together. Texts of any length are counted whole, piece by piece. Where
    no row is left, the model has no language. Columns other than the three are not read.
    """
    known = picked(labelled, id=id_col, lang=lang_col, text=text_col).where("lang is not null and text is not null")
    sizes = {r["lang"]: r["n"] for r in known.groupBy("lang").agg(F.count("*").alias("n")).collect()}
    if not sizes:
        return LanguageModel([], np.zeros((0, 0)))
    share = F.coalesce(*[F.when(F.col("lang") == k, F.lit(min(1.0, rows / n))) for k, n in sizes.items()])
    drawn = known.where(F.pmod(F.xxhash64(F.lit(7), "id"), F.lit(1_000_000)) < share * 1_000_000).select("lang", F.col("text").cast("binary"))
    counted = batched(drawn, _counter, "lang string, bucket int, n long").groupBy("lang", "bucket").agg(F.sum("n").alias("n")).collect()
    names = sorted({r["lang"] for r in counted})
    counts = np.zeros((len(names), 1 << BUCKET_BITS))
    for r in counted:
        counts[names.index(r["lang"]), r["bucket"]] = r["n"]
    return LanguageModel(names, counts)


_ADDED = ("lang_pred", "score", "languages")


def with_language(docs: DataFrame, model: LanguageModel, text_col: str = "text") -> DataFrame:
    """`docs` with lang_pred, score and languages added: the likeliest language, its share of the text, the chosen set.

    Null text, or text without a letter, is `und` with score 0, and so is every text where the model
    knows no language. Columns of `docs` with one of the three names are replaced. Repeated rows are
    judged alike, long texts whole and piece by piece; an empty table stays empty. One pass, no shuffle.
    """
    kept = [i for i, c in enumerate(docs.columns) if c.lower() not in _ADDED]
    own = numbered(docs)
    text = F.col(f"c{place(docs, text_col)}").cast("string").alias("text")
    schema = StructType([*[own.schema[i] for i in kept], *StructType.fromDDL("lang_pred string, score double, languages string").fields])
    found = batched(own.select(text, *[f"c{i}" for i in kept]), _predictor(model), schema)
    return found.toDF(*[docs.columns[i] for i in kept], *_ADDED)


def identify(docs: DataFrame, model: LanguageModel, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, lang_pred, score, languages) of every row; repeated rows and null ids stay as they are.

    Null text, or text without a letter, is `und` with score 0; long texts are judged whole; an
    empty table gives no rows; columns other than the two are not read.
    """
    out = picked(docs, text=text_col, id=id_col).select(F.col("text").cast("string"), F.col("id").cast("long"))
    return batched(out, _predictor(model), "id long, lang_pred string, score double, languages string").withColumnRenamed("id", id_col)


def _lettered(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows whose first column, which is left out, has a letter."""
    for batch in batches:
        keep = pa.array([t.is_valid and has_letter(t.as_py()) for t in batch.column(0)], pa.bool_())
        yield pa.RecordBatch.from_arrays(batch.columns[1:], names=batch.schema.names[1:]).filter(keep)


def drop_unknown(docs: DataFrame, model: LanguageModel, text_col: str = "text") -> DataFrame:
    """`docs` without null text and text without a letter.

    These are the rows whose language is `und`; where the model could learn no language, all others
    stay too. Repeated rows stay or go together; an empty table stays empty; long texts are judged
    whole; all columns come out as they went in, whatever their names.
    """
    own = numbered(docs)
    text = f"c{place(docs, text_col)}"
    if not model.names:
        return batched(own.select(F.col(text).alias("text"), "*"), _lettered, own.schema).toDF(*docs.columns)
    found = with_language(own, model, text)
    return found.where(F.col("lang_pred") != UNKNOWN).select(*own.columns).toDF(*docs.columns)


def training_rows(docs: DataFrame, id_col: str = "doc_id") -> DataFrame:
    """Rows from which the query may learn."""
    return docs.where(F.coalesce(F.crc32(F.col(id_col).cast("string").cast("binary")) % 4 != 2, F.lit(False)))


def op10_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Predicted language of all `documents`; a quarter of them is held out."""
    docs = table(spark, sf_dir, "documents").select("doc_id", "text", "lang")
    found = identify(docs, fit_languages(training_rows(docs)))
    held = F.coalesce(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 4 == 2, F.lit(False))
    return found.select("doc_id", held.alias("held_out"), "lang_pred", "score", "languages")


SQL: dict[str, str] = {}
