"""Secret scans: fixed patterns plus sliding-window entropy over candidate strings."""

from __future__ import annotations

import hashlib
import math
import re
from collections.abc import Iterator
from functools import lru_cache

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from disclosure.llm.common import batched, picked, table

#: Base kinds, patterns and least lengths.
KINDS = ("assign", "access", "hex", "entropy")
ASSIGN = re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.IGNORECASE | re.ASCII)
ACCESS = re.compile(r"AKIA[A-Z0-9]+")
HEX = re.compile(r"[0-9a-f]{24,}")  # the maximal runs that are long enough
ASSIGN_LEAST, ACCESS_LEAST = 6, 20

CANDIDATE = re.compile(r"[A-Za-z0-9+/_=-]{20,}")
WINDOW = 20
#: Bits a character that a window must exceed, for each character class.
HEX_BITS, MIXED_BITS, LETTER_BITS = 3.0, 3.7, 4.1
#: Candidates that are no secrets: identifiers in the 8-4-4-4-12 form, words with separators, one repeated letter.
ALLOWED = [
    re.compile(r"[0-9a-fA-F]{8}(-[0-9a-fA-F]{4}){3}-[0-9a-fA-F]{12}"),
    re.compile(r"[A-Za-z]?[a-z]*([-_/=+][A-Za-z]?[a-z]*)*"),
    re.compile(r"(.)\1*"),
    re.compile(r"[0-9_/=+-]*"),
]

_OUT = pa.schema([("doc_id", pa.int64()), ("n_assign", pa.int64()), ("n_access", pa.int64()), ("n_hex", pa.int64()), ("base_sha256", pa.string()), ("spans", pa.string()), ("n_entropy", pa.int64())])


@lru_cache(maxsize=None)
def _plogp(n: int, window: int) -> float:
    return n / window * math.log2(n / window) if n else 0.0


def bits_needed(candidate: str) -> float:
    """Least entropy for the narrowest character class that holds the candidate."""
    if re.fullmatch(r"[0-9a-fA-F]+", candidate):
        return HEX_BITS
    return MIXED_BITS if re.search("[0-9]", candidate) else LETTER_BITS


def entropy_spans(candidate: str, window: int = WINDOW) -> list[tuple[int, int]]:
    """Maximal runs of windows over the class's entropy; counts change by one character in, one out."""
    least, count, h = bits_needed(candidate), {}, 0.0
    out: list[tuple[int, int]] = []
    for i, c in enumerate(candidate):
        n = count.get(c, 0)
        h += _plogp(n, window) - _plogp(n + 1, window)
        count[c] = n + 1
        if i >= window:
            old = candidate[i - window]
            n = count[old]
            h += _plogp(n, window) - _plogp(n - 1, window)
            count[old] = n - 1
        if i >= window - 1 and h > least:
            start = i - window + 1
            if out and start <= out[-1][1]:
                out[-1] = (out[-1][0], i + 1)
            else:
                out.append((start, i + 1))
    return out


def scan(text: str) -> list[tuple[int, int, int]]:
    """(start, kind, end) of every span, sorted by start, then kind; code points, end exclusive."""
    found = []
    if ":" in text or "=" in text:
        found += [(m.start(), 0, m.end()) for m in ASSIGN.finditer(text) if len(m[2]) >= ASSIGN_LEAST]
    if "AKIA" in text:
        found += [(m.start(), 1, m.end()) for m in ACCESS.finditer(text) if m.end() - m.start() >= ACCESS_LEAST]
    for m in CANDIDATE.finditer(text):
        if not any(p.fullmatch(m[0]) for p in ALLOWED):
            found += [(m.start() + a, 3, m.start() + b) for a, b in entropy_spans(m[0])]
    found += [(m.start(), 2, m.end()) for m in HEX.finditer(text)]
    return sorted(found)


def _digest(doc, text: str | None) -> tuple:
    found = scan(text or "")
    said = [f"{KINDS[k]}:{a}:{b}" for a, k, b in found if k < 3]
    n = [sum(k == i for _, k, _ in found) for i in range(4)]
    return doc, n[0], n[1], n[2], hashlib.sha256(",".join(said).encode()).hexdigest(), ",".join(f"{KINDS[k]}:{a}:{b}" for a, k, b in found), n[3]


def _scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        rows = [_digest(d, t.as_py()) for d, t in zip(batch.column(0).to_pylist(), batch.column(1), strict=True)]
        yield pa.record_batch([pa.array(c, f.type) for c, f in zip(zip(*rows, strict=True), _OUT, strict=True)] if rows else [pa.array([], f.type) for f in _OUT], schema=_OUT)


def find_secrets(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Secret spans of every row, whole text; one pass, no shuffle.

    Base kinds are the three fixed patterns; `entropy` spans come from windows of candidate strings
    whose Shannon entropy passes the threshold of their character class, unless the candidate is on
    the allow-list; they may overlap base spans. Null or empty text has none. Repeated rows and null
    ids stay as they are; an empty table gives no rows; long texts are scanned whole, with memory
    for the text and its spans; no other column is read, whatever its name.
    """
    out = batched(picked(docs, id=id_col, text=text_col).select(F.col("id").cast("long"), F.col("text").cast("string")), _scan, "doc_id long, n_assign long, n_access long, n_hex long, base_sha256 string, spans string, n_entropy long")
    return out.withColumnRenamed("doc_id", id_col)


def op8_secrets(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Secret spans of all `documents`."""
    return find_secrets(table(spark, sf_dir, "documents"))


SQL: dict[str, str] = {}
