"""Benchmark decontamination by spaced-seed hashing (built-in functions only)."""

from __future__ import annotations

from collections.abc import Iterable
from fractions import Fraction
from functools import lru_cache, reduce
from itertools import combinations
from math import ceil, comb

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from disclosure.llm.common import materialise, numbered, picked, place, row_key, table, without_rows

#: Words compared around a hit, and the share of them that must agree.
WINDOW, SIMILARITY = 20, 0.8
#: Most words of a seed that count, and most words that a mask spans.
WEIGHT, SPAN = 5, 9
#: Sets of substitutions up to which masks are searched for; windows with more of them get unbroken masks.
SEARCHED = 20_000
#: Seeds, words of test texts, or ids of rows with hits, up to this many are broadcast (8 to 16 bytes each); else they are shuffled.
BROADCAST_SEEDS = 2_000_000

Mask = tuple[int, ...]


def least_agreeing(words: int, similarity: float) -> int:
    """Words of a passage that must agree; the share is taken as the decimal number it is written as."""
    return ceil(Fraction(str(similarity)) * words)


@lru_cache(maxsize=None)
def _patterns(words: int, wrong: int) -> np.ndarray:
    """All sets of `wrong` substituted places in so many words, as bits."""
    return np.array([sum(1 << i for i in places) for places in combinations(range(words), wrong)], np.int64)


def _missed(mask: Mask, words: int, patterns: np.ndarray) -> np.ndarray:
    """Which sets of places touch the mask wherever it is laid; all do where it does not fit."""
    out = np.ones(len(patterns), bool)
    for at in range(words - mask[-1]):
        out &= patterns & sum(1 << (at + o) for o in mask) != 0
    return out


def _cover(left: dict[Mask, np.ndarray]) -> tuple[Mask, ...]:
    """Few masks that leave no set of places missed: one, two, or the most telling first; none if that cannot be."""
    if not left:
        return ()
    by_use = sorted(left, key=lambda m: int(left[m].sum()))
    if not left[by_use[0]].any():
        return (by_use[0],)
    for a, b in combinations(by_use, 2):
        if not (left[a] & left[b]).any():
            return a, b
    chosen, open_ = [], np.ones_like(left[by_use[0]])
    while open_.any():
        best = min(left, key=lambda m: int((open_ & left[m]).sum()))
        if not (open_ & ~left[best]).any():
            return ()
        chosen.append(best)
        open_ = open_ & left[best]
    return tuple(chosen)


@lru_cache(maxsize=None)
def _candidates(weight: int) -> tuple[Mask, ...]:
    """Masks of so many words, unbroken ones last."""
    return tuple(sorted([(0, *rest) for rest in combinations(range(1, SPAN), weight - 1)], key=lambda m: m[-1] < weight))


def _cover_lengths(lengths: list[tuple[int, int]], masks: Iterable[Mask]) -> tuple[Mask, ...]:
    """Few of the masks that serve every (words, wrong) at once."""
    return _cover({m: np.concatenate([_missed(m, n, _patterns(n, k)) for n, k in lengths]) for m in masks})


@lru_cache(maxsize=None)
def _heaviest(words: int, wrong: int) -> int:
    """Most words of a mask of which two, or four in short texts, find every set of substitutions; 0 if none is searched."""
    if comb(words, wrong) <= SEARCHED:
        for weight in range(min(WEIGHT, words - wrong), 0, -1):
            if 0 < len(_cover_lengths([(words, wrong)], _candidates(weight))) <= (4 if words <= SPAN else 2):
                return weight
    return 0


def mask_plan(lengths: Iterable[int], window: int = WINDOW, similarity: float = SIMILARITY) -> dict[int, tuple[Mask, ...]]:
    """Masks for each number of words of a test text, texts over `window` words counting as `window`.

    Some mask hits wherever so many words are substituted that `similarity` just holds; that is
    checked over all sets of places. Lengths that allow equally heavy masks share theirs. Where the
    sets are too many to check, an unbroken mask of words // (wrong + 1), which always hits, serves.
    """
    wrong = {n: n - least_agreeing(n, similarity) for n in {min(n, window) for n in lengths if n > 0}}
    out: dict[int, tuple[Mask, ...]] = {}
    by_weight: dict[int, list[tuple[int, int]]] = {}
    for n, k in wrong.items():
        by_weight.setdefault(_heaviest(n, k), []).append((n, k))
    for n, _ in by_weight.pop(0, []):
        out[n] = (tuple(range(min(WEIGHT, max(1, n // (wrong[n] + 1))))),)
    for weight, some in sorted(by_weight.items(), reverse=True):
        chosen = _cover_lengths(sorted(some, reverse=True), _candidates(weight))
        for n, k in some:
            out[n] = _cover({m: _missed(m, n, _patterns(n, k)) for m in chosen if m[-1] < n})
    return out


def word_hashes(text) -> F.Column:
    """Hashes of the lower-cased words of a text: runs of letters and digits."""
    words = F.filter(F.split(F.lower(text), r"[^\p{L}\p{N}]+"), lambda w: w != "")
    return F.transform(F.coalesce(words, F.array().cast("array<string>")), lambda w: F.xxhash64(w))


def _seeds(words: str, number: int, mask: Mask):
    """Hash of the masked words at every position of an array of word hashes."""
    last = F.size(words) - (mask[-1] + 1)
    at = lambda i: F.xxhash64(F.lit(number), *[F.get(words, i + o) for o in mask])
    return F.when(last >= 0, F.transform(F.sequence(F.lit(0), last), at)).otherwise(F.array().cast("array<bigint>"))


def _small(df: DataFrame, bound: int) -> DataFrame:
    """`df` with a broadcast hint where it has at most `bound` rows."""
    return F.broadcast(df) if df.limit(bound + 1).count() <= bound else df


def _hits(words: DataFrame, seeds: DataFrame, masks: list[Mask]) -> DataFrame:
    each = None
    for number, mask in enumerate(masks):
        some = words.select("id", F.posexplode(_seeds("words", number, mask)).alias("pos", "seed"))
        each = some if each is None else each.unionByName(some)
    return each.join(seeds, "seed")


def find_leaks(docs: DataFrame, tests: DataFrame, id_col: str = "doc_id", text_col: str = "text", test_id: str = "item_id", test_text: str = "text", window: int = WINDOW, similarity: float = SIMILARITY) -> DataFrame:
    """(row id, test id) of every row that repeats a passage of a test text, with the words that agree.

    A passage is `window` words (the whole test text if it has fewer); it counts as repeated where
    `similarity` of them agree at their places. Hashes of the words under each mask meet the hashes
    of the test texts; for each hit the two texts are laid side by side at that shift and every
    window is counted. The masks follow from the lengths of the test texts, `window` and
    `similarity`, so that no passage is missed, down to test texts of one word. Null texts, and
    texts without words, have no hits; rows with the same id give one result; null ids are kept; an
    empty table on either side gives an empty result; other columns are not read, whatever their
    names. Long texts are searched whole; their word hashes (8 bytes each) are held by one task.
    """
    if window < 1 or not 0 < similarity <= 1:
        raise ValueError("a window has a word at least, and the share that must agree lies in (0, 1]")
    items = picked(tests, item=test_id, text=test_text).select("item", word_hashes(F.col("text")).alias("iw")).where(F.size("iw") > 0)
    length = F.least(F.size("iw"), F.lit(window))
    lengths = [r["n"] for r in items.select(length.alias("n")).distinct().collect()]  # at most `window` rows
    plan = mask_plan(lengths, window, similarity)
    masks = sorted({m for own in plan.values() for m in own})
    words = picked(docs, id=id_col, text=text_col).select("id", word_hashes(F.col("text")).alias("words"))
    parts = [
        items.where(length.isin([n for n, own in plan.items() if m in own])).select("item", F.posexplode(_seeds("iw", number, m)).alias("ipos", "seed"))
        for number, m in enumerate(masks)
    ]
    none = items.select("item", F.lit(0).alias("ipos"), F.lit(0).cast("long").alias("seed")).limit(0)
    seeds = materialise(reduce(DataFrame.unionByName, parts, none), "seeds")
    if not masks:
        masks = [(0,)]
    shifts = _hits(words, _small(seeds, BROADCAST_SEEDS), masks).groupBy("id", "item", (F.col("pos") - F.col("ipos")).alias("shift")).agg(F.count("*").alias("n_hits"))
    shifts = materialise(shifts, "shifts")

    hit_ids = _small(shifts.select(F.col("id").alias("hit")).distinct(), BROADCAST_SEEDS)
    held = words.join(hit_ids, F.col("id").eqNullSafe(F.col("hit")), "left_semi").withColumnRenamed("id", "wid")
    own = items.select(F.col("item").alias("i"), "iw")
    if (own.agg(F.sum(F.size("iw"))).first()[0] or 0) <= BROADCAST_SEEDS:
        own = F.broadcast(own)
    beside = shifts.join(held, F.col("id").eqNullSafe(F.col("wid"))).join(own, F.col("item").eqNullSafe(F.col("i")))
    n = F.size("iw")
    agree = F.transform("iw", lambda w, i: F.when((F.col("shift") + i >= 0) & F.get("words", (F.col("shift") + i).cast("int")).eqNullSafe(w), 1).otherwise(0))
    width = F.least(F.lit(window), n)
    best = F.array_max(F.transform(F.sequence(F.lit(1), n - width + 1), lambda i: F.aggregate(F.slice("agree", i, width), F.lit(0), lambda a, b: a + b)))
    scored = beside.withColumn("agree", agree).select("id", "item", "shift", "n_hits", width.alias("width"), best.alias("matched"))
    share = Fraction(str(similarity))
    return (
        scored.where(F.col("matched") * F.lit(share.denominator) >= F.col("width") * F.lit(share.numerator))
        .groupBy("id", "item")
        .agg(F.max(F.struct("matched", "width", (-F.col("shift")).alias("back"))).alias("top"), F.sum("n_hits").alias("n_hits"))
        .select(F.col("id").alias(id_col), F.col("item").alias(test_id), F.col("top.matched").alias("matched_words"), F.col("top.width").alias("window_words"), (-F.col("top.back")).alias("shift"), "n_hits")
    )


def drop_leaks(docs: DataFrame, tests: DataFrame, id_col: str = "doc_id", text_col: str = "text", **settings) -> DataFrame:
    """`docs` without the rows that repeat a passage of a test text, as find_leaks tells it.

    Rows with null text stay; rows that agree in id and text go or stay together; null ids are
    ordinary; an empty table on either side drops nothing; long texts are searched whole; all
    columns come out as they went in, whatever their names.
    """
    own = numbered(docs)
    text = F.col(f"c{place(docs, text_col)}")
    keyed = own.select(row_key(f"c{place(docs, id_col)}", f"c{place(docs, text_col)}").alias("key"), text.alias("text"))
    return without_rows(docs, find_leaks(keyed, tests, id_col="key", text_col="text", **settings).select("key"), id_col, text_col)


def op7_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every (document, benchmark item) pair where a passage of the item stands in the document."""
    return find_leaks(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark")).drop("n_hits")


SQL = {
    # without seeds: every pair of places where a document and an item have the same word
    "op7_decontaminate": r"""
WITH said AS (SELECT doc_id, regexp_extract_all(lower(text), '[\p{L}\p{N}]+') AS w FROM documents),
asked AS (SELECT item_id, regexp_extract_all(lower(text), '[\p{L}\p{N}]+') AS w FROM benchmark),
items AS (SELECT item_id, w, len(w) AS n, least(20, len(w)) AS width FROM asked WHERE len(w) > 0),
own AS (SELECT item_id, n, width, unnest(w) AS word, generate_subscripts(w, 1) AS place FROM items),
placed AS (SELECT doc_id, unnest(w) AS word, generate_subscripts(w, 1) AS place FROM said),
met AS (SELECT p.doc_id, o.item_id, o.n, o.width, p.place - o.place AS shift, o.place - 1 AS i FROM placed p JOIN own o ON p.word = o.word),
likely AS (SELECT doc_id, item_id, shift FROM met GROUP BY doc_id, item_id, shift, width HAVING count(*) * 5 >= width * 4),
inside AS (SELECT m.doc_id, m.item_id, m.n, m.width, m.shift, unnest(generate_series(greatest(0, m.i - m.width + 1), least(m.i, m.n - m.width))) AS start
           FROM met m JOIN likely l ON m.doc_id = l.doc_id AND m.item_id = l.item_id AND m.shift = l.shift),
counted AS (SELECT doc_id, item_id, width, shift, start, count(*) AS matched FROM inside GROUP BY ALL),
ranked AS (SELECT *, row_number() OVER (PARTITION BY doc_id, item_id ORDER BY matched DESC, shift) AS k FROM counted WHERE matched * 5 >= width * 4)
SELECT doc_id, item_id, CAST(matched AS INT) AS matched_words, CAST(width AS INT) AS window_words, CAST(shift AS INT) AS shift FROM ranked WHERE k = 1
""",
}
