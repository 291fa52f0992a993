"""Where choices are stored, and how a scan gets them."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass
from functools import partial, reduce
from typing import Protocol

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from disclosure.masks import quoted
from disclosure.model import Condition, PolicyError, ProtectedTable

Frame = DataFrame | Callable[[], DataFrame]


def _frame(x: Frame) -> DataFrame:
    return x() if callable(x) else x


class ChoiceStorage(Protocol):
    """Gives a scan one visibility column for each condition."""

    def attach(self, df: DataFrame, table: ProtectedTable, choices: list[Condition]) -> tuple[DataFrame, dict[Condition, Column]]: ...

    external: bool


@dataclass(frozen=True)
class InternalChoices:
    """Choices are columns of the row itself: 0/1, or 1 and null (E1, E2); conditions on other tables are joined."""

    null_coded: bool = False
    others: dict[str, Frame] | None = None
    external: bool = False

    def attach(self, df, table, choices):
        out: dict[Condition, Column] = {}
        for i, c in enumerate(choices):
            if c.table in (table.name, ""):
                if self.null_coded and c.op == "=" and c.value == 1 and c.polarity == "opt_in":
                    out[c] = quoted(c.column).isNotNull()
                else:
                    out[c] = c.to_column(lambda _, name: quoted(name))
            else:
                df, out[c] = _flag(df, table, c, _frame((self.others or {})[c.table]), f"__flag_{i}")
        return df, out


def _flag(df: DataFrame, table: ProtectedTable, c: Condition, other: DataFrame, flag: str) -> tuple[DataFrame, Column]:
    """Left join of the keys whose condition holds, each once, so that duplicate rows there multiply nothing (P-17)."""
    keys = c.choice_key or table.key
    passed = other.where(Condition(c.table, c.column, c.op, c.value).to_column(lambda _, name: quoted(name)))
    passed = passed.select(*[F.col(k).alias(f"{flag}_{n}") for n, k in enumerate(keys)]).distinct().withColumn(flag, F.lit(1))
    met = None
    for n, k in enumerate(keys):
        one = quoted(k) == F.col(f"{flag}_{n}")
        met = one if met is None else met & one
    joined = df.join(passed, met, "left").drop(*[f"{flag}_{n}" for n in range(len(keys))])
    seen = F.col(flag).isNotNull()
    return joined, ~seen if c.polarity == "opt_out" else seen


@dataclass(frozen=True)
class MultiExternal:
    """One table of keys for each choice, listing who opted in; `refusals` names choices that list who opted out."""

    keys: tuple[str, ...]
    frames: dict[str, Frame]
    refusals: frozenset[str] = frozenset()
    external: bool = True

    def attach(self, df, table, choices):
        out: dict[Condition, Column] = {}
        for i, c in enumerate(choices):
            if c.column not in self.frames:
                raise PolicyError(f"no choice table {c.column!r}")
            flag = f"__flag_{i}"
            listed = _frame(self.frames[c.column]).select(*[F.col(k).alias(f"{flag}_{n}") for n, k in enumerate(self.keys)]).distinct().withColumn(flag, F.lit(1))
            met = None
            for n, k in enumerate(self.keys):
                one = quoted(k) == F.col(f"{flag}_{n}")
                met = one if met is None else met & one
            df = df.join(listed, met, "left").drop(*[f"{flag}_{n}" for n in range(len(self.keys))])
            out[c] = F.col(flag).isNull() if c.column in self.refusals else F.col(flag).isNotNull()
        return df, out


@dataclass(frozen=True)
class SingleExternal:
    """One table (key, choice_id) for all choices; `ids` numbers them.

    Each used choice is selected from it by number (E5); `folded` makes one bitmap of the used
    choices of each key first, so that one join does for all (E6).
    """

    keys: tuple[str, ...]
    frame: Frame
    ids: dict[str, int]
    folded: bool = False
    external: bool = True

    def attach(self, df, table, choices):
        numbers = {c: self.ids[c.column] for c in choices}
        if not self.folded:
            frames = {c.column: (lambda i=i: _frame(self.frame).where(F.col("choice_id") == i)) for c, i in numbers.items()}
            return MultiExternal(self.keys, frames).attach(df, table, choices)
        used = sorted(set(numbers.values()))
        if len(used) > 62:
            raise PolicyError("a fold holds 62 choices")
        at = {n: i for i, n in enumerate(used)}
        place = F.coalesce(*[F.when(F.col("choice_id") == n, F.lit(1 << i).cast("long")) for n, i in at.items()])
        bits = _frame(self.frame).where(F.col("choice_id").isin(used)).groupBy(*[F.col(k).alias(f"__b_{k}") for k in self.keys]).agg(F.bit_or(place).alias("__bits"))
        met = None
        for k in self.keys:
            one = quoted(k) == F.col(f"__b_{k}")
            met = one if met is None else met & one
        df = df.join(bits, met, "left").drop(*[f"__b_{k}" for k in self.keys])
        return df, {c: F.col("__bits").bitwiseAND(F.lit(1 << at[n]).cast("long")) != 0 for c, n in numbers.items()}


@dataclass(frozen=True)
class SetChoices:
    """An array of choice numbers, in the row (E7) or in a table by key."""

    column: str
    ids: dict[str, int]
    frame: Frame | None = None
    keys: tuple[str, ...] = ()

    @property
    def external(self) -> bool:
        return self.frame is not None

    def attach(self, df, table, choices):
        if self.frame is not None:
            other = _frame(self.frame).select(*[F.col(k).alias(f"__s_{k}") for k in self.keys], F.col(self.column).alias("__set"))
            met = None
            for k in self.keys:
                one = quoted(k) == F.col(f"__s_{k}")
                met = one if met is None else met & one
            df = df.join(other, met, "left").drop(*[f"__s_{k}" for k in self.keys])
            held = F.col("__set")
        else:
            held = quoted(self.column)
        return df, {c: F.array_contains(held, self.ids[c.column]) for c in choices}


@dataclass(frozen=True)
class BitmapChoices:
    """Bits of a long, one for each choice."""

    column: str
    ids: dict[str, int]
    external: bool = False

    def attach(self, df, table, choices):
        return df, {c: F.getbit(quoted(self.column), F.lit(self.ids[c.column])) == 1 for c in choices}


def contains_all(held: Column, wanted: list[int]) -> Column:
    """Whether a set of choices has all wanted ones; an absent set has none."""
    return F.coalesce(F.size(F.array_except(F.array(*map(F.lit, wanted)), held)) == 0, F.lit(False)) if wanted else F.lit(True)


def derive_key_choice(df: DataFrame, choice_columns: list[str]) -> Column:
    """1 where any of the other choices is 1: a key then shows if any attribute does."""
    return F.greatest(*[F.coalesce(F.col(c), F.lit(0)) for c in choice_columns], F.lit(0)).cast("int")


def choice_view(df: DataFrame, table: ProtectedTable, key_choices: list[Condition], other_choices: list[Condition], storage: MultiExternal) -> tuple[DataFrame, dict[Condition, Column]]:
    """Data joined with the used choice tables: rows need every key choice, other choices come as flags.

    For plans of our own only: Spark may move a later predicate below the semi join, so user queries
    get flags and a barrier instead (P-19).
    """
    for c in key_choices:
        df = df.join(_frame(storage.frames[c.column]).select(*storage.keys), list(storage.keys), "left_semi")
    return storage.attach(df, table, other_choices)


# --- conversion of layouts


def to_null_coded(df: DataFrame, columns: list[str]) -> DataFrame:
    return df.withColumns({c: F.when(F.col(c) == 1, 1) for c in columns})


def to_multi_external(df: DataFrame, keys: tuple[str, ...], columns: list[str]) -> dict[str, DataFrame]:
    return {c: df.where(F.col(c) == 1).select(*keys) for c in columns}


def to_refusals(df: DataFrame, keys: tuple[str, ...], columns: list[str]) -> dict[str, DataFrame]:
    return {c: df.where(F.coalesce(F.col(c), F.lit(0)) != 1).select(*keys) for c in columns}


def to_single_external(df: DataFrame, keys: tuple[str, ...], columns: list[str], ids: dict[str, int]) -> DataFrame:
    """One pass: an array of the numbers chosen, exploded."""
    held = F.array_compact(F.array(*[F.when(F.col(c) == 1, F.lit(ids[c])) for c in columns]))
    return df.select(*keys, F.explode(held).alias("choice_id"))


def to_sets(df: DataFrame, columns: list[str], ids: dict[str, int], name: str = "choices") -> DataFrame:
    return df.withColumn(name, F.array_compact(F.array(*[F.when(F.col(c) == 1, F.lit(ids[c])) for c in columns]))).drop(*columns)


def to_bitmap(df: DataFrame, columns: list[str], ids: dict[str, int], name: str = "choice_bits") -> DataFrame:
    bits = F.lit(0).cast("long")
    for c in columns:
        bits = bits.bitwiseOR(F.when(F.col(c) == 1, F.lit(1 << ids[c]).cast("long")).otherwise(F.lit(0).cast("long")))
    return df.withColumn(name, bits).drop(*columns)


def sets_from_single(single: DataFrame, keys: tuple[str, ...], name: str = "choices") -> DataFrame:
    return single.groupBy(*keys).agg(F.array_sort(F.collect_set("choice_id")).alias(name))


def internal_from_single(single: DataFrame, keys: tuple[str, ...], ids: dict[str, int]) -> DataFrame:
    """Pivot back to one 0/1 column a choice, for keys with some choice."""
    return single.groupBy(*keys).agg(*[F.max(F.when(F.col("choice_id") == n, 1).otherwise(0)).alias(c) for c, n in ids.items()])


def single_from_multi(frames: dict[str, DataFrame], keys: tuple[str, ...], ids: dict[str, int]) -> DataFrame:
    """One table (key, choice_id) from a table of keys for each choice; a key listed twice counts once."""
    parts = [frame.select(*keys, F.lit(ids[c]).alias("choice_id")) for c, frame in frames.items()]
    return reduce(DataFrame.unionByName, parts).distinct()


def internal_from_multi(df: DataFrame, frames: dict[str, DataFrame], keys: tuple[str, ...], refused: bool = False) -> DataFrame:
    """The rows of `df` with one 0/1 column a choice: 1 where the choice's table lists the key (or, `refused`, does not).

    One join in all: the tables are folded into one row a key first.
    """
    listed = reduce(DataFrame.unionByName, [f.select(*keys, *[F.lit(int(c == own)).alias(c) for c in frames]) for own, f in frames.items()])
    folded = listed.groupBy(*keys).agg(*[F.max(c).alias(c) for c in frames])
    out = df.join(folded, list(keys), "left")
    held = lambda c: F.coalesce(F.col(c), F.lit(0))
    return out.withColumns({c: 1 - held(c) if refused else held(c) for c in frames})


def internal_from_sets(df: DataFrame, ids: dict[str, int], name: str = "choices") -> DataFrame:
    """One 0/1 column a choice from an array of numbers; a null array has none."""
    return df.withColumns({c: F.coalesce(F.array_contains(name, n), F.lit(False)).cast("int") for c, n in ids.items()}).drop(name)


def internal_from_bitmap(df: DataFrame, ids: dict[str, int], name: str = "choice_bits") -> DataFrame:
    """One 0/1 column a choice from the bits of a long; null bits are none."""
    return df.withColumns({c: F.coalesce(F.getbit(F.col(name), F.lit(n)), F.lit(0)).cast("int") for c, n in ids.items()}).drop(name)


def internal_from_null_coded(df: DataFrame, columns: list[str]) -> DataFrame:
    return df.withColumns({c: F.col(c).isNotNull().cast("int") for c in columns})


def single_from_sets(df: DataFrame, keys: tuple[str, ...], name: str = "choices") -> DataFrame:
    return df.select(*keys, F.explode(name).alias("choice_id"))


CONVERSIONS = {
    ("internal", "null_coded"): to_null_coded, ("internal", "multi"): to_multi_external, ("internal", "refusals"): to_refusals,
    ("internal", "single"): to_single_external, ("internal", "set"): to_sets, ("internal", "bitmap"): to_bitmap,
    ("single", "set"): sets_from_single, ("single", "internal"): internal_from_single, ("multi", "single"): single_from_multi, ("multi", "internal"): internal_from_multi,
    ("refusals", "internal"): partial(internal_from_multi, refused=True), ("set", "internal"): internal_from_sets, ("set", "single"): single_from_sets,
    ("bitmap", "internal"): internal_from_bitmap, ("null_coded", "internal"): internal_from_null_coded,
}


def convert(src: str, dst: str) -> Callable:
    """The function that turns one layout into another."""
    return CONVERSIONS[(src, dst)]


def write(df: DataFrame, path: str, layout: str, buckets: int | None = None, keys: tuple[str, ...] = (), table: str | None = None) -> None:
    """Store a choice table: the single table partitioned by choice, so that a choice is one folder; or bucketed by key for co-located joins."""
    if buckets and table:
        df.write.mode("overwrite").option("path", path).bucketBy(buckets, *keys).sortBy(*keys).saveAsTable(table)
    elif layout == "single":
        df.write.mode("overwrite").partitionBy("choice_id").parquet(path)
    else:
        df.write.mode("overwrite").parquet(path)
