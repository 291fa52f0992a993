"""Relational operators over protected tables that Spark lacks as such."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def asof_join(left: DataFrame, right: DataFrame, by: str, left_at: str, right_at: str, prefix: str = "r_", bucket: str | None = None) -> DataFrame:
    """Each left row with the latest right row of its group at or before it; left rows without one, or with a null group or time, get nulls.

    One union and one window by group, so work follows the rows, not the pairs. Left rows that can
    have no partner are kept out of the windows, since masks make null groups frequent. Where one group may
    hold most rows, `bucket` (a truncation unit such as "DAY") deals a group out by time: the last
    right row before each bucket is carried into it.
    """
    values = [c for c in right.columns if c != by]
    alone = F.col(by).isNull() | F.col(left_at).isNull()
    marked = left.where(~alone).select(by, F.col(left_at).alias("__at"), F.lit(1).alias("__left"), F.struct(*left.columns).alias("__l"), F.lit(None).cast(right.select(F.struct(*values).alias("r")).schema["r"].dataType).alias("__r"))
    offered = right.where(F.col(by).isNotNull() & F.col(right_at).isNotNull()).select(by, F.col(right_at).alias("__at"), F.lit(0).alias("__left"), F.lit(None).cast(marked.schema["__l"].dataType).alias("__l"), F.struct(*values).alias("__r"))
    keys = [by]
    both = marked.unionByName(offered)
    if bucket:
        cut = F.date_trunc(bucket, F.col("__at"))
        last = offered.groupBy(by, F.date_trunc(bucket, "__at").alias("__b")).agg(F.max_by("__r", "__at").alias("__r"))
        needed = both.select(by, cut.alias("__b")).distinct()
        earlier = Window.partitionBy(by).orderBy("__b").rowsBetween(Window.unboundedPreceding, -1)
        carried = needed.join(last, [by, "__b"], "left").select(by, "__b", F.last("__r", ignorenulls=True).over(earlier).alias("__r")).where("__r is not null and __b is not null")
        both = both.withColumn("__b", cut).unionByName(carried.select(by, F.col("__b").alias("__at"), F.lit(-1).alias("__left"), F.lit(None).cast(marked.schema["__l"].dataType).alias("__l"), "__r", "__b"))
        keys = [by, "__b"]
    before = Window.partitionBy(*keys).orderBy(F.col("__at").asc_nulls_first(), "__left").rowsBetween(Window.unboundedPreceding, 0)
    found = F.last("__r", ignorenulls=True).over(before)
    out = both.withColumn("__m", found).where("__left = 1")
    met = out.select(*[F.col(f"__l.{c}").alias(c) for c in left.columns], *[F.col(f"__m.{c}").alias(prefix + c) for c in values])
    return met.unionByName(left.where(alone), allowMissingColumns=True)


def _micros(column: str) -> Column:
    """Microseconds of a timestamp, with or without a zone."""
    return F.unix_micros(F.col(column).cast("timestamp"))


def interval_join(left: DataFrame, right: DataFrame, by: list[str], left_at: str, right_at: str, seconds: int) -> DataFrame:
    """Pairs of rows of one group at most `seconds` apart: an equi-join on time buckets, then the exact test."""
    cell = lambda c: F.floor(_micros(c) / (seconds * 1_000_000)).cast("long")
    near = left.withColumn("__b", F.explode(F.array(*[cell(left_at) + d for d in (-1, 0, 1)])))
    apart = F.abs(_micros(left_at) - _micros(right_at))
    return near.join(right.withColumn("__b", cell(right_at)), [*by, "__b"]).where(apart <= seconds * 1_000_000).drop("__b")


def range_join(left: DataFrame, right: DataFrame, at: str, low: str, high: str, width_days: int = 30) -> DataFrame:
    """Left rows whose time lies in the right rows' [low, high): right rows are listed in every bucket that they touch."""
    day = lambda c: F.floor(F.unix_date(F.to_date(c)) / width_days).cast("long")
    spread = right.where(F.col(low) < F.col(high)).withColumn("__b", F.explode(F.sequence(day(low), day(high))))
    return left.withColumn("__b", day(at)).join(spread, "__b").where((F.col(at) >= F.col(low)) & (F.col(at) < F.col(high))).drop("__b")


def salted_join(big: DataFrame, small: DataFrame, by: str, salts: int = 16, how: str = "inner") -> DataFrame:
    """Equi-join in which the big side's hot keys are dealt over `salts` tasks; the small side is repeated as often.

    The salt is a hash of the whole row, so a task that runs again deals its rows as before,
    whatever their order; rows that repeat in every column meet one salt.
    """
    if how not in ("inner", "left"):
        raise ValueError("only inner and left joins can be salted")
    spread = small.withColumn("__salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
    return big.withColumn("__salt", F.pmod(F.xxhash64(*big.columns), F.lit(salts)).cast("int")).join(spread, [by, "__salt"], how).drop("__salt")


def outer_join_null_split(left: DataFrame, right: DataFrame, by: str) -> DataFrame:
    """Left join that keeps null-key rows, which masks make frequent, out of the shuffle."""
    joined = left.where(F.col(by).isNotNull()).join(right, by, "left")
    rest = left.where(F.col(by).isNull())
    return joined.unionByName(rest, allowMissingColumns=True)


def top_per_group(df: DataFrame, group: str, order: list[Column], k: int) -> DataFrame:
    """First k rows of each group."""
    w = Window.partitionBy(group).orderBy(*order)
    return df.withColumn("__k", F.row_number().over(w)).where(F.col("__k") <= k).drop("__k")
