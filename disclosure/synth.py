"""Synthetic choices and the benchmark relation on the given tables (FIXTURES §2, §6)."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from disclosure.sources import given

#: Multipliers of the choice hash, its modulus, and the five percentages.
MULTIPLIERS = [1103515245, 1664525017, 1220703125, 1597334677, 747796405, 1442695041, 1181783497, 1812433253]
MODULUS = 2147483647
PERCENT = (1, 10, 50, 90, 100)


def multiplier(i: int) -> int:
    return MULTIPLIERS[i] if i < len(MULTIPLIERS) else MULTIPLIERS[0] + 15838 * i


def choice_sql(key: str, i: int, percent: int) -> str:
    """SQL test whether the donor of a key opted in; the same text runs in Spark and DuckDB."""
    return f"((({key} + 1) * {multiplier(i)}) % {MODULUS}) % 100 < {percent}"


def choice(key: str, i: int, percent: int) -> Column:
    """The choice as a stored 0/1 column."""
    return F.when(F.expr(choice_sql(key, i, percent)), 1).otherwise(0)


def choice_share(name: str) -> float:
    """Share of the donors that take a choice of the benchmark relation with eight choices."""
    i = int(name.removeprefix("choice_"))
    return {5: 10, 6: 10, 7: 50}.get(i, PERCENT[i % 5]) / 100


def wide_choices(df: DataFrame, key: str, n: int) -> DataFrame:
    """`n` choice columns choice_0.. of the five percentages in turn."""
    return df.withColumns({f"choice_{i}": choice(key, i, PERCENT[i % 5]) for i in range(n)})


def order_count(spark: SparkSession, sf_dir: str) -> int:
    return given(spark, sf_dir, "orders").count()  # from file footers


def bench_rel(spark: SparkSession, sf_dir: str, copies: int = 1, choices: int = 5) -> DataFrame:
    """Eight data columns and 0/1 choices, made from `orders`; `copies` multiplies the rows with shifted keys."""
    n0 = order_count(spark, sf_dir)
    n = n0 * copies
    step = 7919
    while math.gcd(step, n) != 1:
        step += 2
    base = given(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("unique2"))
    if copies > 1:
        base = base.select(F.explode(F.sequence(F.lit(0), F.lit(copies - 1))).alias("r"), "unique2").select((F.col("unique2") + F.col("r") * F.lit(n0)).cast("long").alias("unique2"))
    base = base.withColumn("unique1", (F.col("unique2") * step + 13) % n)
    small = {name: (F.col("unique1") % m).cast("int") for name, m in (("onepercent", 100), ("tenpercent", 10), ("twentypercent", 5), ("fiftypercent", 2))}
    text = {"stringu1": F.lpad(F.col("unique1").cast("string"), 32, "x"), "stringu2": F.lpad(F.col("unique2").cast("string"), 32, "y")}
    return wide_choices(base.withColumns(small | text), "unique2", choices)


#: Data columns of the benchmark relation, and its SQL over `orders`.
BENCH_COLUMNS = ("unique2", "unique1", "onepercent", "tenpercent", "twentypercent", "fiftypercent", "stringu1", "stringu2")
BENCH_SQL = """bench AS (
  SELECT unique2, unique1, CAST(unique1 % 100 AS INT) AS onepercent, CAST(unique1 % 10 AS INT) AS tenpercent,
         CAST(unique1 % 5 AS INT) AS twentypercent, CAST(unique1 % 2 AS INT) AS fiftypercent,
         lpad(CAST(unique1 AS VARCHAR), 32, 'x') AS stringu1, lpad(CAST(unique2 AS VARCHAR), 32, 'y') AS stringu2
  FROM (SELECT o_orderkey AS unique2, (o_orderkey * 7919 + 13) % (SELECT count(*) FROM orders) AS unique1 FROM orders))"""
