"""Helper functions for SQL over protected tables (§2.L)."""

from __future__ import annotations

from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F


def register(spark: SparkSession) -> None:
    """`choice_contains(set, i)` and `masked(value, visible)` as SQL functions of the session, without Python at run time."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION choice_contains(held ARRAY<INT>, i INT) RETURNS BOOLEAN RETURN coalesce(array_contains(held, i), false)")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION masked(value STRING, visible BOOLEAN) RETURNS STRING RETURN CASE WHEN visible THEN value END")


def visible_share(column: str) -> Column:
    """Share of rows in which a masked column shows."""
    return F.avg(F.when(F.col(column).isNotNull(), 1.0).otherwise(0.0))


def norm(vector: str) -> Column:
    """Euclidean norm of an array column; null where the vector is hidden."""
    return F.sqrt(F.aggregate(F.col(vector), F.lit(0.0), lambda a, x: a + x.cast("double") * x))
