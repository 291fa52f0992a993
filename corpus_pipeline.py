"""Five stages over `documents`, each written as Parquet and read again by the next.

In every stage null ids are ordinary, repeated rows are judged alike, an empty table stays empty,
texts of any length are read whole, and all columns of the input come out as they went in, whatever
their names; only the last stage returns columns of its own.
"""

from __future__ import annotations

from fractions import Fraction

from pyspark.sql import DataFrame, SparkSession

from disclosure.llm import decontaminate, exact, language, pack, simhash
from disclosure.llm.common import materialise, table


def keep_known_languages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rows whose language can be told; the model learns from the rows' own `lang`.

    Null texts, and texts without a letter, go; where no row has a `lang`, all others stay.
    """
    return language.drop_unknown(docs, language.fit_languages(docs))


def keep_distinct(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One row of each group of equal texts: the largest id, nulls lowest; of rows alike in id and text, one."""
    return exact.drop_copies(docs)


def keep_distant(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One row of each component of texts that share 0.8 of their five-word shingles: the smallest id, nulls last.

    SimHash's positional byte index finds the candidates, whole shingle sets decide.
    """
    return simhash.drop_near_copies(docs, similarity=Fraction(4, 5))


def keep_uncontaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rows that repeat no passage of `benchmark`; rows with null text stay, and all do where it is empty."""
    return decontaminate.drop_leaks(docs, table(spark, sf_dir, "benchmark"))


def pack_sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of sequences of 2048 ids; a null or empty text is its end id alone."""
    return pack.harmonic_pack(docs)


STAGES = [
    ("language", keep_known_languages),
    ("exact_dedup", keep_distinct),
    ("simhash_dedup", keep_distant),
    ("decontaminate", keep_uncontaminated),
    ("pack", pack_sequences),
]
#: SQL cannot express the likelihoods and tokenizer; tests compare with a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over `documents`."""
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        docs = materialise(stage(spark, docs, sf_dir), name)
    return docs


def queries() -> dict:
    return {"pipeline": run}


def oracle_sql() -> dict[str, str]:
    return {"pipeline": ORACLE_SQL} if ORACLE_SQL else {}
