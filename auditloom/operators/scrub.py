"""Domain-specific checks beside the learned ones: dictionaries, exact duplicates, references, functional dependencies."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Reference tables up to so many rows are broadcast; larger ones are joined by an exchange.
BROADCAST_ROWS = 500_000


def _side(df: DataFrame) -> DataFrame:
    return F.broadcast(df) if df.limit(BROADCAST_ROWS + 1).count() <= BROADCAST_ROWS else df


def dictionary_check(df: DataFrame, column: str, dictionary: DataFrame, word: str) -> DataFrame:
    """Rows whose non-null value isn't in the dictionary."""
    known = _side(dictionary.select(F.col(word).alias("__w")).distinct())
    return df.where(F.col(column).isNotNull()).join(known, F.col(column) == F.col("__w"), "left_anti")


def foreign_key_check(df: DataFrame, column: str, other: DataFrame, key: str) -> DataFrame:
    """Rows that refer to nothing."""
    return dictionary_check(df, column, other, key)


def exact_duplicates(df: DataFrame, columns: list[str]) -> DataFrame:
    """Rows (columns, n) of value combinations that occur twice or more."""
    return df.groupBy(*columns).agg(F.count("*").alias("n")).where("n > 1")


def functional_dependency(df: DataFrame, left: list[str], right: str) -> DataFrame:
    """Rows (left, values) where one combination of ``left`` has several values of ``right``."""
    return df.groupBy(*left).agg(F.countDistinct(right).alias("values")).where("values > 1")
