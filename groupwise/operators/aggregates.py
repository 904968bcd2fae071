"""Aggregations that avoid a shuffle, or that keep a frequent key from filling one task."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .groups import Store


def sorted_group_by(store: Store, table: str, key: str, aggregates: list[Column], columns: tuple[str, ...] = ()) -> DataFrame:
    """Group by the order of a vertical group: all rows of a key lie in one bucket, so none moves."""
    return store.ordered(table, key, columns).groupBy(key).agg(*aggregates)


def two_phase(df: DataFrame, keys: list[str], first: list[Column], last: list[Column], shares: int = 32) -> DataFrame:
    """Aggregate per key and share of its rows, then per key.

    For aggregates that keep many values of a group, which a partial aggregate does not shrink: a key with
    a third of all rows is spread over ``shares`` tasks before its results meet.
    """
    share = F.pmod(F.xxhash64(*df.columns), F.lit(shares)).alias("_gw_share")
    return df.groupBy(*keys, share).agg(*first).groupBy(*keys).agg(*last)


def distinct_counts(df: DataFrame, keys: list[str], value: str) -> DataFrame:
    """Different values and rows per key: pairs first, then a count of them, so no task holds a key's values."""
    pairs = df.groupBy(*keys, value).agg(F.count(F.lit(1)).alias("_gw_n"))
    return pairs.groupBy(*keys).agg(F.count(value).alias("values"), F.sum("_gw_n").alias("rows"))
