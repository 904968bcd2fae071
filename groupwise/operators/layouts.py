"""Baselines: other layouts of a table, and plans that write between joins."""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..session import Files, scratch


def write_row(df: DataFrame, path: str, key: str, codec: str = "none") -> None:
    """Row-wise keyed file: the key, and all other columns packed as text."""
    rest = [c for c in df.columns if c != key]
    packed = df.select(F.col(key).alias("key"), F.to_json(F.struct(*rest)).alias("value"))
    packed.write.mode("overwrite").option("compression", codec).json(path)


def read_row(spark: SparkSession, path: str, like: DataFrame, key: str) -> DataFrame:
    rest = [f for f in like.schema.fields if f.name != key]
    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in rest)
    raw = spark.read.schema(f"key {like.schema[key].dataType.simpleString()}, value string").json(path)
    return raw.select(F.col("key").alias(key), F.from_json("value", schema).alias("v")).select(key, "v.*").select(*like.columns)


def write_keyed_columns(df: DataFrame, path: str, key: str, codec: str = "snappy") -> None:
    """One file set per column, each repeating the key."""
    for c in df.columns:
        if c != key:
            df.select(F.col(key).alias("key"), F.col(c).alias("value")).sortWithinPartitions("key").write.mode("overwrite").option(
                "compression", codec
            ).parquet(f"{path}/{c}")


def read_keyed_columns(spark: SparkSession, path: str, key: str, columns: list[str]) -> DataFrame:
    parts = [spark.read.parquet(f"{path}/{c}").select(F.col("key").alias(key), F.col("value").alias(c)) for c in columns]
    return reduce(lambda a, b: a.hint("merge").join(b, key), parts)


def write_cells(df: DataFrame, path: str, key: str, codec: str = "snappy") -> None:
    """Cell-wise keyed file: a row for each key and column, values as text."""
    rest = [c for c in df.columns if c != key]
    cells = df.select(F.col(key).alias("key"), *[F.col(c).cast("string") for c in rest]).unpivot("key", rest, "column", "value")
    cells.write.mode("overwrite").option("compression", codec).parquet(path)


def read_cells(spark: SparkSession, path: str, like: DataFrame, key: str, columns: list[str]) -> DataFrame:
    """Rows again: cells of one key are gathered by one shuffle, wanted columns only."""
    cells = spark.read.parquet(path).where(F.col("column").isin(columns))
    rows = cells.groupBy("key").agg(*[F.max(F.when(F.col("column") == c, F.col("value"))).alias(c) for c in columns])
    return rows.select(
        F.col("key").cast(like.schema[key].dataType).alias(key), *[F.col(c).cast(like.schema[c].dataType).alias(c) for c in columns]
    )


def write_rowgroup(df: DataFrame, path: str, codec: str = "snappy", kind: str = "parquet") -> None:
    """Row-group columnar file: all columns of some rows together."""
    df.write.mode("overwrite").option("compression", codec).format(kind).save(path)


def sequential(spark: SparkSession, first: DataFrame, steps: list[Callable[[DataFrame], DataFrame]]) -> DataFrame:
    """One job per step: each result is written to the shared folder and read again by the next, and goes when the
    session does."""
    folder = scratch(spark, "jobs")
    out = first
    for i, step in enumerate(steps):
        out = step(out)
        if i < len(steps) - 1:
            out.write.parquet(f"{folder}/{i}")
            out = spark.read.parquet(f"{folder}/{i}")
    return out


def stored_bytes(spark: SparkSession, path: str) -> int:
    return Files(spark).size(path)
