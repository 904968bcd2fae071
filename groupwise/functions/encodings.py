"""Encodings of column values: runs, and one bitmap per value."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def rle(blocks: DataFrame) -> DataFrame:
    """block_no and the runs of its payload, as array<struct<value, n>>.

    A run starts where a slot differs from the one before; its length is the distance to the next start.
    """
    v = F.col("payload")
    starts = F.filter(
        F.sequence(F.lit(0), F.size(v) - 1), lambda i: (i == 0) | ~F.get(v, i).eqNullSafe(F.get(v, i - 1))
    )
    d = blocks.where(F.size(v) > 0).withColumn("_gw_starts", starts)
    runs = F.transform(
        "_gw_starts",
        lambda s, j: F.struct(
            F.get(v, s).alias("value"),
            (F.coalesce(F.get(F.col("_gw_starts"), j + 1), F.size(v)) - s).alias("n"),
        ),
    )
    return d.select("block_no", "start_pos", runs.alias("runs"))


def unrle(encoded: DataFrame) -> DataFrame:
    """Back to block_no, start_pos and payload."""
    values = F.flatten(F.transform("runs", lambda r: F.array_repeat(r["value"], r["n"])))
    return encoded.select("block_no", "start_pos", values.alias("payload"))


def bitvectors(df: DataFrame, value: str, pos: str = "pos") -> DataFrame:
    """value, bucket, bitmap: for each value one bitmap per 32,768 positions."""
    one_based = F.col(pos) + 1
    return df.groupBy(F.col(value).alias("value"), F.bitmap_bucket_number(one_based).alias("bucket")).agg(
        F.bitmap_construct_agg(F.bitmap_bit_position(one_based)).alias("bitmap")
    )


def bit_counts(vectors: DataFrame) -> DataFrame:
    """Rows of each value, from the bitmaps alone."""
    return vectors.groupBy("value").agg(F.sum(F.bitmap_count("bitmap")).alias("n"))
