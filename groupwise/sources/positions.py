"""Dense row positions in a total order, without a single-task sort."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def with_position(df: DataFrame) -> DataFrame:
    """Rows of a file scan with the file and the place in it, which the reader knows without reading more."""
    return df.select("*", F.col("_metadata.file_name").alias("file"), F.col("_metadata.row_index").alias("row"))


def assign_positions(df: DataFrame, order: list[str], name: str, staging: str, partitions: int | None = None) -> DataFrame:
    """``df`` with a bigint column ``name`` from 0 to rows - 1 in the order of the columns.

    Rows are range-partitioned and sorted, and written with an id of partition and place; the range
    bounds are sampled, so what is numbered is what was written.  The driver sums up one count
    per partition and gives each its first position.
    """
    spark = df.sparkSession
    parts = partitions or int(spark.conf.get("spark.sql.shuffle.partitions"))
    ids = df.repartitionByRange(parts, *order).sortWithinPartitions(*order).withColumn("_gw_id", F.monotonically_increasing_id())
    ids.write.mode("overwrite").parquet(staging)
    staged = spark.read.parquet(staging)
    part = F.shiftright("_gw_id", 33)
    counts = staged.groupBy(part.alias("p")).agg(F.count(F.lit(1)).alias("n")).orderBy("p").collect()
    first, at = [], 0
    for r in counts:
        first.append((r["p"], at))
        at += r["n"]
    offsets = spark.createDataFrame(first or [(0, 0)], "p long, first long")
    place = F.col("_gw_id").bitwiseAND((1 << 33) - 1)
    return staged.withColumn("p", part).join(F.broadcast(offsets), "p").select(*df.columns, (F.col("first") + place).alias(name))
