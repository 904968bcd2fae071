"""Helpers shared by the training-data operators.

Conventions of every operator here:

* A row of the input is a document.  Rows that repeat a ``doc_id`` stay separate rows.
* Operators select the columns they use before they add any, so extra columns of the input
  cannot clash with internal ones; names that start with ``_gw_`` are reserved.
* A null text counts as the empty text.
* An empty table gives an empty result with the full schema.
"""

from __future__ import annotations

import atexit
import contextlib
import gc
import time
import uuid
from collections.abc import Iterator

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

#: Regular expression of the characters that separate words.
SPACE = r"[\x20\x09-\x0D]"
WORD = r"[^\x20\x09-\x0D]+"
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_folder(spark: SparkSession) -> str:
    """The folder for files that executors share: the cluster's checkpoint folder.

    Only where none is named and driver and executors are one process (tests), one of our own is set.
    """
    sc = spark.sparkContext
    if sc._jsc.sc().getCheckpointDir().isEmpty():
        named = sc.getConf().get("spark.checkpoint.dir")
        if not named and not sc.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        sc.setCheckpointDir(named or "/tmp/checkpoints")
    return sc._jsc.sc().getCheckpointDir().get()


_tables: set[str] = set()


def scratch(spark: SparkSession, kind: str) -> str:
    """A new folder in the shared one, removed when the driver's Python ends."""
    path = f"{shared_folder(spark)}/{kind}-{uuid.uuid4().hex}"
    if not _tables:
        atexit.register(_remove_all, spark)
    _tables.add(path)
    return path


def cut(df: DataFrame) -> DataFrame:
    """Write ``df`` as a table to the shared folder and go on from its files.

    They outlive the executors, end the lineage, and take less room than checkpointed rows.
    Tables that are left when the driver's Python ends are removed.
    """
    spark = df.sparkSession
    path = scratch(spark, "table")
    df.write.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._gw_path = path
    return out


def running(df: DataFrame, order: list[Column], sums: dict[str, Column]) -> DataFrame:
    """Adds, for each name, the sum of a value over all rows that come before in ``order`` (a total one).

    Rows are dealt into ranges of the order; each range is summed on its own, and one row a range
    carries the sums on.  No task sees more than a range.
    """
    spark = df.sparkSession
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    aside = {f"_gw_v_{n}": v for n, v in sums.items()}
    placed = cut(df.withColumns(aside).repartitionByRange(parts, *order).withColumn("_gw_part", F.spark_partition_id()))
    whole = placed.groupBy("_gw_part").agg(*[F.sum(f"_gw_v_{n}").alias(f"_gw_s_{n}") for n in sums])
    ranges = Window.orderBy("_gw_part").rowsBetween(Window.unboundedPreceding, -1)
    ahead = whole.select(F.col("_gw_part").alias("_gw_p"), *[F.sum(f"_gw_s_{n}").over(ranges).alias(f"_gw_a_{n}") for n in sums])
    within = Window.partitionBy("_gw_part").orderBy(*order).rowsBetween(Window.unboundedPreceding, -1)
    out = placed.withColumns({f"_gw_w_{n}": F.sum(f"_gw_v_{n}").over(within) for n in sums})
    out = out.join(F.broadcast(ahead), F.col("_gw_part") == F.col("_gw_p"))  # a row for each range
    zero = F.lit(0)
    return out.select(*df.columns, *[(F.coalesce(f"_gw_w_{n}", zero) + F.coalesce(f"_gw_a_{n}", zero)).alias(n) for n in sums])


def discard(df: DataFrame) -> None:
    """Remove the table behind a result of :func:`cut` that nothing reads any more."""
    _remove(df.sparkSession, df._gw_path)
    _tables.discard(df._gw_path)


def _remove(spark: SparkSession, path: str) -> None:
    p = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(p, True)


def _remove_all(spark: SparkSession) -> None:
    with contextlib.suppress(Exception):  # the session may have ended first
        for path in _tables:
            _remove(spark, path)


@contextlib.contextmanager
def small_batches(spark: SparkSession, rows: int = 1000, size: int = 2 << 20, read: int | None = None) -> Iterator[None]:
    """Arrow batches of fewer rows and bytes for what runs inside: rows that carry whole texts would fill
    a worker, and the buffers that an executor keeps for them.  With ``read`` files are read so many rows at a time."""
    wanted = {"spark.sql.execution.arrow.maxRecordsPerBatch": rows, "spark.sql.execution.arrow.maxBytesPerBatch": size}
    if read:
        wanted["spark.sql.parquet.columnarReaderBatchSize"] = read
    before = {name: spark.conf.get(name, None) for name in wanted}
    for name, value in wanted.items():
        spark.conf.set(name, str(value))
    try:
        yield
    finally:
        for name, value in before.items():
            spark.conf.unset(name) if value is None else spark.conf.set(name, value)


def release(spark: SparkSession) -> None:
    """Let go of shuffle files whose plans nothing names any more.

    Spark removes them when the driver collects its garbage, which a small driver rarely does.
    """
    for _ in range(2):  # names on the Python side go first, and reach the driver's JVM a little later
        gc.collect()
        time.sleep(0.3)
        spark.sparkContext._jvm.System.gc()


def ascii_lower(c: Column) -> Column:
    """A-Z lower-cased, every other character kept; pure ASCII takes the fast path."""
    return F.when(F.octet_length(c) == F.char_length(c), F.lower(c)).otherwise(
        F.translate(c, UPPER, LOWER)
    )


def text_or_empty(name: str = "text") -> Column:
    return F.coalesce(F.col(name), F.lit(""))


def hash128(c: Column) -> Column:
    """Two independent 64-bit hashes: no false match at any corpus size that exists."""
    return F.struct(F.xxhash64(c).alias("a"), F.xxhash64(F.lit("second"), c).alias("b"))


_FIRST = np.uint64(0x9E3779B97F4A7C15)  # odd, so it has an inverse modulo 2**64
_INVERSE = np.uint64(pow(int(_FIRST), -1, 1 << 64))


def powers(n: int, base: np.uint64 = _FIRST) -> np.ndarray:
    """base**0 .. base**n modulo 2**64."""
    out = np.empty(n + 1, np.uint64)
    out[0] = 1
    out[1:] = base
    np.multiply.accumulate(out, out=out)
    return out


def mix(h: np.ndarray) -> np.ndarray:
    """Finaliser that spreads every input bit over the 64-bit result."""
    h = (h ^ (h >> np.uint64(31))) * np.uint64(0xBF58476D1CE4E5B9)
    h ^= h >> np.uint64(29)
    h *= np.uint64(0x94D049BB133111EB)
    h ^= h >> np.uint64(32)
    return h


class RollingHash:
    """Hashes of all windows of an array, by prefix sums of value * base**position."""

    def __init__(self) -> None:
        self._pow = powers(1 << 12)
        self._inv = powers(1 << 12, _INVERSE)

    def prepare(self, n: int) -> None:
        if n >= len(self._pow):
            m = max(n, 2 * len(self._pow))
            self._pow, self._inv = powers(m), powers(m, _INVERSE)

    def prefix(self, values: np.ndarray) -> np.ndarray:
        n = len(values)
        self.prepare(n)
        out = np.zeros(n + 1, np.uint64)
        np.cumsum((values.astype(np.uint64) + np.uint64(1)) * self._pow[:n], out=out[1:])
        return out

    def ranges(self, prefix: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
        """Mixed hash of values[start:end] for each pair; equal content, equal hash."""
        return mix((prefix[ends] - prefix[starts]) * self._inv[starts] + (ends - starts).astype(np.uint64))

    def windows(self, values: np.ndarray, k: int) -> np.ndarray:
        return self.windows_of(self.prefix(values), k)

    def windows_of(self, p: np.ndarray, k: int) -> np.ndarray:
        n = len(p) - k
        if n <= 0:
            return np.empty(0, np.uint64)
        return mix((p[k:] - p[:n]) * self._inv[:n])


def runs_of(mask: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Starts and ends of the runs of true values."""
    edge = np.flatnonzero(np.diff(np.concatenate(([0], mask.view(np.int8), [0]))))
    return edge[::2], edge[1::2]


def sliding_min(values: np.ndarray, w: int) -> np.ndarray:
    """Minimum of every window of w values, by doubling."""
    out, span = values, 1
    while span < w:
        step = min(span, w - span)
        out = np.minimum(out[:-step], out[step:])
        span += step
    return out
