"""Column files as block tables: one data set per column, one row per block of values."""

from __future__ import annotations

import bz2
import json
import zlib
from collections.abc import Iterator
from functools import reduce

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..session import Files
from .joins import REPLICATE_BYTES

BLOCK_ROWS = 65_536
#: Index columns of a block; reading them leaves the payload alone.
INDEX = ("block_no", "start_pos", "n_values", "null_count", "first_value", "last_value", "min_value", "max_value", "distinct_values", "raw_bytes", "crc")


#: Bytes that a replicated position, or the number of a block, takes with its key.
POSITION_BYTES = 64
#: Bytes of a block's payload before it is compressed.
BLOCK_BYTES = 1 << 20


def rows_for(widths: dict[str, float], k: int = BLOCK_ROWS, max_bytes: int = BLOCK_BYTES) -> int:
    """Values in a block, so that the widest column's block keeps to its bytes."""
    return max(1, min(k, int(max_bytes / max([1.0, *widths.values()]))))


def write(df: DataFrame, path: str, k: int | None = None, columns: list[str] | None = None, pos: str = "pos", codec: str = "snappy") -> None:
    """Write each column of ``df`` as blocks of ``k`` values in the order of ``pos`` (0 .. rows - 1).

    Without ``k`` the mean widths decide: a block has ``BLOCK_ROWS`` values, or fewer of wide ones.
    All columns share the block bounds, so the columns of a row lie in blocks of equal number.
    Rows are placed by block once; each column's file is then cut from that one table.  Nulls are
    kept in their slot.  ``codec`` is the file compression.
    """
    from ..plans import stats

    columns = columns or [c for c in df.columns if c != pos]
    spark, files = df.sparkSession, Files(df.sparkSession)
    k = k or rows_for(stats.widths(df.select(*columns)))
    files.remove(path)
    # A struct with a null field survives collect_list, a bare null would not.
    slots = F.array_sort(F.collect_list(F.struct(F.col(pos).alias("p"), F.struct(*columns).alias("v"))))
    placed = df.groupBy((F.col(pos) / k).cast("bigint").alias("block_no")).agg(slots.alias("s"))
    placed.select("block_no", F.element_at("s", 1)["p"].alias("start_pos"), *[F.transform("s", _field(c)).alias(c) for c in columns]).write.parquet(f"{path}/_rows")
    rows = spark.read.parquet(f"{path}/_rows")
    count = rows.count()
    for c in columns:
        blocks = rows.select("block_no", "start_pos", F.col(c).alias("payload")).select(
            "block_no", "start_pos", F.size("payload").alias("n_values"),
            F.size(F.filter("payload", lambda v: v.isNull())).alias("null_count"),
            F.element_at("payload", 1).alias("first_value"), F.element_at("payload", -1).alias("last_value"),
            F.array_min("payload").alias("min_value"), F.array_max("payload").alias("max_value"),
            F.size(F.array_distinct("payload")).alias("distinct_values"), _raw_bytes(df.schema[c].dataType).alias("raw_bytes"), "payload",
        ).withColumn("crc", _crc())
        blocks.sortWithinPartitions("block_no").write.option("compression", codec).parquet(f"{path}/{c}")
    files.remove(f"{path}/_rows")
    files.write(f"{path}/_blocks.json", json.dumps({"k": k, "columns": columns, "blocks": count}))


def _field(name: str):
    return lambda slot: slot["v"][name]


def _raw_bytes(kind: T.DataType) -> Column:
    """Bytes of a payload before any encoding."""
    from ..plans.stats import FIXED

    if isinstance(kind, (T.StringType, T.BinaryType)):
        return F.aggregate("payload", F.lit(0).cast("long"), lambda a, v: a + F.coalesce(F.octet_length(v), F.lit(0)))
    return (F.size("payload") * FIXED.get(type(kind), 8)).cast("long")


def _crc() -> Column:
    return F.crc32(F.to_json(F.struct("payload")).cast("binary"))


def meta(spark: SparkSession, path: str) -> dict:
    return json.loads(Files(spark).read(f"{path}/_blocks.json"))


def capacity(spark: SparkSession, path: str) -> int:
    """Positions that the blocks have room for; a table written before blocks were counted is counted from its footers."""
    facts = meta(spark, path)
    blocks = facts["blocks"] if "blocks" in facts else spark.read.parquet(f"{path}/{facts['columns'][0]}").count()
    return blocks * facts["k"]


def column(spark: SparkSession, path: str, name: str, check: bool = False) -> DataFrame:
    """The blocks of a column; with ``check`` reading a payload that does not match its check sum fails."""
    df = spark.read.parquet(f"{path}/{name}")
    if not check:
        return df
    bad = F.raise_error(F.concat(F.lit(f"damaged block of {name}: "), F.col("block_no").cast("string")))
    return df.withColumn("payload", F.when(_crc() == F.col("crc"), F.col("payload")).otherwise(bad.cast(df.schema["payload"].dataType)))


def index(spark: SparkSession, path: str, name: str) -> DataFrame:
    """Where each block starts and how many values it has."""
    return column(spark, path, name).select("block_no", "start_pos", "n_values")


def value_index(spark: SparkSession, path: str, name: str) -> DataFrame:
    """First and last value of each block of a sorted column."""
    return column(spark, path, name).select("block_no", "start_pos", "first_value", "last_value")


def summary(spark: SparkSession, path: str) -> DataFrame:
    """Footer facts of every column, from the index of its blocks: blocks, values, nulls, least and largest value as
    text, raw and stored bytes, and the most different values that a block has."""
    files = Files(spark)
    parts = []
    for c in meta(spark, path)["columns"]:
        parts.append(
            column(spark, path, c).agg(
                F.count(F.lit(1)).alias("blocks"), F.coalesce(F.sum("n_values"), F.lit(0)).alias("n"),
                F.coalesce(F.sum("null_count"), F.lit(0)).alias("nulls"), F.min("min_value").cast("string").alias("least"),
                F.max("max_value").cast("string").alias("largest"), F.coalesce(F.sum("raw_bytes"), F.lit(0)).alias("raw_bytes"),
                F.max("distinct_values").alias("distinct_hint"),
            ).select(F.lit(c).alias("column_name"), "*", F.lit(files.size(f"{path}/{c}")).alias("stored_bytes"))
        )
    return reduce(DataFrame.unionByName, parts)


def estimates(spark: SparkSession, path: str, names: list[str]) -> tuple[dict[str, float], dict[str, tuple[float, ...]]]:
    """Mean widths of columns, and value quantiles of ordered ones, from the indexes of their blocks alone."""
    from ..plans.stats import QUANTILES, as_number

    widths, bounds = {}, {}
    steps = F.array(*[F.lit(i / QUANTILES) for i in range(QUANTILES + 1)])
    for c in names:
        blocks = column(spark, path, c)
        kind = blocks.schema["first_value"].dataType
        ordered = isinstance(kind, (T.NumericType, T.TimestampNTZType, T.TimestampType, T.DateType))
        ends = F.explode(F.array(as_number(F.col("min_value"), kind), as_number(F.col("max_value"), kind))) if ordered else F.explode(F.array(F.lit(0.0)))
        r = blocks.select("block_no", "n_values", "raw_bytes", ends.alias("x")).agg(
            (F.sum("raw_bytes") / F.sum("n_values")).alias("w"), F.percentile_approx("x", steps, F.lit(1000)).alias("q")
        ).first()
        widths[c] = float(r["w"] or 0.0)
        if ordered and r["q"]:
            bounds[c] = tuple(r["q"])
    return widths, bounds


def damaged(spark: SparkSession, path: str, name: str) -> DataFrame:
    """Blocks whose payload does not match its check sum."""
    return column(spark, path, name).where(_crc() != F.col("crc")).select("block_no")


def get(spark: SparkSession, path: str, name: str, n: int, check: bool = False) -> DataFrame:
    """The n-th value: the one block that holds it is read."""
    hit = column(spark, path, name, check).where(F.col("block_no") == n // meta(spark, path)["k"])
    hit = hit.where(F.col("start_pos") + F.col("n_values") > n)
    return hit.select(F.lit(n).cast("bigint").alias("pos"), F.get("payload", (F.lit(n) - F.col("start_pos")).cast("int")).alias("value"))


def fetch(rows: DataFrame, path: str, columns: list[str], pos: str = "pos", limit: int = REPLICATE_BYTES, check: bool = False) -> DataFrame:
    """Adds columns to rows that carry their position.

    Only block numbers and slots go to the blocks, never what the rows carry or what another column
    has brought.  If all positions of the table would be few they are replicated to the blocks, which stay
    where they are and of which only those that a row asks for are decoded.  Else the numbers of the blocks that
    are asked for are replicated, if they can only be few, and those blocks and the positions are shuffled by block
    number.  What Spark estimates behind a decoded block says nothing about its rows, so no join here is left to it.
    """
    spark = rows.sparkSession
    k = meta(spark, path)["k"]
    room = capacity(spark, path)
    at = F.col("_gw_pos")
    wanted = rows.select(F.col(pos).cast("bigint").alias("_gw_pos")).where((at >= 0) & (at < room)).distinct()
    wanted = wanted.withColumn("_gw_block", (F.col("_gw_pos") / k).cast("bigint")).withColumn("_gw_slot", (F.col("_gw_pos") % k).cast("int"))
    few = room * POSITION_BYTES <= limit
    numbers = wanted.select("_gw_block").distinct() if not few and room // k * POSITION_BYTES <= limit else None
    found = []
    for c in columns:
        blocks = column(spark, path, c, check).select(F.col("block_no").alias("_gw_no"), F.col("n_values").alias("_gw_n"), F.col("payload").alias("_gw_payload"))
        if numbers is not None:
            blocks = blocks.join(F.broadcast(numbers), F.col("_gw_no") == F.col("_gw_block"), "left_semi")
        asking = F.broadcast(wanted) if few else wanted.hint("merge")
        got = blocks.join(asking, F.col("_gw_no") == F.col("_gw_block")).where(F.col("_gw_slot") < F.col("_gw_n"))
        found.append(got.select("_gw_pos", F.get("_gw_payload", F.col("_gw_slot")).alias(c)))
    # The columns of a position come together in one shuffle, and go back to the rows in one join.
    values = found[0]
    if len(columns) > 1:
        every = reduce(lambda x, y: x.unionByName(y, allowMissingColumns=True), found)
        values = every.groupBy("_gw_pos").agg(*[F.first(c, ignorenulls=True).alias(c) for c in columns])
    return rows.drop(*columns).hint("merge").join(values, F.col(pos) == F.col("_gw_pos")).drop("_gw_pos")


def touched(rows: DataFrame, path: str, pos: str = "pos") -> DataFrame:
    """The blocks that a fetch of these rows decodes."""
    k = meta(rows.sparkSession, path)["k"]
    return rows.select((F.col(pos) / k).cast("bigint").alias("block_no")).where(F.col("block_no").isNotNull()).distinct()


def seek(spark: SparkSession, path: str, name: str, value) -> DataFrame:
    """Positions of a value in a sorted column; equal values may span blocks."""
    return seek_range(spark, path, name, value, value)


def seek_range(spark: SparkSession, path: str, name: str, low, high) -> DataFrame:
    """Positions with low <= value <= high in a sorted column: blocks by their bounds, then slots."""
    hit = column(spark, path, name).where((F.col("last_value") >= F.lit(low)) & (F.col("first_value") <= F.lit(high)))
    slots = hit.select("start_pos", F.posexplode("payload").alias("i", "v"))
    return slots.where((F.col("v") >= F.lit(low)) & (F.col("v") <= F.lit(high))).select((F.col("start_pos") + F.col("i")).alias("pos"), F.col("v").alias("value"))


def decode(spark: SparkSession, path: str, columns: list[str] | None = None, span: tuple[int, int] | None = None, check: bool = False, limit: int = REPLICATE_BYTES) -> DataFrame:
    """Rebuild tuples: columns are aligned block by block; with a span of positions, of its blocks only.

    Spark's estimate of a payload is far too small, since it takes files for rows and an array for one value.  So
    only columns of fixed widths whose bytes are known to be few may be replicated; others are merged.
    """
    from ..plans.stats import FIXED

    facts = meta(spark, path)
    columns = columns or facts["columns"]
    if len(columns) > 1:
        kinds = [column(spark, path, c).schema["payload"].dataType.elementType for c in columns]
        few = all(type(t) in FIXED for t in kinds) and capacity(spark, path) * sum(FIXED[type(t)] for t in kinds) <= limit

    def read(c: str) -> DataFrame:
        blocks = column(spark, path, c, check)
        return blocks.where(F.col("block_no").between(span[0] // facts["k"], (span[1] - 1) // facts["k"])) if span else blocks

    out = read(columns[0]).select("block_no", "start_pos", F.col("payload").alias(columns[0]))
    for c in columns[1:]:
        out = (out if few else out.hint("merge")).join(read(c).select("block_no", F.col("payload").alias(c)), "block_no")
    rows = out.select("start_pos", F.posexplode(F.arrays_zip(*columns)).alias("i", "r"))
    return rows.select((F.col("start_pos") + F.col("i")).alias("pos"), *[F.col("r")[c].alias(c) for c in columns])


def spans(spark: SparkSession, path: str, name: str, target_rows: int) -> list[tuple[int, int]]:
    """Position ranges of about ``target_rows`` values, on block bounds: one task's share each.

    Blocks are equally long, so the number of values says where they start; no index is read row by row.
    """
    k = meta(spark, path)["k"]
    total = index(spark, path, name).agg(F.max(F.col("start_pos") + F.col("n_values"))).first()[0] or 0
    step = max(1, target_rows // k) * k
    return [(at, min(total, at + step)) for at in range(0, total, step)]


def read_span(spark: SparkSession, path: str, columns: list[str], span: tuple[int, int]) -> DataFrame:
    """The tuples of a span; the scan reads the row groups of its blocks only."""
    return decode(spark, path, columns, span).where((F.col("pos") >= span[0]) & (F.col("pos") < span[1]))


# ---- compressed payloads -----------------------------------------------------------------------

CODECS = {
    "none": (lambda b: b, lambda b, n: b),
    "gzip": (lambda b: zlib.compress(b, 6), lambda b, n: zlib.decompress(b)),
    "bzip2": (bz2.compress, lambda b, n: bz2.decompress(b)),
    "lz4": (lambda b: pa.compress(b, "lz4_raw", asbytes=True), lambda b, n: pa.decompress(b, n, "lz4_raw", asbytes=True)),
    "zstd": (lambda b: pa.compress(b, "zstd", asbytes=True), lambda b, n: pa.decompress(b, n, "zstd", asbytes=True)),
}


def pack(df: DataFrame, name: str, codec: str = "zstd", k: int = BLOCK_ROWS, max_bytes: int = 1 << 20) -> DataFrame:
    """A column, in the order of its partitions, as compressed blocks.

    A block closes at ``k`` values or when its estimate reaches ``max_bytes``, so blocks of
    wide values are shorter and a value is found by the start of its block, not by division.
    """
    squeeze = CODECS[codec][0]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.Array] = []
        count = size = start = number = 0

        def close() -> pa.RecordBatch:
            nonlocal held, count, size, start, number
            table = pa.Table.from_arrays([pa.chunked_array(held)], [name]).combine_chunks()
            sink = pa.BufferOutputStream()
            with pa.ipc.new_stream(sink, table.schema) as w:
                w.write_table(table)
            raw = sink.getvalue().to_pybytes()
            out = pa.RecordBatch.from_pydict(
                {"block_no": [number], "start_pos": [start], "n_values": [count], "raw_bytes": [len(raw)], "payload": [squeeze(raw)]},
                schema=pa.schema([("block_no", pa.int64()), ("start_pos", pa.int64()), ("n_values", pa.int64()), ("raw_bytes", pa.int64()), ("payload", pa.binary())]),
            )
            number, start, held, count, size = number + 1, start + count, [], 0, 0
            return out

        for b in batches:
            at, col = 0, b.column(0)
            width = max(1, col.nbytes // max(1, len(col)))
            while at < len(col):
                take = max(1, min(len(col) - at, k - count, (max_bytes - size) // width))
                held.append(col.slice(at, take))
                count, size, at = count + take, size + take * width, at + take
                if count >= k or size + width > max_bytes:
                    yield close()
        if held:
            yield close()

    packed = df.select(name).mapInArrow(run, "block_no long, start_pos long, n_values long, raw_bytes long, payload binary")
    return packed.withColumn("part", F.spark_partition_id())


def unpack(blocks: DataFrame, name: str, kind: str, codec: str = "zstd") -> DataFrame:
    """Values of packed blocks with part and position."""
    expand = CODECS[codec][1]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            cols = {n: b.column(i).to_pylist() for i, n in enumerate(b.schema.names)}
            for part, start, n, raw, payload in zip(cols["part"], cols["start_pos"], cols["n_values"], cols["raw_bytes"], cols["payload"]):
                with pa.ipc.open_stream(expand(payload, raw)) as r:
                    values = r.read_all().column(0).combine_chunks()
                yield pa.RecordBatch.from_arrays(
                    [pa.array([part] * n, pa.int32()), pa.array(range(start, start + n), pa.int64()), values], names=["part", "pos", name]
                )

    return blocks.select("part", "start_pos", "n_values", "raw_bytes", "payload").mapInArrow(run, f"part int, pos long, {name} {kind}")
