"""Column blocks as a data source: ``spark.read.format("columnblocks")``."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
import pyarrow.dataset as pads
from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition
from pyspark.sql.types import StructType


class BlockFile(InputPartition):
    def __init__(self, path: str) -> None:
        self.path = path


class BlockSource(DataSource):
    """Values of one column with their positions.

    Options: ``path`` of a column's folder, ``type`` of its values, and ``first`` and ``last``
    positions; files are listed and blocks outside the range are passed over by their index columns.
    Any file system that Arrow opens will do.
    """

    @classmethod
    def name(cls) -> str:
        return "columnblocks"

    def schema(self) -> str:
        return f"pos bigint, value {self.options.get('type', 'string')}"

    def reader(self, schema: StructType) -> DataSourceReader:
        return BlockReader(dict(self.options), schema)


class BlockReader(DataSourceReader):
    def __init__(self, options: dict[str, str], schema: StructType) -> None:
        self.path = options["path"]
        self.first, self.last = int(options.get("first", 0)), int(options.get("last", (1 << 62)))
        self.schema = schema

    def partitions(self) -> list[InputPartition]:
        return [BlockFile(f) for f in pads.dataset(self.path, format="parquet", exclude_invalid_files=True).files]

    def read(self, partition: BlockFile) -> Iterator[pa.RecordBatch]:
        data = pads.dataset(partition.path, format="parquet")
        start, n = pads.field("start_pos"), pads.field("n_values")
        wanted = data.scanner(columns=["start_pos", "payload"], filter=(start <= self.last) & (start + n > self.first))
        for batch in wanted.to_batches():
            for at, payload in zip(batch.column(0).to_pylist(), batch.column(1)):
                lo, hi = max(0, self.first - at), min(len(payload), self.last - at + 1)
                values = payload.values.slice(lo, hi - lo)
                yield pa.RecordBatch.from_arrays([pa.array(range(at + lo, at + hi), pa.int64()), values], names=["pos", "value"])


def register(spark: SparkSession) -> None:
    spark.dataSource.register(BlockSource)
