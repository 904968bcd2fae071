"""Python functions for what SQL lacks, in Arrow batches."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import functions as F
from pyspark.sql import types as T


@F.pandas_udf(T.DoubleType())
def discounted(price: pd.Series, discount: pd.Series) -> pd.Series:
    return (price * (1 - discount)).round(4)


@F.pandas_udf(T.DoubleType())
def weighted_mean(value: pd.Series, weight: pd.Series) -> float:
    """Grouped aggregate; rounded, so that the order of rows does not show."""
    total = float(weight.sum())
    return round(float((value * weight).sum()) / total, 4) if total else float("nan")


@F.arrow_udtf(returnType="pos long, value string")
class BlockRows:
    """The values of a table of blocks with their positions, a block as one Arrow batch."""

    def eval(self, blocks: pa.RecordBatch) -> Iterator[pa.Table]:
        for first, values in zip(blocks.column("start_pos").to_pylist(), blocks.column("payload")):
            n = len(values) if values.is_valid else 0
            if n:
                yield pa.table({"pos": pa.array(np.arange(first, first + n)), "value": values.values})
