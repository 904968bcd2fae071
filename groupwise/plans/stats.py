"""Column widths, pass shares and the prices of a machine."""

from __future__ import annotations

import contextlib
import re
import time
from bisect import bisect_left
from datetime import datetime, timezone

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .cost import Ratios

FIXED = {
    T.BooleanType: 1, T.ByteType: 1, T.ShortType: 2, T.IntegerType: 4, T.LongType: 8, T.FloatType: 4,
    T.DoubleType: 8, T.DateType: 4, T.TimestampType: 8, T.TimestampNTZType: 8,
}


def widths(df: DataFrame) -> dict[str, float]:
    """Mean bytes of each column: by type where it is fixed, else from one aggregate."""
    out: dict[str, float] = {}
    measure = []
    for f in df.schema:
        if type(f.dataType) in FIXED:
            out[f.name] = float(FIXED[type(f.dataType)])
        elif isinstance(f.dataType, T.DecimalType):
            out[f.name] = 8.0 if f.dataType.precision <= 18 else 16.0
        elif isinstance(f.dataType, (T.StringType, T.BinaryType)):
            measure.append(F.avg(F.octet_length(f.name)).alias(f.name))
        elif isinstance(f.dataType, T.ArrayType):
            each = FIXED.get(type(f.dataType.elementType), 8)
            measure.append((F.avg(F.size(f.name)) * each).alias(f.name))
        else:
            measure.append(F.avg(F.octet_length(F.to_json(F.struct(f.name)))).alias(f.name))
    if measure:
        out |= {k: float(v or 0.0) for k, v in df.agg(*measure).first().asDict().items()}
    return {c: out[c] for c in df.columns}


#: Steps of the value quantiles that a group keeps.
QUANTILES = 32


def gather(df: DataFrame) -> dict:
    """Rows, mean widths and value quantiles of a table, in one pass: what a manifest keeps for the planner."""
    fixed = {f.name: f.dataType for f in df.schema if type(f.dataType) in FIXED or isinstance(f.dataType, T.DecimalType)}
    ordered = [f.name for f in df.schema if isinstance(f.dataType, (T.NumericType, T.TimestampNTZType, T.TimestampType, T.DateType))]
    other = [f for f in df.schema if f.name not in fixed]
    measure = [F.count(F.lit(1)).alias("n")] + [F.avg(_bytes_of(f)).alias(f"w_{f.name}") for f in other]
    steps = F.array(*[F.lit(i / QUANTILES) for i in range(QUANTILES + 1)])
    measure += [F.percentile_approx(as_number(F.col(c), df.schema[c].dataType), steps, F.lit(1000)).alias(f"q_{c}") for c in ordered]
    r = df.agg(*measure).first().asDict()
    widths = {c: float(FIXED[type(t)]) if type(t) in FIXED else 8.0 if t.precision <= 18 else 16.0 for c, t in fixed.items()}
    widths |= {f.name: float(r[f"w_{f.name}"] or 0.0) for f in other}
    bounds = {c: tuple(float(x) for x in r[f"q_{c}"]) for c in ordered if r[f"q_{c}"]}
    return {"rows": r["n"], "widths": tuple((c, widths[c]) for c in df.columns), "bounds": tuple(bounds.items())}


def as_number(c: Column, kind: T.DataType) -> Column:
    """An ordered column as a double; times as seconds."""
    if isinstance(kind, (T.TimestampNTZType, T.TimestampType, T.DateType)):
        return (F.unix_micros(c.cast("timestamp")) / 1_000_000).cast("double")
    return c.cast("double")


def _bytes_of(f: T.StructField) -> Column:
    if isinstance(f.dataType, (T.StringType, T.BinaryType)):
        return F.octet_length(f.name)
    if isinstance(f.dataType, T.ArrayType):
        return F.size(f.name) * FIXED.get(type(f.dataType.elementType), 8)
    return F.octet_length(F.to_json(F.struct(f.name)))


def share_below(bounds: tuple[float, ...], x: float) -> float:
    """Share of values below ``x``, from quantiles, linear between two of them."""
    if not bounds or x <= bounds[0]:
        return 0.0
    if x > bounds[-1]:
        return 1.0
    i = bisect_left(bounds, x)
    low, high = bounds[i - 1], bounds[i]
    return (i - 1 + ((x - low) / (high - low) if high > low else 1.0)) / (len(bounds) - 1)


#: Shares of predicates that quantiles say nothing about.
GUESS_EQUAL, GUESS_OTHER = 0.1, 0.25


def estimate(predicate: str | None, bounds: dict[str, tuple[float, ...]]) -> float:
    """Pass share of a conjunction of comparisons without reading anything: ranges from quantiles, the rest by rule."""
    if not predicate:
        return 1.0
    ranges: dict[str, list[float]] = {}
    share = 1.0
    for part in re.split(r"\s+and\s+", predicate, flags=re.I):
        m = re.fullmatch(r"\s*\(?\s*(\w+)\s*(<=|>=|<|>)\s*(?:timestamp_ntz|timestamp|date)?\s*'?([^')]+)'?\s*\)?\s*", part, re.I)
        if m and m[1] in bounds and (x := _number(m[3])) is not None:
            low_high = ranges.setdefault(m[1], [0.0, 1.0])
            at = share_below(bounds[m[1]], x)
            if m[2][0] == "<":
                low_high[1] = min(low_high[1], at)
            else:
                low_high[0] = max(low_high[0], at)
        else:
            share *= GUESS_EQUAL if re.search(r"(?<![<>!])=", part) else GUESS_OTHER
    for low, high in ranges.values():
        share *= max(0.0, high - low)
    return share


def _number(text: str) -> float | None:
    with contextlib.suppress(ValueError):
        return float(text)
    with contextlib.suppress(ValueError):
        return datetime.fromisoformat(text.strip()).replace(tzinfo=timezone.utc).timestamp()
    return None


def pass_fraction(df: DataFrame, predicate: str, sample: float | None = None) -> float:
    """Share of rows that pass; a sample is for estimates only, never for answers."""
    df = df.sample(sample, seed=7) if sample else df
    return float(df.agg(F.avg(F.expr(predicate).cast("int"))).first()[0] or 0.0)


def _seconds(df: DataFrame, times: int = 3) -> float:
    best = float("inf")
    for _ in range(times):
        t = time.perf_counter()
        df.write.format("noop").mode("overwrite").save()
        best = min(best, time.perf_counter() - t)
    return best


def shuffle_ratio(df: DataFrame, key: str, times: int = 3) -> float:
    """Price of a shuffled byte over a scanned one: a scan with and without a full shuffle."""
    plain = _seconds(df, times)
    moved = _seconds(df.repartition(int(df.sparkSession.conf.get("spark.sql.shuffle.partitions")), F.col(key)), times)
    return max(0.0, moved - plain) / plain


def random_ratio(rows: DataFrame, path: str, columns: list[str], total: int, times: int = 3) -> float:
    """Price of a row fetched by position over one scanned, on the block table at ``path``."""
    from ..operators import blocks

    spark = rows.sparkSession
    n = rows.count()
    scan = _seconds(blocks.decode(spark, path, columns), times) / total
    return (_seconds(blocks.fetch(rows, path, columns), times) / max(1, n)) / scan


def calibrate(df: DataFrame, key: str, rows: DataFrame, path: str, columns: list[str]) -> Ratios:
    return Ratios(1.0, shuffle_ratio(df, key), random_ratio(rows, path, columns, df.count()))
