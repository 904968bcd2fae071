"""When to read the columns of a filtered aggregate: with the filter, or later by position."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans import cost, stats
from . import blocks


@dataclass(frozen=True)
class AggQuery:
    """A filter on some columns, a grouping key, and aggregates over others."""

    filter_columns: tuple[str, ...]
    predicate: str
    key: str
    late_columns: tuple[str, ...]
    aggregates: tuple[Column, ...]


def early(spark: SparkSession, path: str, q: AggQuery) -> DataFrame:
    """Read every needed column in one scan; survivors are aggregated before and after the shuffle."""
    cols = list(dict.fromkeys((*q.filter_columns, q.key, *q.late_columns)))
    return blocks.decode(spark, path, cols).where(q.predicate).groupBy(q.key).agg(*q.aggregates)


def _survivors(spark: SparkSession, path: str, q: AggQuery, with_key: bool) -> DataFrame:
    cols = list(dict.fromkeys((*q.filter_columns, *([q.key] if with_key else []))))
    return blocks.decode(spark, path, cols).where(q.predicate)


def late_map(spark: SparkSession, path: str, q: AggQuery) -> DataFrame:
    """Read filter columns, fetch the others for survivors where they are, then shuffle partial sums."""
    rows = _survivors(spark, path, q, True).select("pos", q.key)
    return blocks.fetch(rows, path, list(q.late_columns)).groupBy(q.key).agg(*q.aggregates)


def late_reduce(spark: SparkSession, path: str, q: AggQuery) -> DataFrame:
    """Shuffle key and position only; fetch the others behind the shuffle."""
    rows = _survivors(spark, path, q, True).select("pos", q.key).repartition(F.col(q.key))
    return blocks.fetch(rows, path, list(q.late_columns)).groupBy(q.key).agg(*q.aggregates)


STRATEGIES = {"early": early, "late_map": late_map, "late_reduce": late_reduce}


def auto(spark: SparkSession, path: str, q: AggQuery, ratios: cost.Ratios = cost.Ratios(), phase: str = "map") -> tuple[str, DataFrame]:
    """The strategy that the cost model picks, and its plan.

    Widths and the pass share come from the indexes of the blocks, one row each; no payload is read.
    """
    widths, bounds = blocks.estimates(spark, path, list(dict.fromkeys((*q.filter_columns, *q.late_columns))))
    f = stats.estimate(q.predicate, bounds)
    name = "early" if cost.choose(f, sum(widths[c] for c in q.late_columns), phase, ratios) == "early" else f"late_{phase}"
    return name, STRATEGIES[name](spark, path, q)
