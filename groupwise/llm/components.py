"""Connected components of an undirected graph, by alternating star contractions."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import cut, discard


def _state(e: DataFrame) -> tuple:
    """A digest of the set of edges."""
    return tuple(e.agg(F.count(F.lit(1)), F.bit_xor(F.xxhash64("u", "v")), F.bit_xor(F.xxhash64("v", "u"))).first())


def connected_components(edges: DataFrame, rounds: int = 60) -> DataFrame:
    """Smallest reachable node of every node that has an edge: columns ``node``, ``root``.

    ``edges`` has columns ``u`` and ``v`` of one ordered type.  Each round first hangs every larger
    neighbour of a node on its smallest neighbour, then every smaller one; it ends when the edges
    form stars, after a number of rounds that grows with the logarithm of the longest path.
    Each step is two partially aggregated shuffles over the edges, written to the shared folder.
    """
    e = cut(
        edges.where(F.col("u") != F.col("v"))
        .select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct()
    )
    state = _state(e)
    for _ in range(rounds):
        both = e.select("u", "v").unionByName(e.select(F.col("v").alias("u"), F.col("u").alias("v")))
        # Joined as tables: a hub's edges can then be split between tasks, and files whose size says little about
        # their rows are never broadcast.
        near = least = cut(both.groupBy("u").agg(F.min("v").alias("m")).select(F.col("u").alias("k"), F.least("u", "m").alias("m")))
        large = both.where(F.col("v") > F.col("u")).join(least.hint("merge"), F.col("u") == F.col("k")).select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        least = cut(large.groupBy("u").agg(F.min("v").alias("m")).withColumnRenamed("u", "k"))
        small = large.join(least.hint("merge"), F.col("u") == F.col("k")).select(
            F.col("u"), F.col("v"), F.col("m")
        )
        new = cut(
            small.select(F.col("v").alias("u"), F.col("m").alias("v"))
            .unionByName(small.select("u", F.col("m").alias("v")))
            .where(F.col("u") != F.col("v")).distinct()
        )
        old, e, before, state = e, new, state, _state(new)
        for table in (old, near, least):
            discard(table)
        if before == state:
            break
    else:
        raise RuntimeError("components did not settle")
    return e.select(F.col("u").alias("node"), F.col("v").alias("root"))
