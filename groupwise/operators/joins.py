"""Joins of two inputs, by how rows move."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .groups import Store

#: Estimated bytes up to which a side may be replicated.
REPLICATE_BYTES = 64 << 20


def _on(pairs: list[tuple[str, str]]) -> Column:
    return reduce(lambda a, b: a & b, (F.col(x) == F.col(y) for x, y in pairs))


def estimated_bytes(df: DataFrame) -> int:
    """Catalyst's estimate after pruning and filters."""
    return int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))


def repartition_join(left: DataFrame, right: DataFrame, on: list[tuple[str, str]], how: str = "inner") -> DataFrame:
    """Both sides are shuffled on the key and merged."""
    return left.hint("merge").join(right, _on(on), how)


def replicate_join(big: DataFrame, small: DataFrame, on: list[tuple[str, str]], how: str = "inner", limit: int = REPLICATE_BYTES) -> DataFrame:
    """The small side goes to every task if its estimate is under the limit, else both are shuffled."""
    if estimated_bytes(small) <= limit:
        return big.join(F.broadcast(small), _on(on), how)
    return repartition_join(big, small, on, how)


def merge_sorted(left: DataFrame, right: DataFrame, on: list[tuple[str, str]], how: str = "inner") -> DataFrame:
    """Bucket i of one group meets bucket i of the other: neither side moves or is sorted."""
    return left.hint("merge").join(right, _on(on), how)


def merge_seek(fact: DataFrame, dim: DataFrame, on: tuple[str, str], limit: int = REPLICATE_BYTES) -> DataFrame:
    """Merge join that first narrows the dimension to the keys the fact side has.

    The distinct keys are replicated as a semi-join filter while they are few; the scan of
    the dimension then passes only the rows that will be met.
    """
    keys = fact.select(F.col(on[0]).alias("_gw_seek")).distinct()
    if estimated_bytes(keys) <= limit:
        dim = dim.join(F.broadcast(keys), F.col(on[1]) == F.col("_gw_seek"), "left_semi")
    return merge_sorted(fact, dim, [on])


def hot_keys(fact: DataFrame, key: str, share: float = 0.01) -> DataFrame:
    """Keys with more than a share of all rows; there are at most 1 / share of them."""
    counts = fact.groupBy(F.col(key).alias("_gw_hot")).agg(F.count(F.lit(1)).alias("_gw_n"))
    total = counts.agg(F.sum("_gw_n").alias("_gw_total"))
    return counts.join(F.broadcast(total), F.col("_gw_n") > share * F.col("_gw_total")).select("_gw_hot")


def salted_join(fact: DataFrame, dim: DataFrame, on: tuple[str, str], salts: int = 16, share: float = 0.01) -> DataFrame:
    """Inner join that spreads frequent keys: their fact rows over salts, their dimension rows to each salt.

    The salt is a hash of the row, so a repeated task deals rows out alike.  Bucketed inputs of a
    map-side merge cannot be split at run time; this is the way for them.
    """
    hot = F.broadcast(hot_keys(fact, on[0], share))
    f = fact.join(hot, F.col(on[0]) == F.col("_gw_hot"), "left")
    f = f.withColumn("_gw_salt", F.when(F.col("_gw_hot").isNull(), 0).otherwise(F.pmod(F.xxhash64(*fact.columns), F.lit(salts)).cast("int"))).drop("_gw_hot")
    d = dim.join(hot, F.col(on[1]) == F.col("_gw_hot"), "left")
    every = F.when(F.col("_gw_hot").isNull(), F.array(F.lit(0))).otherwise(F.sequence(F.lit(0), F.lit(salts - 1)))
    d = d.withColumn("_gw_part", F.explode(every)).drop("_gw_hot")
    return f.hint("merge").join(d, (F.col(on[0]) == F.col(on[1])) & (F.col("_gw_salt") == F.col("_gw_part"))).drop("_gw_salt", "_gw_part")


def semi_distinct(probe: DataFrame, keyed: DataFrame, on: tuple[str, str], explicit: bool = True) -> DataFrame:
    """Rows of ``probe`` whose key occurs in ``keyed``: by its distinct keys, or as a semi join."""
    if not explicit:
        return probe.join(keyed, _on([on]), "left_semi")
    keys = keyed.select(F.col(on[1]).alias("_gw_key")).distinct()
    return probe.join(keys, F.col(on[0]) == F.col("_gw_key")).drop("_gw_key")


def anti(probe: DataFrame, keyed: DataFrame, on: tuple[str, str]) -> DataFrame:
    return probe.join(keyed, _on([on]), "left_anti")


#: Bands that each point may be compared with one by one.
FEW_BANDS = 256


def _seconds(c: Column) -> Column:
    return F.unix_micros(c.cast("timestamp")) / 1_000_000


def range_join(points: DataFrame, bands: DataFrame, value: str, low: str, high: str, limit: int = REPLICATE_BYTES) -> DataFrame:
    """low <= value < high.  A few bands are replicated; more meet the points in cells of their own size.

    The length of a band gives its level, a power of two of seconds; on that level it touches two cells at
    most, so neither wide nor narrow bands multiply.  A point looks into its cell of each level that
    occurs, some thirty at most.
    """
    inside = (F.col(value) >= F.col(low)) & (F.col(value) < F.col(high))
    length = _seconds(F.col(high)) - _seconds(F.col(low))
    level = F.greatest(F.ceil(F.log2(F.greatest(length, F.lit(1.0)))), F.lit(0)).cast("int")
    facts = bands.agg(F.count(F.lit(1)).alias("n"), F.collect_set(level).alias("levels")).first()
    if facts["n"] <= FEW_BANDS and estimated_bytes(bands) <= limit:
        return points.join(F.broadcast(bands), inside)
    step = F.pow(F.lit(2.0), F.col("_gw_level"))
    cut = bands.where(F.col(low) < F.col(high)).withColumn("_gw_level", level)
    cells = F.sequence(F.floor(_seconds(F.col(low)) / step), F.floor(_seconds(F.col(high)) / step))
    cut = cut.withColumn("_gw_cell", F.explode(cells))
    at = points.withColumn("_gw_at", F.explode(F.array(*[F.lit(x) for x in sorted(facts["levels"])]))) if facts["levels"] else points.withColumn("_gw_at", F.lit(0))
    at = at.withColumn("_gw_in", F.floor(_seconds(F.col(value)) / F.pow(F.lit(2.0), F.col("_gw_at"))))
    on = (F.col("_gw_at") == F.col("_gw_level")) & (F.col("_gw_in") == F.col("_gw_cell")) & inside
    return at.join(cut, on).drop("_gw_level", "_gw_cell", "_gw_at", "_gw_in")


def as_of(left: DataFrame, right: DataFrame, key: str, left_time: str, right_time: str, take: str, name: str, step: int = 86_400) -> DataFrame:
    """Adds the latest earlier (or equal) row of ``right`` with the same key, as column ``name``.

    Both sides are stacked, and the last value so far is carried along in time order; at equal times
    the right side counts first.  A key is cut at steps of ``step`` seconds, so a frequent one is
    spread over tasks; one row per key and step carries its last value on to the steps behind.
    """
    from pyspark.sql import Window

    kind = dict(right.dtypes)[take]
    at = F.floor(_seconds(F.col("_gw_t")) / step).alias("_gw_step")
    l = left.select("*", F.col(left_time).alias("_gw_t"), F.lit(1).alias("_gw_side"), F.lit(None).cast(kind).alias("_gw_take"))
    r = right.where(F.col(take).isNotNull()).select(key, F.col(right_time).alias("_gw_t"), F.lit(0).alias("_gw_side"), F.col(take).alias("_gw_take"))
    both = l.unionByName(r, allowMissingColumns=True).select("*", at)
    w = Window.partitionBy(key, "_gw_step").orderBy("_gw_t", "_gw_side", "_gw_take").rowsBetween(Window.unboundedPreceding, 0)
    own = both.withColumn("_gw_own", F.last("_gw_take", ignorenulls=True).over(w)).where(F.col("_gw_side") == 1).drop("_gw_t", "_gw_side", "_gw_take")
    ends = both.groupBy(F.col(key).alias("_gw_key"), F.col("_gw_step").alias("_gw_of")).agg(
        F.max(F.when(F.col("_gw_side") == 0, F.struct("_gw_t", "_gw_take")))["_gw_take"].alias("_gw_end")
    )
    steps = Window.partitionBy("_gw_key").orderBy("_gw_of").rowsBetween(Window.unboundedPreceding, -1)
    ends = ends.withColumn("_gw_before", F.last("_gw_end", ignorenulls=True).over(steps)).where(F.col("_gw_before").isNotNull()).drop("_gw_end")
    out = own.join(ends, (F.col(key) == F.col("_gw_key")) & (F.col("_gw_step") == F.col("_gw_of")), "left")
    return out.select(*[F.col(c) for c in left.columns], F.coalesce("_gw_own", "_gw_before").alias(name))


def theta_join(left: DataFrame, right: DataFrame, condition: Column, how: str = "inner", limit: int = REPLICATE_BYTES) -> DataFrame:
    """A join on any condition, or on none: the right side goes to every task, so it must be small."""
    if estimated_bytes(right) > limit:
        raise ValueError("the replicated side of a theta join is too large; give an equality or a band")
    return left.join(F.broadcast(right), condition, how)


def lateral_top(left: DataFrame, right: DataFrame, on: tuple[str, str], order: list[Column], k: int, how: str = "left") -> DataFrame:
    """For each row of ``left`` its first ``k`` rows of ``right`` in some order, by a lateral join that Spark decorrelates."""
    inner = right.where(F.col(on[0]).outer() == F.col(on[1])).orderBy(*order).limit(k)
    return left.lateralJoin(inner, F.lit(True), how)


def interval_join(left: DataFrame, right: DataFrame, key: tuple[str, str], start: str, at: str, hours: int) -> DataFrame:
    """Rows of ``right`` with the key that lie within some hours after a row of ``left``.

    Times are cut into steps of that length; a row meets its own step and the next one only.
    """
    step = hours * 3600
    left = left.withColumn("_gw_step", F.explode(F.array(*[F.floor(F.unix_timestamp(F.col(start).cast("timestamp")) / step) + i for i in (0, 1)])))
    right = right.withColumn("_gw_bin", F.floor(F.unix_timestamp(F.col(at).cast("timestamp")) / step))
    inside = (F.col(at) > F.col(start)) & (F.col(at) <= F.col(start) + F.expr(f"interval {hours} hours"))
    return left.join(right, _on([key]) & (F.col("_gw_step") == F.col("_gw_bin")) & inside).drop("_gw_step", "_gw_bin")


def groups_for(store: Store, fact: str, fk: str, dim: str, columns: tuple[str, ...] = ()) -> tuple[DataFrame, DataFrame]:
    """The two sides of a merge join; a missing order is built for the needed columns only."""
    from ..sources.tables import SPECS

    return store.ordered(fact, fk, columns), store.ordered(dim, SPECS[dim].pk[0])
