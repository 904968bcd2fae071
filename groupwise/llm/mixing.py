"""Mixing sources to target weights by pivotal dependent rounding.

Everything is a DataFrame expression; no Python runs on the executors.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import WORD, cut, running, text_or_empty

WEIGHTS = (3, 1, 2)
BLOCK = 64


def source_targets(sizes: DataFrame, weights=WEIGHTS, budget: float = 1.5, max_repeat: float = 2.0) -> DataFrame:
    """Per source: ``_gw_source``, ``source_size``, ``target``.

    Sources in code point order, null last, take the weights in turn and share ``budget`` times all
    sizes; no target exceeds ``max_repeat`` times its source, and what is cut is shared again by
    weight.  The final level of that sharing follows from the sources sorted by cap per weight,
    without a loop: the first ones that the level reaches are full, the others get weight * level.
    Ranks and sums over the sources are taken range by range, so their number is not limited by a task.
    """
    per = sizes.groupBy("_gw_source").agg(F.sum("size").alias("source_size"))
    by_name = [F.col("_gw_source").asc_nulls_last()]
    s = running(per, by_name, {"_gw_rank": F.lit(1).cast("long")})
    turn = F.col("_gw_rank") % len(weights)
    s = s.withColumn("w", F.get(F.array(*[F.lit(float(w)) for w in weights]), turn.cast("int"))).withColumn("cap", max_repeat * F.col("source_size"))
    s = s.withColumn("ratio", F.col("cap") / F.col("w"))
    s = cut(running(s, [F.col("ratio"), *by_name], {"_gw_cap": F.col("cap"), "_gw_w": F.col("w")}))
    total = s.agg(F.sum("source_size").alias("size"), F.sum("w").alias("w")).first()
    if total["w"] is None:
        return s.select("_gw_source", "source_size", F.lit(0.0).alias("target"))
    # The level left by all smaller ratios falls once it no longer reaches a ratio: the first such
    # level, the largest, holds for all sources that follow.
    level = (F.lit(budget * total["size"]) - F.col("_gw_cap")) / (F.lit(total["w"]) - F.col("_gw_w"))
    top = s.agg(F.max(F.when(level < F.col("ratio"), level))).first()[0]
    target = F.col("cap") if top is None else F.when(F.col("ratio") <= F.lit(top), F.col("cap")).otherwise(F.col("w") * F.lit(top))
    return s.select("_gw_source", "source_size", target.alias("target"))


def _uniform(*parts: Column) -> Column:
    """A number in [0, 1) fixed by its arguments."""
    return F.shiftrightunsigned(F.xxhash64(F.lit("draw"), *parts), 11) / F.lit(float(1 << 53))


def _fight(items: Column) -> Column:
    """Fold an array of (key, p, ...) by pivotal steps.

    Two open items meet: below a sum of one, one of them gives all its mass and drops to zero;
    from a sum of one, one of them rises to one and the other keeps the rest.  The odds are those
    that keep each item's expected value.  Returns struct(open, done): the item left over, and
    all others with ``up`` true or false.
    """
    def settled(x: Column, up: Column) -> Column:
        return F.struct(x["key"].alias("key"), x["row"].alias("row"), up.alias("up"))

    def step(acc: Column, x: Column) -> Column:
        a, total = acc["open"], acc["open"]["p"] + x["p"]
        u = _uniform(a["key"], x["key"])
        low = total < 1.0
        x_stays = F.when(
            low, u * total < x["p"]
        ).otherwise(u * (2.0 - total) < (1.0 - a["p"]))
        # below one: x stays open with all the mass, a goes to 0; from one on: a goes to 1.
        rest = F.when(low, total).otherwise(total - 1.0)
        stays = F.when(x_stays, F.struct(x["key"].alias("key"), rest.alias("p"), x["row"].alias("row"))).otherwise(
            F.struct(a["key"].alias("key"), rest.alias("p"), a["row"].alias("row"))
        )
        goes = F.when(x_stays, settled(a, ~low)).otherwise(settled(x, ~low))
        return F.struct(stays.alias("open"), F.concat(acc["done"], F.array(goes)).alias("done"))

    first = F.get(items, F.lit(0))
    none = F.slice(F.transform(items, lambda x: settled(x, F.lit(False))), 1, 0)
    zero = F.struct(
        F.struct(first["key"].alias("key"), first["p"].alias("p"), first["row"].alias("row")).alias("open"),
        none.alias("done"),
    )
    return F.aggregate(F.slice(items, F.lit(2), F.greatest(F.size(items) - 1, F.lit(0))), zero, step)


def mix(docs: DataFrame, weights=WEIGHTS, budget: float = 1.5, max_repeat: float = 2.0, class_ratio: float = 1.08) -> DataFrame:
    """How often the mix takes each document.

    Returns one row per row of ``docs``: doc_id, _gw_row (hash of the text), _gw_nth (number among
    rows that agree in both), source, size (words; null text: 0), source_size, target, copies.

    Every document of a source is due target / source_size copies.  The whole part is taken as it
    is; fractions are rounded by pivotal steps, so each source's total moves by less than one
    document of each size class.  Documents meet others of about their size: classes are powers
    of ``class_ratio``, blocks of about 64 documents of a class are folded where they lie, and the
    one open document of each block goes up a tree of fan-in 64, class by class, then over the
    classes of the source.  Draws are hashes of the two keys, so reruns agree.  A source of
    empty texts has target 0 and is not taken.
    """
    base = docs.select(
        "doc_id", F.col("source").alias("_gw_source"), F.xxhash64(text_or_empty()).alias("_gw_row"),
        F.regexp_count(text_or_empty(), F.lit(WORD)).cast("long").alias("size"),
    )
    nth = Window.partitionBy("doc_id", "_gw_row", "_gw_source").orderBy("size")
    base = cut(base.withColumn("_gw_nth", F.row_number().over(nth)))
    targets = source_targets(base, weights, budget, max_repeat)
    klass = F.when(F.col("size") > 0, F.floor(F.log(F.col("size").cast("double")) / F.log(F.lit(class_ratio)))).otherwise(F.lit(-1))
    base = base.withColumn("_gw_class", klass.cast("int"))
    groups = base.groupBy("_gw_source", "_gw_class").agg(F.count(F.lit(1)).alias("n"))
    top = groups.agg(F.max("n")).first()[0] or 0
    groups = groups.join(
        targets.withColumnRenamed("_gw_source", "_gw_s"), F.col("_gw_source").eqNullSafe(F.col("_gw_s"))
    ).select(
        F.col("_gw_source").alias("_gw_s"), F.col("_gw_class").alias("_gw_c"), "source_size", "target",
        F.ceil(F.col("n") / BLOCK).alias("blocks"),
    )
    d = base.join(
        groups, F.col("_gw_source").eqNullSafe(F.col("_gw_s")) & (F.col("_gw_class") == F.col("_gw_c"))
    )
    due = F.when(F.col("source_size") > 0, F.col("target") / F.col("source_size")).otherwise(F.lit(0.0))
    key = F.xxhash64("doc_id", "_gw_row", "_gw_nth")
    d = d.select(
        F.col("_gw_source").alias("s"), F.col("_gw_class").alias("c"),
        F.pmod(F.xxhash64(F.lit("block"), key), F.col("blocks")).alias("b"),
        F.struct(
            key.alias("key"), (due - F.floor(due)).cast("double").alias("p"),
            F.struct(
                "doc_id", "_gw_row", "_gw_nth", F.col("_gw_source").alias("source"), "size", "source_size",
                "target", F.floor(due).cast("int").alias("whole"),
            ).alias("row"),
        ).alias("x"),
    )

    def fold(level: DataFrame, *by: str) -> DataFrame:
        ordered = F.array_sort(F.collect_list(F.struct((-F.col("c")).alias("c"), "x")))
        xs = level.groupBy(*by).agg(F.transform(ordered, lambda o: o["x"]).alias("xs"))
        return xs.select(*by, _fight(F.col("xs")).alias("r"))

    def order_free(level: DataFrame) -> DataFrame:
        return level.select(*[c for c in level.columns if c != "r"], F.col("r.open").alias("x"))

    done: list[DataFrame] = []
    level = cut(fold(d, "s", "c", "b"))
    done.append(level)
    most = -(-top // BLOCK)
    while most > 1:
        level = cut(fold(order_free(level).withColumn("b", F.col("b").cast("long") % F.lit(max(1, -(-most // BLOCK)))), "s", "c", "b"))
        done.append(level)
        most = -(-most // BLOCK)
    # Over the classes of a source: one open document of each, a few hundred at most, large ones
    # first, so that what is rounded last is small.
    level = cut(fold(order_free(level), "s"))
    done.append(level)
    last = level.select(F.col("r.open").alias("o")).select(
        F.col("o.row").alias("row"), (_uniform(F.col("o.key")) < F.col("o.p")).alias("up")
    )
    for part in done:
        last = last.unionByName(part.select(F.explode("r.done").alias("o")).select("o.row", "o.up"))
    return last.select(
        F.col("row.doc_id").alias("doc_id"), F.col("row._gw_row").alias("_gw_row"), F.col("row._gw_nth").alias("_gw_nth"),
        F.col("row.source").alias("source"), F.col("row.size").alias("size"), F.col("row.source_size").alias("source_size"),
        F.col("row.target").alias("target"), (F.col("row.whole") + F.col("up").cast("int")).alias("copies"),
    )


def mixed_documents(docs: DataFrame, **how) -> DataFrame:
    """The rows of ``docs`` as often as :func:`mix` takes them, with ``copy`` from 0 on, which replaces a
    column so named."""
    counts = mix(docs, **how).where(F.col("copies") > 0).select(
        F.col("doc_id").alias("_gw_i"), F.col("_gw_row").alias("_gw_r"), F.col("_gw_nth").alias("_gw_n"),
        F.col("source").alias("_gw_s"), "copies",
    )
    counts = counts.withColumnRenamed("copies", "_gw_copies")
    nth = Window.partitionBy("doc_id", "_gw_row", "source").orderBy(F.lit(1))
    d = docs.withColumn("_gw_row", F.xxhash64(text_or_empty())).withColumn("_gw_nth", F.row_number().over(nth))
    joined = d.join(
        counts,
        d["doc_id"].eqNullSafe(F.col("_gw_i")) & (d["_gw_row"] == F.col("_gw_r"))
        & (d["_gw_nth"] == F.col("_gw_n")) & d["source"].eqNullSafe(F.col("_gw_s")),
    )
    return joined.select(
        *[d[c] for c in docs.columns if c != "copy"],
        F.explode(F.sequence(F.lit(0), F.col("_gw_copies") - 1)).alias("copy"),
    )
