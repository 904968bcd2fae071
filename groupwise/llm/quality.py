"""Quality rules: word and repetition rules, and line frequency across the documents of a host.

Everything is a DataFrame expression; no Python runs on the executors.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import WORD, cut, hash128, text_or_empty
from .linededup import line_key

WINDOW = 5


def _repeat_words(hashes: Column) -> Column:
    """Words inside windows of five that occur twice or more in the array of word hashes.

    Windows are compared by hash.  Where no window repeats, one hash set over the array settles
    it; else equal windows become neighbours by a sort, and the union of their word ranges is
    measured in one pass over the sorted starts.
    """
    n = F.size(hashes) - (WINDOW - 1)
    windows = F.transform(
        F.sequence(F.lit(0), n - 1),
        lambda i: F.xxhash64(*[F.get(hashes, i + j) for j in range(WINDOW)]),
    )

    def measured(w: Column) -> Column:
        pairs = F.array_sort(F.transform(w, lambda h, i: F.struct(h.alias("h"), i.alias("i"))))

        def starts(p: Column) -> Column:
            same = F.transform(
                p,
                lambda x, k: F.when(
                    (F.get(p, k - 1)["h"] == x["h"]) | (F.get(p, k + 1)["h"] == x["h"]), x["i"]
                ),
            )
            return F.sort_array(F.array_compact(same))

        def union(acc: Column, i: Column) -> Column:
            end = i + WINDOW
            return F.struct(
                (acc["n"] + end - F.greatest(i, acc["to"])).cast("long").alias("n"),
                end.cast("int").alias("to"),
            )

        zero = F.struct(F.lit(0).cast("long").alias("n"), F.lit(0).cast("int").alias("to"))
        return F.get(
            F.transform(
                F.array(pairs), lambda p: F.aggregate(starts(p), zero, union, lambda a: a["n"])
            ),
            F.lit(0),
        )

    # One-element arrays name an intermediate value inside a single expression.
    checked = F.transform(
        F.array(windows),
        lambda w: F.when(F.size(F.array_distinct(w)) == F.size(w), F.lit(0).cast("long")).otherwise(
            measured(w)
        ),
    )
    return F.when(n <= 1, F.lit(0).cast("long")).otherwise(F.get(checked, F.lit(0)))


def signals(docs: DataFrame) -> DataFrame:
    """Per row: doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed,
    and the columns ``_gw_host``, ``_gw_text`` (hash of the text) and ``_gw_lines`` (key hash, words
    and code points of each line that has a word).  A null or empty text has no words and fails.
    """
    text = text_or_empty()
    step = docs.select(
        "doc_id",
        F.col("source").alias("_gw_host"),
        F.xxhash64(text).alias("_gw_text"),
        F.regexp_count(text, F.lit(r"[#*$%&|<>]")).cast("long").alias("n_symbols"),
        F.char_length(F.regexp_replace(text, r"[\x20\x09-\x0D]+", "")).cast("long").alias("word_chars"),
        F.filter(F.split(text, "\n", -1), lambda x: F.length(F.trim(x, F.lit(" \t\n\x0b\x0c\r"))) > 0).alias("_gw_l"),
        F.filter(F.split(text, r"[\x20\x09-\x0D]+", -1), lambda x: x != "").alias("_gw_w"),
    )
    step = step.select(
        "doc_id", "_gw_host", "_gw_text", "n_symbols", "word_chars",
        F.size("_gw_w").cast("long").alias("n_words"),
        (F.size("_gw_l") - F.size(F.array_distinct("_gw_l"))).cast("long").alias("n_dup_lines"),
        F.transform(
            "_gw_l",
            lambda x: F.struct(
                hash128(line_key(x)).alias("h"), F.regexp_count(x, F.lit(WORD)).alias("words")
            ),
        ).alias("_gw_lines"),
        F.transform("_gw_w", lambda x: F.xxhash64(x)).alias("_gw_h"),
    )
    step = step.withColumn("n_repeat_words", _repeat_words(F.col("_gw_h"))).drop("_gw_h")
    failed = (F.col("n_words") < 10) | (100 * F.col("n_repeat_words") > 20 * F.col("n_words"))
    return step.withColumn("base_failed", failed)


def judge(docs: DataFrame, min_docs: int = 20, host_percent: int = 1, left_percent: int = 30) -> DataFrame:
    """Signals plus the verdict of line frequency on each host (``source``; null is a host too).

    A line of a host is common if it stands in at least ``min_docs`` different texts of the host
    and in more than ``host_percent`` of its different texts; exact copies count once, since they
    are the business of deduplication.  A document is depleted if common lines leave it less
    than ``left_percent`` of its words, so a short document with one such line stays.  ``kept`` is false for documents that
    fail the base rules or are depleted.  Repeated rows get the same verdict.
    """
    base = cut(signals(docs))
    texts = base.groupBy("_gw_host", "_gw_text").agg(
        F.first(F.array_distinct("_gw_lines.h")).alias("hs")
    )
    sizes = texts.groupBy("_gw_host").agg(F.count(F.lit(1)).alias("n_texts"))
    counts = (
        texts.select("_gw_host", F.explode("hs").alias("h"))
        .groupBy("_gw_host", "h")
        .agg(F.count(F.lit(1)).alias("n"))
        .where(F.col("n") >= min_docs)
    )
    common = (
        counts.join(sizes.withColumnRenamed("_gw_host", "_gw_s"), F.col("_gw_host").eqNullSafe(F.col("_gw_s")))
        .where(100 * F.col("n") > host_percent * F.col("n_texts"))
        .select(F.col("_gw_host").alias("_gw_ch"), F.col("h").alias("_gw_hash"))
    )
    lines = (
        base.where(~F.col("base_failed"))
        .groupBy("doc_id", "_gw_text", "_gw_host")
        .agg(F.first("_gw_lines").alias("_gw_lines"))
        .select("doc_id", "_gw_host", "_gw_text", F.inline("_gw_lines"))
    )
    lost = (
        lines.join(common, F.col("_gw_host").eqNullSafe(F.col("_gw_ch")) & (F.col("h") == F.col("_gw_hash")))
        .groupBy(F.col("doc_id").alias("_gw_id"), F.col("_gw_text").alias("_gw_t"), F.col("_gw_host").alias("_gw_h2"))
        .agg(F.sum("words").alias("_gw_lost"))
    )
    out = base.join(
        lost,
        F.col("doc_id").eqNullSafe(F.col("_gw_id")) & (F.col("_gw_text") == F.col("_gw_t")) & F.col("_gw_host").eqNullSafe(F.col("_gw_h2")),
        "left",
    )
    left = F.col("n_words") - F.coalesce("_gw_lost", F.lit(0))
    depleted = 100 * left < left_percent * F.col("n_words")
    return out.select(
        "doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed",
        (F.when(F.col("base_failed"), 0).otherwise(F.coalesce("_gw_lost", F.lit(0)))).cast("long").alias("n_common_words"),
        (~F.col("base_failed") & ~depleted).alias("kept"),
    )
