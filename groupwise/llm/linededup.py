"""Line deduplication by document frequency of normalised lines."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import ascii_lower, cut, hash128, text_or_empty

STRIP = r"^[\x20\x09-\x0D]+|[\x20\x09-\x0D]+$"
_BLANKS = " \t\n\x0b\x0c\r"


def line_key(line: Column) -> Column:
    """The line without blanks at both ends, A-Z lower-cased."""
    return ascii_lower(F.trim(line, F.lit(_BLANKS)))


def line_hashes(docs: DataFrame, min_chars: int) -> DataFrame:
    """One narrow row per document: positions and key hashes of its lines that are long enough."""
    keyed = F.transform(
        F.split(text_or_empty(), "\n", -1),
        lambda line, i: F.struct(i.alias("pos"), line_key(line).alias("key")),
    )
    long_lines = F.filter(keyed, lambda x: F.char_length(x["key"]) >= min_chars)
    return docs.select(
        F.col("doc_id").alias("_gw_id"),
        F.xxhash64(text_or_empty()).alias("_gw_row"),
        F.transform(
            long_lines, lambda x: F.struct(x["pos"].alias("pos"), hash128(x["key"]).alias("h"))
        ).alias("_gw_lines"),
    )


def dedup_lines(docs: DataFrame, min_chars: int = 20, min_docs: int = 3) -> DataFrame:
    """Drop lines that many documents share, except from the largest ``doc_id`` holding them.

    Returns the columns of ``docs`` with ``text`` replaced, and ``ld_n_lines`` (lines before) and
    ``ld_n_dropped``.  Lines end at ``\\n``; a null or empty text is one empty line and its text
    becomes "".  A key of at least ``min_chars`` code points found in ``min_docs`` documents is
    dropped; a row counts as one document however often it repeats the line, and rows of one
    doc_id count each.  All rows of the largest doc_id keep the line; a null doc_id is smaller than
    any other.

    Only hashes are shuffled for the counts (partially aggregated, so a frequent line is one row
    per task); texts move once, to meet the positions to drop.
    """
    hashed = cut(line_hashes(docs, min_chars))
    # As a table of its own the shared lines do not fix how the join below is dealt out, so a line
    # in very many documents can be split.
    common = cut(
        hashed.select("_gw_id", F.explode(F.array_distinct(F.col("_gw_lines.h"))).alias("h"))
        .groupBy("h")
        .agg(F.count(F.lit(1)).alias("n"), F.max("_gw_id").alias("last"))
        .where(F.col("n") >= min_docs)
        .select("h", "last")
    )
    drops = (
        hashed.select("_gw_id", "_gw_row", F.inline("_gw_lines"))
        .join(common, "h")
        .where(~F.col("_gw_id").eqNullSafe(F.col("last")))
        .groupBy("_gw_id", "_gw_row")
        .agg(F.collect_set("pos").alias("_gw_drop"))
    )
    lines = F.split(text_or_empty(), "\n", -1)
    d = docs.withColumns({"_gw_own_id": F.col("doc_id"), "_gw_own_row": F.xxhash64(text_or_empty())})
    joined = d.join(
        drops,
        d["_gw_own_id"].eqNullSafe(drops["_gw_id"]) & (d["_gw_own_row"] == drops["_gw_row"]),
        "left",
    )
    kept = F.array_except(F.sequence(F.lit(0), F.size(F.col("_gw_all")) - 1), F.col("_gw_drop"))
    text = F.when(F.col("_gw_drop").isNull(), text_or_empty()).otherwise(
        F.array_join(F.transform(kept, lambda i: F.get(F.col("_gw_all"), i)), "\n")
    )
    joined = joined.withColumn("_gw_all", lines)
    own = [c for c in docs.columns]
    return joined.select(
        *[text.alias("text") if c == "text" else F.col(f"`{c}`") for c in own],
        F.size("_gw_all").cast("long").alias("ld_n_lines"),
        F.coalesce(F.size("_gw_drop"), F.lit(0)).cast("long").alias("ld_n_dropped"),
    )
