"""Spans of regular expressions as DataFrame expressions, with positions in code points."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column
from pyspark.sql import functions as F

#: Stands for the ends of matches; where a text has it, another control character takes its place.
MARK, OTHER = "\x01", "\x02"
#: Pieces of a text that are walked through at once (even: each share starts outside a match), and
#: code points of the blocks by which spans are looked up.
SHARE, BLOCK = 64, 4096


def named(value: Column, use: Callable[[Column], Column]) -> Column:
    """``use(value)`` with the value worked out once: a one-element array names it."""
    return F.get(F.transform(F.array(value), use), F.lit(0))


def pieces(text: Column, pattern: str) -> Column:
    """The text cut at the ends of all matches: every second piece is a match."""
    return F.split(F.regexp_replace(F.translate(text, MARK, OTHER), pattern, f"{MARK}$0{MARK}"), MARK, -1)


def running(values: Column) -> Column:
    """For each number of an array the sum of those before it, share by share, so long arrays cost little more
    than short ones."""

    def within(share: Column, at: Column) -> Column:
        zero = F.struct(at.cast("int").alias("at"), F.expr("cast(array() as array<int>)").alias("out"))
        return F.aggregate(
            share, zero, lambda a, v: F.struct((a["at"] + v).cast("int").alias("at"), F.concat(a["out"], F.array(a["at"])).alias("out")), lambda a: a["out"]
        )

    def level(v: Column) -> Column:
        shares = F.transform(F.sequence(F.lit(0), F.greatest(F.floor((F.size(v) - 1) / SHARE), F.lit(0)).cast("int")), lambda i: F.slice(v, i * SHARE + 1, SHARE))
        return named(
            shares, lambda s: F.flatten(F.zip_with(s, within(F.transform(s, lambda x: F.aggregate(x, F.lit(0), lambda a, y: a + y)), F.lit(0)), within))
        )

    return F.when(F.size(values) <= SHARE, within(values, F.lit(0))).otherwise(level(values))


def find(text: Column, pattern: str, kind: str, order: int, valid: Callable[[Column], Column] | None = None, where: Column | None = None) -> Column:
    """Leftmost non-overlapping matches, as array<struct<start, kind, end, order, value>>.

    ``start`` and ``end`` count code points.  ``valid`` drops matches; ``where`` says cheaply that
    a text has none.  Matches are marked in the text, the text is split at the marks, and the
    running lengths of the pieces give the positions.
    """
    none = F.expr("cast(array() as array<struct<start:int,kind:string,end:int,ord:int,value:string>>)")

    def spans(p: Column) -> Column:
        starts = running(F.transform(p, lambda x: F.char_length(x)))
        every = F.zip_with(
            p, starts, lambda x, at: F.struct(
                at.alias("start"), F.lit(kind).alias("kind"), (at + F.char_length(x)).alias("end"), F.lit(order).alias("ord"), x.alias("value"),
            ),
        )
        return F.filter(every, lambda s, i: (i % 2 == 1) & (valid(s["value"]) if valid else F.lit(True)))

    found = named(pieces(text, pattern), lambda p: F.when(F.size(p) > 1, spans(p)).otherwise(none))
    return found if where is None else F.when(where, found).otherwise(none)


def joined(spans: Column) -> Column:
    """kind:start:end of each span, joined by commas."""
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", s["kind"], s["start"], s["end"])), ",")


def overlaps(spans: Column, start: Column, end: Column) -> Column:
    return F.exists(spans, lambda s: (s["start"] < end) & (start < s["end"]))


def blocked(spans: Column) -> Column:
    """The spans that touch each block of ``BLOCK`` code points up to the last one's, block by block."""
    last = F.coalesce(F.array_max(F.transform(spans, lambda s: s["end"])), F.lit(0))
    return named(
        spans, lambda every: F.when(F.size(every) <= 16, F.array(every)).otherwise(F.transform(
            F.sequence(F.lit(0), F.floor(last / BLOCK).cast("int")), lambda b: F.filter(every, lambda s: (s["start"] < (b + 1) * BLOCK) & (s["end"] > b * BLOCK))
        ))
    )


def near(blocks: Column, start: Column, end: Column) -> Column:
    """Spans that may overlap, out of blocks; a text with few spans has one block for all of them."""
    first, last = F.floor(start / BLOCK).cast("int"), F.floor((end - 1) / BLOCK).cast("int")
    return F.when(F.size(blocks) == 1, F.get(blocks, F.lit(0))).otherwise(F.flatten(F.slice(blocks, first + 1, last - first + 1)))


def count(spans: Column, kind: str) -> Column:
    return F.size(F.filter(spans, lambda s: s["kind"] == kind)).cast("long")


def small(spans: Column) -> Column:
    return F.transform(spans, lambda s: F.struct(s["start"].alias("start"), s["kind"].alias("kind"), s["end"].alias("end")))


def by_start(spans: Column) -> Column:
    """Spans that sort by start, then kind as listed."""
    return F.transform(
        spans,
        lambda s: F.struct(s["start"].alias("start"), s["ord"].alias("ord"), s["end"].alias("end"), s["kind"].alias("kind")),
    )
