"""Personal data: fixed formats, and bootstrapped patterns of their contexts.

Everything is a DataFrame expression; no Python runs on the executors.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import spans
from .common import cut, text_or_empty

KINDS = ("email", "ip", "card", "phone")
#: Fixed patterns of the base rules.  Possessive forms match the same texts without backtracking.
EMAIL = r"(?:(?<![A-Za-z0-9._%+-])|\G)[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++"
IP = r"(?<![0-9])[0-9]++(?:\.[0-9]++){3}"
CARD = r"[0-9]++(?:[\x20-][0-9]++)*+"
PHONE = r"\+[0-9][\x20().0-9-]+[0-9]"
#: A number of a value in groups, and how many of them a value can have: the digits of the longest card.
_NUMBER, GROUPS = r"[+(]*+[0-9][0-9().+/-]*+", 19
#: What could hold identifiers: runs of numbers, and tokens with a digit or an at sign.  Every base
#: span has one of the two, and an instance has the shape of a seed, so no other token can be one.
UNIT = (
    r"(?<![^\x20\x09-\x0D])(?:(?:%s\x20){1,%d}%s[,;:!?]*+(?![^\x20\x09-\x0D])|[^\x20\x09-\x0D0-9@]*+[0-9@][^\x20\x09-\x0D]*+)"
    % (_NUMBER, GROUPS - 1, _NUMBER)
)


def _digits(value: Column) -> Column:
    return F.regexp_replace(value, "[^0-9]", "")


def luhn(digits: Column) -> Column:
    """Whether the digits pass the check: every second one from the right doubled."""
    n = F.char_length(digits)

    def value(i: Column) -> Column:
        d = F.ascii(F.substr(digits, i, F.lit(1))) - 48
        double = (n - i) % 2 == 1
        return F.when(~double, d).when(d > 4, 2 * d - 9).otherwise(2 * d)

    return F.aggregate(F.sequence(F.lit(1), n), F.lit(0), lambda acc, i: acc + value(i)) % 10 == 0


def _ip_ok(value: Column) -> Column:
    part = F.split(value, r"\.", -1)
    return F.forall(part, lambda p: F.coalesce(p.try_cast("int") <= 255, F.lit(False)))


def _card_ok(value: Column) -> Column:
    d = _digits(value)
    return F.when(F.char_length(d).between(13, 19), luhn(d)).otherwise(F.lit(False))


def base_spans(text: Column) -> Column:
    """Spans of the fixed formats, by kind as listed, then start."""
    digit = text.rlike("[0-9]")
    return F.concat(
        spans.find(text, EMAIL, "email", 0, None, F.contains(text, F.lit("@"))),
        spans.find(text, IP, "ip", 1, _ip_ok, text.rlike(r"[0-9]\.[0-9]")),
        spans.find(text, CARD, "card", 2, _card_ok, digit),
        spans.find(text, PHONE, "phone", 3, lambda m: F.char_length(_digits(m)).between(9, 15), text.rlike(r"\+[0-9]")),
    )


def _shape(token: Column) -> Column:
    """Runs of digits as 9, of letters as a; other characters stand."""
    return F.regexp_replace(F.regexp_replace(token, r"\p{L}+", "a"), "[0-9]+", "9")


def _units(text: Column) -> Column:
    """Matches of UNIT: start, tokens, and the word before."""
    none = F.expr("cast(array() as array<struct<start:int,before:string,tokens:array<string>>>)")

    def last_word(piece: Column) -> Column:
        return F.substring_index(F.rtrim(F.translate(piece, "\t\n\x0b\x0c\r", "     ")), " ", -1)

    def units(p: Column) -> Column:
        starts = spans.running(F.transform(p, lambda x: F.char_length(x)))

        def unit(x: Column, i: Column) -> Column:
            # Between two matches there is at least a blank; if nothing else, the word before is the last match's.
            ahead = last_word(F.get(p, i - 1))
            word = F.when(ahead != "", ahead).when(i > 1, last_word(F.get(p, i - 2))).otherwise(F.lit(""))
            return F.struct(x["at"].alias("start"), word.alias("before"), F.split(x["p"], " ", -1).alias("tokens"))

        both = F.zip_with(p, starts, lambda x, at: F.struct(x.alias("p"), at.alias("at")))
        # Pieces in between are dropped before their words are looked at.
        kept = F.filter(F.transform(both, lambda x, i: F.struct(x.alias("x"), i.alias("i"))), lambda x: x["i"] % 2 == 1)
        return F.transform(kept, lambda x: unit(x["x"], x["i"]))

    found = spans.named(spans.pieces(text, UNIT), lambda p: F.when(F.size(p) > 1, units(p)).otherwise(none))
    return F.when(text.rlike("[0-9@]"), found).otherwise(none)


def _occurrences(units: Column, base: Column) -> Column:
    """Every run of tokens within each unit: a seed if a base span needs just these tokens.

    Runs that cut or outgrow a base span are left out.
    """

    def runs(u: Column) -> Column:
        tokens, n = u["tokens"], F.size(u["tokens"])

        def run(i: Column, j: Column) -> Column:
            ahead = F.array_join(F.slice(tokens, F.lit(1), i), " ")
            value = F.array_join(F.slice(tokens, i + 1, j - i + 1), " ")
            start = u["start"] + F.char_length(ahead) + F.when(i > 0, 1).otherwise(0)
            return F.struct(
                start.alias("start"), (start + F.char_length(value)).alias("end"), value.alias("value"),
                F.when(i > 0, F.get(tokens, i - 1)).otherwise(u["before"]).alias("before"),
                (start + F.char_length(F.get(tokens, i))).alias("a"),
                (start + F.char_length(value) - F.char_length(F.get(tokens, j))).alias("b"),
            )

        return F.flatten(F.transform(F.sequence(F.lit(0), n - 1), lambda i: F.transform(F.sequence(i, n - 1), lambda j: run(i, j))))

    def named(x: Column, base: Column) -> Column:
        exact = F.exists(base, lambda s: (x["start"] <= s["start"]) & (s["start"] < x["a"]) & (x["b"] < s["end"]) & (s["end"] <= x["end"]))
        return F.struct(
            x["start"].alias("start"), F.lit("context").alias("kind"), x["end"].alias("end"), F.xxhash64(x["value"]).alias("inst"),
            F.xxhash64(F.lower(x["before"]), _shape(x["value"])).alias("pat"), exact.alias("seed"),
            (exact | ~spans.overlaps(base, x["start"], x["end"])).alias("ok"),
        )

    def of_unit(u: Column, blocks: Column) -> Column:
        end = u["start"] + F.char_length(F.array_join(u["tokens"], " "))
        return spans.named(spans.near(blocks, u["start"], end), lambda b: F.filter(F.transform(runs(u), lambda x: named(x, b)), lambda x: x["ok"]))

    return spans.named(spans.blocked(base), lambda blocks: F.flatten(F.transform(units, lambda u: of_unit(u, blocks))))


def scan(docs: DataFrame, rounds: int = 3, min_support: int = 5, min_precision: float = 0.8, threshold: float = 0.9) -> DataFrame:
    """Personal data in every whole text: doc_id, _gw_row, base and found spans.

    ``base`` are the fixed formats.  Occurrences are tokens with a digit or an at sign, and
    runs of up to ``GROUPS`` numbers with one space between; their values are the instances of
    a graph, and an occurrence's pattern is the word before it with the shape of the value.
    Instances that base spans cover are seeds with score 1, all others start at 0.
    In each round a pattern scores the mean score of its different instances if at
    least ``min_support`` of them are good, and an instance scores its best pattern of at
    least ``min_precision``; rounds only join aggregated counts.  ``found`` are occurrences
    outside base spans whose instance reaches ``threshold`` and whose own pattern is
    good.  An instance has the shape of a seed: values of a shape that no base span has (plain
    user names) are not found.  Null and empty texts have no spans; repeated rows are scanned alike.
    """
    text = text_or_empty()
    rows = docs.select("doc_id", F.xxhash64(text).alias("_gw_row"), _units(text).alias("_gw_units"), base_spans(text).alias("base"))
    rows = cut(rows.select("doc_id", "_gw_row", "base", _occurrences(F.col("_gw_units"), F.col("base")).alias("occ")))
    edges = cut(
        rows.select(F.explode("occ").alias("o")).groupBy(F.col("o.pat").alias("pat"), F.col("o.inst").alias("inst"))
        .agg(F.max("o.seed").alias("seed"))
    )
    scores = edges.groupBy("inst").agg(F.max(F.col("seed").cast("double")).alias("score"))
    for _ in range(rounds):
        good = (
            edges.join(scores, "inst").groupBy("pat")
            .agg(F.avg("score").alias("mean"), F.sum((F.col("score") >= threshold).cast("int")).alias("support"))
            .where((F.col("support") >= min_support) & (F.col("mean") >= min_precision))
        )
        learned = edges.join(good, "pat").groupBy("inst").agg(F.max("mean").alias("by_pattern"))
        seeds = edges.groupBy("inst").agg(F.max(F.col("seed").cast("double")).alias("own"))
        scores = cut(
            seeds.join(learned, "inst", "left").select("inst", F.greatest("own", F.coalesce("by_pattern", F.lit(0.0))).alias("score"))
        )
        patterns = good.select(F.col("pat").alias("_gw_pat"))
    instances = scores.where(F.col("score") >= threshold).select(F.col("inst").alias("_gw_inst"))
    fresh = rows.select("doc_id", "_gw_row", F.explode(F.array_distinct("occ")).alias("o")).where(~F.col("o.seed"))
    fresh = (
        fresh.join(patterns, F.col("o.pat") == F.col("_gw_pat"), "left_semi")
        .join(instances, F.col("o.inst") == F.col("_gw_inst"), "left_semi")
        .groupBy(F.col("doc_id").alias("_gw_i"), F.col("_gw_row").alias("_gw_r"))
        .agg(F.array_sort(F.collect_set(F.struct("o.start", "o.kind", "o.end"))).alias("_gw_found"))
    )
    out = rows.join(fresh, F.col("doc_id").eqNullSafe(F.col("_gw_i")) & (F.col("_gw_row") == F.col("_gw_r")), "left")
    none = F.expr("cast(array() as array<struct<start:int,kind:string,end:int>>)")
    return out.select("doc_id", "_gw_row", "base", F.coalesce("_gw_found", none).alias("found"))
