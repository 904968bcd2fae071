"""Secret scanning: fixed formats, and character Markov models of random strings and identifiers.

Everything is a DataFrame expression; no Python runs on the executors.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import spans
from .common import cut, text_or_empty

KINDS = ("assign", "access", "hex")
#: Characters that the models tell apart; a string starts and ends with the first.
ALPHABET = " ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/_=-"
#: Fixed patterns of the base rules.
ASSIGN = r"""(?i)(?:password|passwd|secret|token|api_?key)["']?\x20*+[:=]\x20*+["']?[A-Za-z0-9+/_.=-]+"""
ASSIGN_KEY = r"""(?i)^(?:password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?"""
ACCESS = "AKIA[A-Z0-9]+"
HEX = "[0-9a-f]{32,}+"
#: Where a letter meets a digit; a run of key characters without such a place is a name of words and numbers.
MIXED = "[A-Za-z][0-9]|[0-9][A-Za-z]"


def base_spans(text: Column) -> Column:
    """Spans of the fixed formats, by start, then kind as listed."""
    found = F.concat(
        spans.find(text, ASSIGN, "assign", 0, lambda m: F.char_length(F.regexp_replace(m, ASSIGN_KEY, "")) >= 8,
                   text.rlike(r"[:=]")),
        spans.find(text, ACCESS, "access", 1, lambda m: F.char_length(m) >= 16, F.contains(text, F.lit("AKIA"))),
        spans.find(text, HEX, "hex", 2, None, text.rlike("[0-9a-f]{32}")),
    )
    return F.array_sort(F.transform(found, lambda s: F.struct(s["start"].alias("start"), s["ord"].alias("ord"), s["end"].alias("end"), s["kind"].alias("kind"), s["value"].alias("value"))))


def _pairs(value: Column) -> Column:
    """Codes of the neighbouring characters of a value, its ends included."""
    n = len(ALPHABET)
    chars = F.split(F.concat(F.lit(" "), value, F.lit(" ")), "", -1)  # split once: a run can be long
    places = F.transform(F.filter(chars, lambda c: c != ""), lambda c: F.greatest(F.instr(F.lit(ALPHABET), c) - 1, F.lit(0)))
    pairs = F.char_length(value) + 1
    return F.zip_with(
        F.slice(places, F.lit(1), pairs), F.slice(places, F.lit(2), pairs), lambda a, b: (a * n + b).cast("int")
    )


def candidates(docs: DataFrame, min_length: int) -> DataFrame:
    """doc_id, _gw_row, base, and the strings of other texts that a random secret could be."""
    text = text_or_empty()
    base = docs.select("doc_id", F.xxhash64(text).alias("_gw_row"), base_spans(text).alias("base"), text.alias("_gw_text"))
    long_run = "[A-Za-z0-9+/_=-]{%d,}+" % min_length
    found = spans.find(F.col("_gw_text"), long_run, "markov", len(KINDS), None, F.col("_gw_text").rlike("[A-Za-z0-9+/_=-]{%d}" % min_length))
    kept = spans.named(spans.blocked(F.col("base")), lambda b: F.filter(found, lambda s: ~spans.overlaps(spans.near(b, s["start"], s["end"]), s["start"], s["end"])))
    return base.select("doc_id", "_gw_row", "base", kept.alias("cand"))


def train(labelled: DataFrame, smoothing: float = 0.5, backoff: float = 8.0) -> list[float]:
    """Log-likelihood ratio, random over ordinary, of each pair of neighbouring characters.

    ``labelled`` has ``value`` and ``random`` (boolean), one row per different sample.  Two models of
    first order are counted by partially aggregated sums; the driver gets one number per pair
    of the fixed alphabet, whatever the corpus.  Rare rows lean on the frequencies of
    single characters.
    """
    n = len(ALPHABET)
    counts = (
        labelled.select("random", F.explode(_pairs(F.col("value"))).alias("pair"))
        .groupBy("random", "pair").agg(F.count(F.lit(1)).alias("n"))
    )
    seen = {True: [0] * (n * n), False: [0] * (n * n)}
    for r in counts.collect():
        seen[r["random"]][r["pair"]] += r["n"]

    def logs(table: list[int]) -> list[float]:
        single = [sum(table[b::n]) + smoothing for b in range(n)]
        rows = [sum(table[a * n : (a + 1) * n]) for a in range(n)]
        share = [x / sum(single) for x in single]
        return [math.log((table[a * n + b] + backoff * share[b]) / (rows[a] + backoff)) for a in range(n) for b in range(n)]

    return [round(x - y, 6) for x, y in zip(logs(seen[True]), logs(seen[False]))]


def llr(value: Column, model: list[float]) -> Column:
    """Mean log-likelihood ratio of the character pairs of a value."""
    total = F.aggregate(_pairs(value), F.lit(0.0), lambda acc, p: acc + F.get(F.lit(model), p))
    return total / (F.char_length(value) + 1)


def scan(docs: DataFrame, threshold: float = 0.5, min_length: int = 20) -> DataFrame:
    """Secrets in every whole text: doc_id, _gw_row, base and found spans.

    ``base`` are the fixed formats.  ``found`` are other runs of key characters of at least
    ``min_length``, with a digit and a letter, whose mean log-likelihood ratio reaches
    ``threshold``.  Training samples are taken from the corpus itself: values of the base
    spans with both a digit and a letter are labelled random, so a dictionary word behind ``password=`` is
    not; long runs whose parts are each letters or digits only, as in names and paths with numbers, are
    labelled ordinary.  Each different value counts once.  Without samples of both kinds nothing is found.  A run of any length is
    scored by all its characters.  Null and empty texts have no spans; repeated rows are scanned alike.
    """
    rows = cut(candidates(docs, min_length))
    positive = rows.select(F.explode("base").alias("s")).select(
        F.regexp_replace("s.value", ASSIGN_KEY, "").alias("value"), F.lit(True).alias("random")
    ).where(F.col("value").rlike("[0-9]") & F.col("value").rlike("[A-Za-z]"))
    negative = rows.select(F.explode("cand").alias("s")).where(~F.col("s.value").rlike(MIXED)).select(
        F.col("s.value").alias("value"), F.lit(False).alias("random")
    )
    samples = positive.unionByName(negative).distinct()
    model = train(samples)
    good = F.filter("cand", lambda s: s["value"].rlike("[0-9]") & s["value"].rlike("[A-Za-z]"))
    found = F.filter(good, lambda s: llr(s["value"], model) >= threshold) if any(model) else F.slice(good, 1, 0)
    return rows.select("doc_id", "_gw_row", "base", found.alias("found"))
