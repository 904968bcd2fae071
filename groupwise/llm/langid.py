"""Language identification by hyperdimensional profiles of letter n-grams."""

from __future__ import annotations

import unicodedata
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

DIM = 1024
GRAM = 3
SEED = 20240131
#: Texts of one dense block of n-gram counts.
BLOCK = 256


@lru_cache(maxsize=1)
def _letters() -> np.ndarray:
    """Whether each code point is a letter."""
    return np.fromiter((unicodedata.category(chr(c))[0] == "L" for c in range(0x110000)), bool, 0x110000)


@lru_cache(maxsize=4096)
def _letter_vector(code: int) -> np.ndarray:
    """The random +1/-1 vector of a letter, fixed by its code point; 0 is the gap between words."""
    bits = np.random.Generator(np.random.Philox(key=[SEED, code])).integers(0, 2, DIM, np.int8)
    return (2 * bits - 1).astype(np.int8)


def gram_codes(text: str) -> tuple[np.ndarray, np.ndarray, bool]:
    """Codes and counts of the letter n-grams of the whole text, and whether it has a letter.

    Letters are lower-cased; each run of other characters is one gap, also at both ends.  Words of
    capitals only are lower-cased like all others.
    """
    cps = np.frombuffer(text.lower().encode("utf-32-le", "surrogatepass"), np.uint32)
    is_letter = _letters()[cps] if len(cps) else np.empty(0, bool)
    if not is_letter.any():
        return np.empty(0, np.uint64), np.empty(0, np.int64), False
    s = np.where(is_letter, cps, 0)
    keep = np.ones(len(s), bool)
    keep[1:] = (s[1:] != 0) | (s[:-1] != 0)
    s = s[keep].astype(np.uint64)
    gap = np.zeros(1, np.uint64)
    s = np.concatenate([gap] * bool(s[0] != 0) + [s] + [gap] * bool(s[-1] != 0))
    code = s[: len(s) - GRAM + 1]
    for i in range(1, GRAM):
        code = (code << np.uint64(21)) | s[i : len(s) - GRAM + 1 + i]
    grams, n = np.unique(code, return_counts=True)
    return grams, n, True


def gram_vectors(codes: np.ndarray) -> np.ndarray:
    """Bound vectors of n-grams: each letter vector rotated by its place, all multiplied."""
    out = np.ones((len(codes), DIM), np.int8)
    for i in range(GRAM):
        place = GRAM - 1 - i
        letters, index = np.unique((codes >> np.uint64(21 * place)) & np.uint64((1 << 21) - 1), return_inverse=True)
        table = np.stack([np.roll(_letter_vector(int(c)), place) for c in letters])
        out *= table[index]
    return out


def bundles(texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """Document vectors, the sums of their n-gram vectors, and whether each has a letter."""
    parts = [gram_codes(t) for t in texts]
    has = np.array([p[2] for p in parts], bool)
    out = np.zeros((len(texts), DIM), np.float32)
    if has.any():
        codes, at = np.unique(np.concatenate([p[0] for p in parts]), return_inverse=True)
        doc = np.repeat(np.arange(len(texts)), [len(p[0]) for p in parts])
        n = np.concatenate([p[1] for p in parts]).astype(np.float32)
        for lo in range(0, len(codes), 8192):  # bounded whatever the alphabet
            own = (at >= lo) & (at < lo + 8192)
            block = np.zeros((len(texts), min(8192, len(codes) - lo)), np.float32)
            block[doc[own], at[own] - lo] = n[own]
            out += block @ gram_vectors(codes[lo : lo + 8192]).astype(np.float32)
    return out, has


def train(docs: DataFrame) -> dict[str, np.ndarray]:
    """Language prototypes from the text and non-null ``lang`` of all rows of ``docs``.

    Each document adds its vector at length one, so long texts do not outweigh others.  Tasks
    bundle what they read; the driver gets one vector per language and task.
    """
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums: dict[str, np.ndarray] = {}
        for b in batches:
            texts, langs = b.column(0).to_pylist(), np.array(b.column(1).to_pylist(), object)
            for lo in range(0, len(texts), BLOCK):
                v, has = bundles(texts[lo : lo + BLOCK])
                v = v[has] / np.linalg.norm(v[has], axis=1, keepdims=True)
                own = langs[lo : lo + BLOCK][has]
                for name in set(own.tolist()):
                    sums[name] = sums.get(name, 0) + v[own == name].sum(0, dtype=np.float64)
        if sums:
            yield pa.RecordBatch.from_arrays(
                [pa.array(list(sums)), pa.array([x.tolist() for x in sums.values()], pa.list_(pa.float64()))], names=["lang", "v"]
            )

    labelled = docs.where(F.col("lang").isNotNull() & F.col("text").isNotNull()).select("text", "lang")
    parts = labelled.mapInArrow(run, "lang string, v array<double>")
    # Elementwise sums, so the driver holds one vector for each language only.
    whole = parts.select("lang", F.posexplode("v").alias("i", "x")).groupBy("lang", "i").agg(F.sum("x").alias("x"))
    whole = whole.groupBy("lang").agg(F.array_sort(F.collect_list(F.struct("i", "x"))).alias("v"))
    sums = {r["lang"]: np.array([x["x"] for x in r["v"]]) for r in whole.collect()}
    return {k: v / np.linalg.norm(v) for k, v in sorted(sums.items()) if np.linalg.norm(v) > 0}


def predict(docs: DataFrame, prototypes: dict[str, np.ndarray]) -> DataFrame:
    """The rows of ``docs`` with lang_pred, score and margin (which replace columns so named).

    The language whose prototype has the largest cosine with the document vector; ties go to the
    first name.  ``score`` is that cosine, at least 0; ``margin`` is its lead on the second.
    ``und`` with score 0 if the text is null or has no letter, or nothing was learned.
    """
    names = list(prototypes)
    matrix = np.stack([prototypes[k] for k in names]).astype(np.float32) if names else np.zeros((0, DIM), np.float32)
    shared = docs.sparkSession.sparkContext.broadcast((names, matrix))

    own = [c for c in docs.columns if c not in ("lang_pred", "score", "margin")]
    at = own.index("text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names, matrix = shared.value
        for b in batches:
            texts = [t or "" for t in b.column(at).to_pylist()]
            pred, score, margin = ["und"] * len(texts), np.zeros(len(texts)), np.zeros(len(texts))
            for lo in range(0, len(texts) if names else 0, BLOCK):
                v, has = bundles(texts[lo : lo + BLOCK])
                norm = np.maximum(np.linalg.norm(v, axis=1, keepdims=True), 1e-9)
                cos = (v / norm) @ matrix.T
                best = cos.argmax(1)
                rest = np.sort(np.concatenate([np.full((len(cos), 1), -1, np.float32), cos], 1), 1)[:, -2]
                for i in np.flatnonzero(has):
                    pred[lo + i] = names[best[i]]
                    score[lo + i] = min(1.0, max(0.0, round(float(cos[i, best[i]]), 4)))
                    margin[lo + i] = round(float(cos[i, best[i]] - rest[i]), 4)
            yield pa.RecordBatch.from_arrays(
                [*b.columns, pa.array(pred, pa.string()), pa.array(score), pa.array(margin)],
                names=[*own, "lang_pred", "score", "margin"],
            )

    schema = T.StructType([*docs.select(*own).schema.fields, T.StructField("lang_pred", T.StringType()), T.StructField("score", T.DoubleType()), T.StructField("margin", T.DoubleType())])
    return docs.select(*own).mapInArrow(run, schema)


def known_only(docs: DataFrame, prototypes: dict[str, np.ndarray], least: float = 0.0) -> DataFrame:
    """The rows of ``docs`` whose text has letters and resembles some learned language.

    A document is rejected if it is ``und`` or its cosine is not above ``least``.  Where nothing could be
    learned, all rows stay.
    """
    if not prototypes:
        return docs
    aside = {c: f"_gw_{c}" for c in ("lang_pred", "score", "margin") if c in docs.columns}
    seen = predict(docs.withColumnsRenamed(aside), prototypes)
    kept = seen.where((F.col("lang_pred") != "und") & (F.col("score") > least))
    return kept.select(*[F.col(f"`{aside.get(c, c)}`").alias(c) for c in docs.columns])


def held_out() -> Column:
    """Whether a document is kept from training."""
    return F.coalesce(F.crc32(F.col("doc_id").cast("string")) % 4 == 2, F.lit(False))
