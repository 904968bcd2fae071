"""SimHash fingerprints and their links within a Hamming distance, filtered on a ring of segments."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import cut, text_or_empty
from .components import connected_components

SEED = 42


def fingerprint(text: str | None, words: int = 3) -> int:
    """64-bit SimHash of the word shingles of a text; 0 if it has no words."""
    import xxhash

    w = (text or "").encode("utf-8", "surrogatepass").lower().split()
    if not w:
        return 0
    digest = xxhash.xxh64_intdigest
    if len(w) <= words:
        shingles = [b" ".join(w)]
    else:
        buf = b" ".join(w)
        ends = np.cumsum([len(x) + 1 for x in w]) - 1
        starts = np.concatenate(([0], ends[:-1] + 1))
        n = len(w) - words + 1
        shingles = [buf[a:b] for a, b in zip(starts[:n].tolist(), ends[words - 1 :].tolist())]
    h = np.fromiter((digest(s, SEED) for s in shingles), np.uint64, len(shingles))
    ones = np.zeros(64, np.int64)
    for at in range(0, len(h), 65_536):
        block = h[at : at + 65_536].view(np.uint8).reshape(-1, 8)
        ones += np.unpackbits(block, axis=1, bitorder="little").sum(0, dtype=np.int64)
    bits = np.packbits(2 * ones > len(h), bitorder="little")
    return int(bits.view(np.uint64)[0])


def with_fingerprints(docs: DataFrame, words: int = 3) -> DataFrame:
    """doc_id, _gw_row (hash of the text), fp (the 64 bits as a signed long) of every row."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            fps = [fingerprint(t, words) for t in b.column(2).to_pylist()]
            fp = np.array(fps, np.uint64).view(np.int64) if fps else np.empty(0, np.int64)
            yield pa.RecordBatch.from_arrays(
                [b.column(0), b.column(1), pa.array(fp)], names=["doc_id", "_gw_row", "fp"]
            )

    d = docs.select("doc_id", F.xxhash64(text_or_empty()).alias("_gw_row"), text_or_empty().alias("text"))
    return d.mapInArrow(run, f"doc_id {dict(docs.dtypes)['doc_id']}, _gw_row long, fp long")


def _segment(fp: Column, i: int, m: int) -> Column:
    width = 64 // m
    return F.shiftrightunsigned(fp, width * (i % m)).bitwiseAND((1 << width) - 1)


def _exact_run(m: int, distance: int) -> int:
    """Length of the chains whose budget, length * distance / m, is below one."""
    return -(-m // distance) - 1 if distance else m


def ring_ok(turned: Column, m: int, distance: int) -> Column:
    """Whether the differing bits, turned so that the chain starts at bit 0, obey every budget.

    A chain of n segments may differ in n * distance / m bits.  Of chains with the same whole
    budget, the longest decides.
    """
    ok, width = F.lit(True), 64 // m
    for n in range(1, m + 1):
        budget = n * distance // m
        if n == m or (n + 1) * distance // m > budget:
            mask = (1 << (width * n)) - 1
            part = turned if n == m else turned.bitwiseAND(F.lit(mask))
            ok = ok & (F.bit_count(part) <= budget)
    return ok


def ring_links(fps: DataFrame, distance: int = 3, segments: int = 16) -> DataFrame:
    """All pairs u < v of different fingerprints that differ in at most ``distance`` bits.

    ``fps`` has one column ``fp``, each value once.  The 64 bits are a ring of equal segments.  If
    two values differ in at most ``distance`` bits, then from some segment on, every chain of n
    consecutive segments differs in at most n * distance / segments bits.  Short chains have a
    budget below one, so those segments are equal; the chain of twice that length has a
    budget of one, so one of the halves of its second part is equal too.  Both make the join
    key, for each start and each half; the whole chain is then checked, and last the distance.
    With 16 segments a key has 30 bits, so pairs that meet by chance stay few for 10**10 values.
    """
    run = _exact_run(segments, distance)
    if (2 * run * distance) // segments > 1:
        raise ValueError("the second half of the chain may differ in more than one bit")
    width = 64 // segments
    keys = []
    for at in range(segments):
        exact = F.lit(0).cast("long")
        for n in range(run):
            exact = exact + F.shiftleft(_segment(F.col("fp"), at + n, segments), width * n)
        rest = F.lit(0).cast("long")
        for n in range(run):
            rest = rest + F.shiftleft(_segment(F.col("fp"), at + run + n, segments), width * n)
        low = (run * width + 1) // 2
        for half, part in enumerate((rest.bitwiseAND((1 << low) - 1), F.shiftrightunsigned(rest, low))):
            keys.append(F.struct(F.lit(2 * at + half).cast("short").alias("t"), exact.alias("e"), part.alias("p")))
    # A narrow table lies in few files, and each value makes many rows: deal the values out first.
    parts = int(fps.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    rows = fps.repartition(parts, "fp").select("fp", F.explode(F.array(*keys)).alias("k")).select(
        "fp", F.col("k.t").alias("t"), F.xxhash64("k.t", "k.e", "k.p").alias("key")
    )
    other = rows.select(F.col("fp").alias("v"), "key", F.col("t").alias("t2"))
    # Sizes of small files promise a table that fits the driver, but each value makes 2 * segments rows.
    met = rows.join(other.hint("merge"), "key").where((F.col("fp") < F.col("v")) & (F.col("t") == F.col("t2")))
    x = F.col("fp").bitwiseXOR(F.col("v"))
    met = met.select(F.col("fp").alias("u"), "v", x.alias("x"), (F.floor(F.col("t") / 2) * width).cast("int").alias("s"))
    turned = F.expr("shiftrightunsigned(x, s) | shiftleft(x, (64 - s) % 64)")
    return met.where(ring_ok(turned, segments, distance)).where(F.bit_count("x") <= distance).select("u", "v").distinct()


def near_groups(docs: DataFrame, distance: int = 3, words: int = 3, segments: int = 16) -> DataFrame:
    """Per row of ``docs``: doc_id, _gw_row, fp, component_id, _gw_root.

    ``component_id`` is the smallest doc_id of all documents reachable over links of at most
    ``distance`` differing bits, itself included.  Texts without words have the fingerprint
    zero, and rows with equal fingerprints are linked, so copies become one value before any join;
    a group of copies never forms pairs.  A null doc_id does not count as smallest unless the
    whole component has none.
    """
    prints = cut(with_fingerprints(docs, words))
    values = cut(prints.groupBy("fp").agg(F.min("doc_id").alias("least")))
    links = ring_links(values.select("fp"), distance, segments)
    roots = connected_components(links)
    # Rows grow with the documents, while their files can be far smaller: nothing here goes through the driver.
    named = values.join(roots.hint("merge"), F.col("fp") == F.col("node"), "left").select(
        "fp", "least", F.coalesce("root", "fp").alias("root")
    )
    least = named.groupBy("root").agg(F.min("least").alias("component_id"))
    by_fp = named.select("fp", "root").join(least.hint("merge"), "root").select(F.col("fp").alias("_gw_fp"), "component_id", F.col("root").alias("_gw_root"))
    return prints.join(by_fp.hint("merge"), F.col("fp") == F.col("_gw_fp")).select("doc_id", "_gw_row", "fp", "component_id", "_gw_root")


def keep_one(docs: DataFrame, **how) -> DataFrame:
    """One row of ``docs`` for each group: its smallest doc_id, and of rows with that id one."""
    groups = near_groups(docs, **how)
    order = F.struct(F.col("doc_id").isNull().alias("null"), "doc_id", "_gw_row")
    # A component is named by its smallest doc_id; that id's rows may lie in several components.
    chosen = groups.groupBy("component_id", "_gw_root").agg(F.min(order).alias("o")).select(
        F.col("o.doc_id").alias("_gw_i"), F.col("o._gw_row").alias("_gw_r")
    )
    d = docs.withColumn("_gw_row", F.xxhash64(text_or_empty()))
    kept = d.join(chosen.hint("merge"), d["doc_id"].eqNullSafe(F.col("_gw_i")) & (d["_gw_row"] == F.col("_gw_r")), "left_semi")
    nth = Window.partitionBy("doc_id", "_gw_row").orderBy(F.lit(1))
    return kept.withColumn("_gw_nth", F.row_number().over(nth)).where(F.col("_gw_nth") == 1).select(*[d[c] for c in docs.columns])


def hex_of(fp: Column) -> Column:
    return F.lower(F.lpad(F.hex(fp), 16, "0"))
