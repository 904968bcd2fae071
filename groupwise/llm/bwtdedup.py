"""Exact substring deduplication: Burrows-Wheeler transforms of shards, merged by refining an interleave."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import RollingHash, cut, release, running, sliding_min, text_or_empty
from .decontam import suffix_array

LENGTH = 100
#: Bytes of the grams whose least hash names a window.
GRAM = 20
#: Bytes of text in a pass of the scan, in a shard and in a bucket, whose arrays fit into a core's cache.
PASS, SHARD, BUCKET = 1 << 20, 1 << 17, 1 << 19
#: Different regions of one anchor above which its windows part ways: a bucket stays small.
HOT = 20_000
#: Copies from which a region is frequent, and how many frequent ones there can be.
LOTS, SHARES = 10_000, 100_000
_LOW = np.uint64(0xFFFFFF)
#: A byte that UTF-8 never has ends each region; symbols in a 64-bit word.
END, PACKED = 0xFF, 8


# ---- candidate regions -------------------------------------------------------------------------


def anchors_of(raw: np.ndarray, offsets: np.ndarray, length: int, roll: RollingHash):
    """Windows of ``length`` bytes, in runs that share their anchor.

    The anchor of a window is its leftmost gram of least hash, so equal windows have equal
    anchors.  Returns anchor hash, hash of the whole run, document, first start, number of starts.
    """
    none = np.empty(0, np.uint64), np.empty(0, np.uint64), np.empty(0, np.int64), np.empty(0, np.int64), np.empty(0, np.int64)
    n = len(raw) - length + 1
    if n <= 0:
        return none
    p = roll.prefix(raw)
    h = roll.windows_of(p, GRAM)
    key = (h & ~_LOW) | np.arange(len(h), dtype=np.uint64)
    at = (sliding_min(key, length - GRAM + 1) & _LOW).astype(np.int64)
    edge = np.zeros(n + 1, np.int32)
    last = np.maximum(offsets[1:] - length + 1, offsets[:-1])
    np.add.at(edge, np.minimum(offsets[:-1], n), 1)
    np.add.at(edge, np.minimum(last, n), -1)
    starts = np.flatnonzero(np.cumsum(edge[:n]) > 0)
    if not len(starts):
        return none
    a = at[starts]
    first = np.flatnonzero(np.concatenate(([True], (np.diff(starts) != 1) | (np.diff(a) != 0))))
    s0 = starts[first]
    count = np.diff(np.append(first, len(starts)))
    doc = np.searchsorted(offsets, s0, "right") - 1
    return h[a[first]], roll.ranges(p, s0, s0 + count - 1 + length), doc, s0 - offsets[doc], count


def pack(row: np.ndarray, start: np.ndarray, count: np.ndarray) -> np.ndarray:
    """26 bits of the text's hash, 31 of the start (no string of Spark is longer), 7 of the number of starts."""
    return ((row.view(np.uint64) >> np.uint64(38)) << np.uint64(38) | start.astype(np.uint64) << np.uint64(7) | count.astype(np.uint64)).view(np.int64)


#: The packed fields: shifts and masks.
ROW_AT, START_AT, START_MASK, COUNT_MASK = 38, 7, (1 << 31) - 1, 127


def _row(c: Column) -> Column:
    """The 26 bits of a text's hash that locations carry."""
    return F.shiftrightunsigned(F.xxhash64(c), ROW_AT)


def _scan(docs: DataFrame, length: int) -> DataFrame:
    """anchor, region, doc_id, loc of all runs of windows of all documents."""

    def passes(lens: np.ndarray) -> Iterator[tuple[int, int]]:
        at, size = 0, 0
        for i, n in enumerate(lens.tolist()):
            if size and size + n > PASS:
                yield at, i
                at, size = i, 0
            size += n
        if len(lens) > at:
            yield at, len(lens)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        roll = RollingHash()
        for b in batches:
            texts = b.column(2)
            rows = b.column(1).to_numpy(zero_copy_only=False)
            off = np.frombuffer(texts.buffers()[1], np.int32)[texts.offset : texts.offset + len(b) + 1].astype(np.int64) if len(b) else np.zeros(1, np.int64)
            data = np.frombuffer(texts.buffers()[2], np.uint8) if texts.buffers()[2] is not None else np.empty(0, np.uint8)
            for lo, hi in passes(np.diff(off)):
                end = off[hi]
                # A pass holds whole documents, or a part of one long document with an overlap.
                for start in range(off[lo], max(end, off[lo] + 1), PASS if hi == lo + 1 else 1 << 62):
                    stop = min(end, start + PASS + length - 1) if hi == lo + 1 else end
                    local = np.array([0, stop - start]) if hi == lo + 1 else off[lo : hi + 1] - off[lo]
                    anchor, region, doc, s0, n = anchors_of(data[start:stop], local, length, roll)
                    if len(anchor):
                        s0 = s0 + (start - off[lo] if hi == lo + 1 else 0)
                        take = pa.array(doc + lo)
                        yield pa.RecordBatch.from_arrays(
                            [pa.array(anchor.view(np.int64)), pa.array(region.view(np.int64)), b.column(0).take(take), pa.array(pack(rows[doc + lo], s0, n))],
                            names=["anchor", "region", "doc_id", "loc"],
                        )

    d = docs.select("doc_id", F.xxhash64(text_or_empty()).alias("row"), text_or_empty().alias("text"))
    return d.mapInArrow(run, f"anchor long, region long, doc_id {dict(docs.dtypes)['doc_id']}, loc long")


# ---- transforms and their merge ----------------------------------------------------------------


def transform(symbols: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Suffix order, last column, LF map and first symbols of a shard that ends with END."""
    n = len(symbols)
    padded = np.concatenate((symbols, np.full(PACKED, END, np.uint8)))
    packed = np.zeros(n, np.uint64)
    for i in range(PACKED):
        packed = (packed << np.uint64(8)) | padded[i : i + n]
    order = suffix_array(packed, LENGTH, PACKED)
    place = np.empty(n, np.int32)
    place[order] = np.arange(n, dtype=np.int32)
    before = order - 1  # the first suffix wraps to the last, which is an end mark
    return order.astype(np.int32), symbols[before], place[before], packed[order]


def repeated_intervals(shards: list[np.ndarray], length: int) -> tuple[np.ndarray, np.ndarray]:
    """Suffixes whose first ``length`` symbols occur more than once, and the interval of each.

    The shards' sorted suffixes are first interleaved by the symbols that a word holds, as a merge of
    sorted runs.  The interleave is then refined by one symbol a round: every suffix hands its
    place, through the last column and the LF map of its shard, to the suffix one symbol
    longer, in the stable order of that symbol; no suffix is compared again.  Where the interval
    changes, a common prefix ends.  Intervals of one suffix are settled and leave the work, so
    the rounds cost what is still repeated.
    """
    parts = [transform(s) for s in shards]
    base = np.cumsum([0] + [len(s) for s in shards])
    last = np.concatenate([p[1] for p in parts])
    back = np.concatenate([p[2] + np.int32(o) for p, o in zip(parts, base)])
    where = np.concatenate([p[0] + np.int32(o) for p, o in zip(parts, base)])
    depth = min(PACKED, length)
    first = np.concatenate([p[3] for p in parts]) >> np.uint64(8 * (PACKED - depth))
    now = np.argsort(first, kind="stable").astype(np.int32)
    first = first[now]
    # Suffixes that end within these symbols are shorter than any window.
    ended = np.zeros(len(first), bool)
    for i in range(depth):
        ended |= ((first >> np.uint64(8 * i)) & np.uint64(255)) == END
    now, first = now[~ended], first[~ended]
    now, block = _keep_repeated(now, first[1:] != first[:-1], 1.0)
    for _ in range(length - depth):
        if not len(now):
            break
        c = last[now]
        # END sorts behind all symbols: what it would lengthen has no symbol before it.
        order = np.argsort(c, kind="stable")[: len(c) - np.count_nonzero(c == END)]
        now, block, c = back[now[order]], block[order], c[order]
        now, block = _keep_repeated(now, (block[1:] != block[:-1]) | (c[1:] != c[:-1]), 0.9)
    now, block = _keep_repeated(now, block[1:] != block[:-1], 1.0)
    return where[now], block


def _keep_repeated(now: np.ndarray, change: np.ndarray, share: float) -> tuple[np.ndarray, np.ndarray]:
    """The suffixes with the numbers of their intervals, without those alone in one.

    Lone suffixes may stay for a while, until no more than ``share`` of all would.
    """
    new = np.ones(len(now) + 1, bool)
    new[1 : max(1, len(now))] = change
    block = np.cumsum(new[:-1], dtype=np.int32)
    lone = new[:-1] & new[1:]
    if len(now) - np.count_nonzero(lone) <= share * len(now):
        return now[~lone], block[~lone]
    return now, block


def removed_starts(texts: list[bytes], doc_rank: np.ndarray, start: np.ndarray, length: int) -> tuple[np.ndarray, np.ndarray]:
    """Region and offset of every window that also starts earlier, given regions in any order."""
    sizes = np.array([len(t) + 1 for t in texts], np.int64)
    ends = np.cumsum(sizes)
    mark = bytes([END])
    symbols = np.frombuffer(mark.join(texts) + mark, np.uint8)
    shards, lo = [], 0
    while lo < len(texts):  # whole regions, about SHARD bytes
        begin = ends[lo] - sizes[lo]
        hi = max(lo + 1, int(np.searchsorted(ends, begin + SHARD)))
        shards.append(symbols[begin : ends[hi - 1]])
        lo = hi
    at, block = repeated_intervals(shards, length)
    region = np.searchsorted(ends, at, "right")
    offset = at - (ends[region] - sizes[region])
    place = start[region] + offset
    order = np.lexsort((place, doc_rank[region], block))
    if not len(order):
        return region, offset
    b, doc, place = block[order], doc_rank[region][order], place[order]
    new = np.concatenate(([True], b[1:] != b[:-1]))
    first = np.maximum.accumulate(np.where(new, np.arange(len(b)), 0))
    # A repeated row brings the same place again, which is no repeat.
    gone = order[(doc != doc[first]) | (place != place[first])]
    return region[gone], offset[gone]


# ---- the operator ------------------------------------------------------------------------------


def _spans_of_bucket(length: int):
    def run(table: pa.Table) -> pa.Table:
        texts = table.column("text").to_pylist()
        ids = table.column("doc_id").to_pylist()
        loc = table.column("loc").to_numpy().view(np.uint64)
        row = (loc >> np.uint64(ROW_AT)).astype(np.int64)
        start = ((loc >> np.uint64(START_AT)) & np.uint64(START_MASK)).astype(np.int64)
        pairs = sorted({(i is not None, i, r) for i, r in zip(ids, row.tolist())}, key=lambda x: (x[0], x[1] if x[0] else 0, x[2]))
        rank = {p: k for k, p in enumerate(pairs)}
        doc_rank = np.array([rank[(i is not None, i, r)] for i, r in zip(ids, row.tolist())], np.int64)
        region, offset = removed_starts(texts, doc_rank, start, length)
        order = np.lexsort((offset, region))
        region, offset = region[order], offset[order]
        first = np.flatnonzero(np.concatenate(([True], (np.diff(region) != 0) | (np.diff(offset) != 1)))) if len(region) else np.empty(0, np.int64)
        stop = np.append(first[1:], len(region)) - 1 if len(region) else first
        s = start[region[first]] + offset[first]
        e = start[region[first]] + offset[stop] + length
        return pa.table({"doc_id": table.column("doc_id").take(pa.array(region[first])), "row": pa.array(row[region[first]]), "start": pa.array(s), "end": pa.array(e)})

    return run


def repeated_spans(docs: DataFrame, length: int = LENGTH) -> DataFrame:
    """doc_id, row, start, end: byte spans of ``docs`` that earlier text covers."""
    id_type = dict(docs.dtypes)["doc_id"]
    grams = _scan(docs, length)
    often = grams.groupBy("anchor").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") > 1)
    often = cut(often.select(F.col("anchor").alias("a")))  # joined as a table, so that a frequent anchor can be split
    runs = cut(grams.join(often, F.col("anchor") == F.col("a"), "left_semi"))
    del grams, often
    release(docs.sparkSession)
    distinct = runs.groupBy("anchor", "region").agg(F.min(F.struct("doc_id", "loc")).alias("first"), F.count(F.lit(1)).alias("copies"))
    # Equal regions after the first are covered as a whole.
    d = cut(distinct.where(F.col("copies") > 1).select(F.col("anchor").alias("a"), F.col("region").alias("r"), "first", "copies"))
    start = F.shiftrightunsigned("loc", START_AT).bitwiseAND(START_MASK)
    count = F.col("loc").bitwiseAND(COUNT_MASK)
    same = (F.col("anchor") == F.col("a")) & (F.col("region") == F.col("r"))
    # Regions with more than a share of all runs are few: they go to the runs, which then need not meet in one task.
    lots = max(LOTS, runs.count() // SHARES)
    few = F.broadcast(d.where(F.col("copies") > lots))
    met = runs.join(few, same).unionByName(runs.join(few, same, "left_anti").join(d.where(F.col("copies") <= lots), same))
    copies = met.where(
        ~(F.col("doc_id").eqNullSafe(F.col("first.doc_id")) & (F.col("loc") == F.col("first.loc")))
    ).select("doc_id", F.shiftrightunsigned("loc", ROW_AT).alias("row"), start.alias("start"), (start + count + (length - 1)).alias("end"))
    # A window can only be shared by regions of one anchor.  Where an anchor has several different
    # regions, the first of each goes, with its text, through the transforms; a region that
    # is alone has no window that another one holds.
    several = distinct.groupBy("anchor").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") > 1).withColumnRenamed("anchor", "h")
    # Anchors fill buckets in turn, by the bytes of their regions.
    ahead = F.when(F.col("n") <= HOT, F.col("n")).otherwise(0) * (length + 42)
    several = cut(running(several, [F.col("h")], {"ahead": ahead}).select("h", "n", F.floor(F.col("ahead") / BUCKET).alias("bucket")))
    several = cut(distinct.join(several, F.col("anchor") == F.col("h")).select("bucket", "first.doc_id", "first.loc", (F.col("n") > HOT).alias("hot")))
    t = texts_of(docs)

    # A long document's runs come in shares, so that no row gathers them all.
    share = F.shiftrightunsigned(start, 24)
    wanted = several.groupBy(F.col("doc_id").alias("i"), F.shiftrightunsigned("loc", ROW_AT).alias("w"), share.alias("share")).agg(
        F.collect_list(F.struct("bucket", "loc", "hot")).alias("runs")
    )

    def extract(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Regions with their text; of hot anchors each window by itself."""
        for b in batches:
            hot, key, ids, locs, pieces = [], [], [], [], []
            for i, text, runs in zip(*[c.to_pylist() for c in b.columns]):
                raw = text.encode("utf-8", "surrogatepass")
                for r in runs:
                    loc, n = r["loc"], r["loc"] & COUNT_MASK
                    s = (loc >> START_AT) & START_MASK
                    for j in range(n) if r["hot"] else (0,):
                        hot.append(r["hot"])
                        key.append(r["bucket"])
                        ids.append(i)
                        locs.append(loc - n + 1 + (j << START_AT) if r["hot"] else loc)
                        pieces.append(raw[s + j : s + j + length] if r["hot"] else raw[s : s + n + length - 1])
            yield pa.RecordBatch.from_arrays(
                [pa.array(hot, pa.bool_()), pa.array(key, pa.int64()), pa.array(ids, b.schema.field(0).type), pa.array(locs, pa.int64()), pa.array(pieces, pa.binary())],
                names=["hot", "bucket", "doc_id", "loc", "text"],
            )

    t = texts_of(docs)
    with_text = t.join(wanted, t["doc_id"].eqNullSafe(F.col("i")) & (t["row"] == F.col("w"))).select("doc_id", "text", "runs")
    pieces = cut(with_text.mapInArrow(extract, f"hot boolean, bucket long, doc_id {id_type}, loc long, text binary"))
    del distinct, wanted, with_text, t
    release(docs.sparkSession)
    schema = f"doc_id {id_type}, row long, start long, end long"
    split = pieces.where(~F.col("hot")).drop("hot")
    found = copies.unionByName(split.groupBy("bucket").applyInArrow(_spans_of_bucket(length), schema))
    # An anchor in very many contexts would fill a bucket, and a window that most of them share would fill it however it
    # is cut: its windows are grouped by their bytes, which is aggregated before anything moves.
    windows = pieces.where("hot").select("text", "doc_id", "loc")
    same = windows.groupBy("text").agg(F.min(F.struct("doc_id", "loc")).alias("first"), F.count(F.lit(1)).alias("copies"))
    same = cut(same.where(F.col("copies") > 1).select(F.col("text").alias("x"), "first"))
    later = windows.join(same, F.col("text") == F.col("x")).where(
        ~(F.col("doc_id").eqNullSafe(F.col("first.doc_id")) & (F.col("loc") == F.col("first.loc")))
    ).select("doc_id", F.shiftrightunsigned("loc", ROW_AT).alias("row"), start.alias("start"), (start + length).alias("end"))
    return found.unionByName(later)


def texts_of(docs: DataFrame) -> DataFrame:
    return docs.select("doc_id", _row(text_or_empty()).alias("row"), text_or_empty().alias("text"))


def dedup_substrings(docs: DataFrame, length: int = LENGTH) -> DataFrame:
    """Per row: doc_id, text (what is left, as bytes), n_bytes, n_removed, n_spans.

    Removes every byte that a string of ``length`` bytes covers which also starts earlier: in a
    smaller doc_id, or earlier in the same document; rows of one doc_id with different texts
    are ordered by a hash of the text, a null doc_id comes first, and fully equal rows are one
    document and get the same result.  Strings are judged on the input.  Null is empty.

    Windows are grouped by an anchor that their content fixes; only anchors that occur twice
    go on.  Equal regions are folded to their first place, and regions without another of their
    anchor are settled, before any text moves.  The rest of each bucket of anchors is cut into
    shards of bounded size; each shard gets
    its transform, and the merge finds the repeated intervals.  Windows of anchors with very many
    different regions are folded by their content instead.  Buckets grow in number, not in size.
    """
    spans = repeated_spans(docs, length).groupBy(F.col("doc_id").alias("i"), F.col("row").alias("w")).agg(
        F.collect_list(F.struct("start", "end")).alias("spans")
    )
    t = texts_of(docs)
    joined = t.join(spans, t["doc_id"].eqNullSafe(F.col("i")) & (t["row"] == F.col("w")), "left").select("doc_id", "text", "spans")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            kept, sizes, removed, n = [], [], [], []
            for text, spans in zip(b.column(1).to_pylist(), b.column(2).to_pylist()):
                raw = text.encode("utf-8", "surrogatepass")
                sizes.append(len(raw))
                merged: list[list[int]] = []
                for s in sorted((x["start"], x["end"]) for x in spans or ()):
                    if merged and s[0] <= merged[-1][1]:
                        merged[-1][1] = max(merged[-1][1], s[1])
                    else:
                        merged.append([*s])
                at, parts = 0, []
                for s, e in merged:
                    parts.append(raw[at:s])
                    at = e
                kept.append(b"".join([*parts, raw[at:]]))
                removed.append(sizes[-1] - len(kept[-1]))
                n.append(len(merged))
            yield pa.RecordBatch.from_arrays(
                [b.column(0), pa.array(kept, pa.binary()), *[pa.array(x, pa.int64()) for x in (sizes, removed, n)]],
                names=["doc_id", "text", "n_bytes", "n_removed", "n_spans"],
            )

    return joined.mapInArrow(run, f"doc_id {dict(docs.dtypes)['doc_id']}, text binary, n_bytes long, n_removed long, n_spans long")
