"""Benchmark decontamination with word suffix arrays of the training documents."""

from __future__ import annotations

from collections.abc import Iterator
from typing import Any

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import RollingHash

#: Words are runs of digits, letters and all characters beyond ASCII.
_IS_WORD = np.zeros(256, bool)
_IS_WORD[np.r_[0x30:0x3A, 0x61:0x7B, 0x80:0x100]] = True
WINDOW = 10
RESULT = ("n_words", "hit", "items", "longest", "longest_at", "longest_item", "longest_item_at")
#: Bytes of text in one shard: its arrays stay below 100 MB.
SHARD_BYTES = 6_000_000
#: Words of benchmark items that are broadcast at once.
BLOCK_WORDS = 1_000_000


def word_hashes(texts: list[bytes], roll: RollingHash) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all words of the texts, and how many each text has."""
    joined = b" ".join(texts).lower()
    raw = np.frombuffer(joined, np.uint8)
    if not len(raw):
        return np.empty(0, np.uint64), np.zeros(len(texts), np.int64)
    starts, ends = _bounds(_IS_WORD[raw])
    sizes = np.array([len(t) for t in texts], np.int64)
    counts = np.diff(np.searchsorted(starts, np.concatenate(([0], np.cumsum(sizes + 1)))))
    hashes = np.empty(len(starts), np.uint64)
    step = 1 << 20
    at = 0
    while at < len(starts):  # blocks keep the tables of powers small
        to = max(at + 1, int(np.searchsorted(starts, starts[at] + step)))
        base = starts[at]
        p = roll.prefix(raw[base : ends[to - 1]])
        hashes[at:to] = roll.ranges(p, starts[at:to] - base, ends[at:to] - base)
        at = to
    return hashes, counts


def _bounds(mask: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    edge = np.flatnonzero(mask[1:] != mask[:-1]) + 1
    if mask[0]:
        edge = np.concatenate(([0], edge))
    if mask[-1]:
        edge = np.concatenate((edge, [len(mask)]))
    return edge[::2], edge[1::2]


def suffix_array(words: np.ndarray, depth: int, span: int = 1) -> np.ndarray:
    """Start positions in the order of the suffixes, compared by up to ``depth`` symbols.

    ``words`` holds a symbol at each position, or ``span`` symbols packed in order.
    Prefix doubling: each round sorts only the groups that are still tied.  Suffixes that agree
    in all ``depth`` words stand in any order.
    """
    n = len(words)
    order = np.argsort(words)
    v = words[order]
    new = np.concatenate(([True], v[1:] != v[:-1]))
    group_at = np.maximum.accumulate(np.where(new, np.arange(n), 0))
    rank = np.empty(n + 1, np.int64)
    rank[n] = -1
    rank[order] = group_at
    while span < depth:
        tied = np.flatnonzero(~(new & np.append(new[1:], True)))
        if not len(tied):
            break
        at = order[tied]
        second = rank[np.minimum(at + span, n)]
        first = group_at[tied]
        by = np.argsort(first * (n + 1) + (second + 1))
        order[tied] = at[by]
        s = second[by]
        f = first[by]
        fresh = np.concatenate(([True], (s[1:] != s[:-1]) | (f[1:] != f[:-1])))
        new[tied] = fresh
        group_at[tied] = np.maximum.accumulate(np.where(fresh, tied, 0))
        rank[order[tied]] = group_at[tied]
        span *= 2
    return order


def search(words: np.ndarray, order: np.ndarray, queries: np.ndarray, starts: np.ndarray, limits: np.ndarray):
    """Binary search of query suffixes, one word deeper at a time.

    Returns for each query the length of its longest match in the array and, for lengths of
    at least its entry in ``limits`` (the least length that counts), the range of the order that
    matches that many words.
    """
    n = len(order)
    padded = np.append(words, np.uint64(0))
    lo, hi = np.zeros(len(starts), np.int64), np.full(len(starts), n, np.int64)
    longest = np.zeros(len(starts), np.int64)
    range_lo, range_hi = np.zeros_like(lo), np.zeros_like(lo)
    live = np.arange(len(starts))
    depth = 0

    def bound(a: np.ndarray, b: np.ndarray, want: np.ndarray, right: bool) -> np.ndarray:
        a, b = a.copy(), b.copy()
        while True:
            open_ = a < b
            if not open_.any():
                return a
            mid = (a + b) >> 1
            seen = padded[np.minimum(order[np.minimum(mid, n - 1)] + depth, n)]
            up = (seen <= want) if right else (seen < want)
            a = np.where(open_ & up, mid + 1, a)
            b = np.where(open_ & ~up, mid, b)

    while len(live):
        want = queries[starts[live] + depth]
        inside = want != 0  # 0 ends an item
        live, want = live[inside], want[inside]
        if not len(live):
            break
        a = bound(lo[live], hi[live], want, False)
        b = bound(a, hi[live], want, True)
        hit = a < b
        live, a, b = live[hit], a[hit], b[hit]
        lo[live], hi[live] = a, b
        depth += 1
        longest[live] = depth
        reached = live[limits[live] == depth]
        range_lo[reached], range_hi[reached] = lo[reached], hi[reached]
    return longest, range_lo, range_hi


def item_arrays(rows: list[tuple[Any, str]], window: int) -> dict[str, Any] | None:
    """The words of benchmark items, ended by zeros, and one query for each window."""
    roll = RollingHash()
    h, counts = word_hashes([(t or "").encode("utf-8", "surrogatepass") for _, t in rows], roll)
    parts, starts, limits, item, at, done = [], [], [], [], 0, 0
    first = np.zeros(len(rows), np.int64)
    for i, c in enumerate(counts.tolist()):
        if c:
            parts += [h[done : done + c], np.zeros(1, np.uint64)]
            least = min(window, c)
            n = c - least + 1
            first[i] = at
            starts.append(at + np.arange(n))
            limits.append(np.full(n, least))
            item.append(np.full(n, i))
            at += c + 1
        done += c
    if not parts:
        return None
    return {
        "words": np.concatenate(parts), "starts": np.concatenate(starts), "limits": np.concatenate(limits),
        "first": first, "rank": np.unique([str(r[0]) for r in rows], return_inverse=True)[1],
        "item": np.concatenate(item), "ids": [r[0] for r in rows], "depth": int(counts.max()),
    }


def _blocks(benchmark: DataFrame) -> Iterator[list[tuple[Any, str]]]:
    """Items in blocks of a bounded number of words, so what is broadcast does not grow."""
    block, size = [], 0
    for r in benchmark.select("item_id", "text").toLocalIterator():
        block.append((r[0], r[1]))
        size += len(r[1] or "") // 4 + 1
        if size >= BLOCK_WORDS:
            yield block
            block, size = [], 0
    if block:
        yield block


def _scan(docs: DataFrame, items: dict[str, Any] | None, window: int) -> DataFrame:
    """Adds the result columns to ``docs``, or what these items have more to those it has."""
    shared = docs.sparkSession.sparkContext.broadcast(items)
    own = [c for c in docs.columns if c not in RESULT]
    before = all(c in docs.columns for c in RESULT)
    at = docs.columns.index("text")

    def shard(texts: list[bytes]):
        q, roll = shared.value, RollingHash()
        h, counts = word_hashes(texts, roll)
        empty = [[] for _ in texts]
        none = [(0, None, None, None)] * len(texts)
        if q is None or not len(h):
            return counts, empty, empty, none
        # A zero behind every document: no match runs over the end.
        doc_of = np.repeat(np.arange(len(texts)), counts)
        words = np.zeros(len(h) + len(texts), np.uint64)
        words[np.arange(len(h)) + doc_of] = h
        first = np.concatenate(([0], np.cumsum(counts + 1)))
        order = suffix_array(words, q["depth"])
        _, lo, hi = search(words, order, q["words"], q["starts"], q["limits"])
        found = np.flatnonzero(hi > lo)
        n = hi[found] - lo[found]
        if not len(found):
            return counts, empty, empty, none
        which = np.repeat(found, n)
        at = order[np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n) + np.repeat(lo[found], n)]
        doc = np.searchsorted(first, at, "right") - 1
        mark = np.zeros(len(words) + 1, np.int64)
        np.add.at(mark, at, 1)
        np.add.at(mark, at + q["limits"][which], -1)
        covered = np.flatnonzero(np.cumsum(mark[:-1]) > 0)
        hit_doc = np.searchsorted(first, covered, "right") - 1
        hits = np.split(covered - first[hit_doc], np.searchsorted(hit_doc, np.arange(1, len(texts))))
        pair = np.unique(np.stack([doc, q["item"][which]], 1), axis=0)
        its = np.split(pair[:, 1], np.searchsorted(pair[:, 0], np.arange(1, len(texts))))
        # Each place of a window grows to the end of its own match.
        size, live = q["limits"][which].copy(), np.arange(len(which))
        while len(live):
            want = q["words"][q["starts"][which[live]] + size[live]]
            live = live[(want != 0) & (words[at[live] + size[live]] == want)]
            size[live] += 1
        place, item, item_at = at - first[doc], q["item"][which], q["starts"][which] - q["first"][q["item"][which]]
        by = np.lexsort((item_at, q["rank"][item], place, -size, doc))
        by = by[np.flatnonzero(np.diff(doc[by], prepend=-1))]
        best = none
        for d, *x in zip(*(c[by].tolist() for c in (doc, size, place, item, item_at))):
            best[d] = (x[0], x[1], str(q["ids"][x[2]]), x[3])
        return counts, hits, its, best

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names = [str(x) for x in shared.value["ids"]] if shared.value else []
        for batch in batches:
            texts = [(t or "").encode("utf-8", "surrogatepass") for t in batch.column(at).to_pylist()]
            lo = 0
            while lo < len(texts):
                hi, size = lo, 0
                while hi < len(texts) and (hi == lo or size + len(texts[hi]) <= SHARD_BYTES):
                    size += len(texts[hi])
                    hi += 1
                b = batch.slice(lo, hi - lo)
                counts, hits, its, best = shard(texts[lo:hi])
                hits = [x.tolist() if len(x) else [] for x in hits]
                its = [sorted({names[k] for k in x.tolist()}) if len(x) else [] for x in its]
                if before:
                    old = [b.column(b.schema.names.index(c)).to_pylist() for c in RESULT[1:]]
                    hits = [sorted({*x, *y}) for x, y in zip(hits, old[0])]
                    its = [sorted({*x, *y}) for x, y in zip(its, old[1])]
                    best = [min(x, y, key=lambda m: (-m[0], *m[1:])) if x[0] == y[0] > 0 else max(x, y, key=lambda m: m[0]) for x, y in zip(best, zip(*old[2:]))]
                more = [pa.array(counts, pa.int64()), pa.array(hits, pa.list_(pa.int64())), pa.array(its, pa.list_(pa.string()))]
                more += [pa.array([x[c] for x in best], kind) for c, kind in enumerate((pa.int64(), pa.int64(), pa.string(), pa.int64()))]
                yield pa.RecordBatch.from_arrays([b.column(b.schema.names.index(c)) for c in own] + more, names=[*own, *RESULT])
                lo = hi

    kinds = (T.LongType(), T.ArrayType(T.LongType()), T.ArrayType(T.StringType()), T.LongType(), T.LongType(), T.StringType(), T.LongType())
    fields = [*docs.select(*own).schema.fields, *[T.StructField(c, k) for c, k in zip(RESULT, kinds)]]
    return docs.mapInArrow(run, T.StructType(fields))


def matches(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW) -> DataFrame:
    """The rows of ``docs`` with n_words, hit (positions of words inside a match), items (item_ids
    with an occurring window, as sorted strings), longest (words of the longest verbatim match of a
    window or more, 0 without one), longest_at (its first word in the document), longest_item
    and longest_item_at (its item and first word there), which replace columns so named.
    Of equally long matches the first in the document counts, then the first item.

    Words are runs of digits, letters and characters beyond ASCII, with A-Z lower-cased.  Each
    task makes word suffix arrays of bounded shards of its documents and finds every window of
    every item by binary search.  A window is ``window`` words, or a whole shorter item; an item
    without words, and a null text, match nothing.  Items come in blocks of bounded size, each
    in a pass over all documents that adds to the columns of the pass before.
    """
    out, any_items = docs.drop(*RESULT), False
    for rows in _blocks(benchmark):
        out, any_items = _scan(out, item_arrays(rows, window), window), True
    return out if any_items else _scan(out, None, window)


def decontaminate(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW) -> DataFrame:
    """The rows of ``docs`` in which no benchmark window occurs."""
    aside = {c: f"_gw_{c}" for c in RESULT if c in docs.columns}
    seen = matches(docs.withColumnsRenamed(aside), benchmark, window).where(F.size("hit") == 0)
    return seen.select(*[F.col(f"`{aside.get(c, c)}`").alias(c) for c in docs.columns])
