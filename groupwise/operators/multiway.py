"""Multi-way joins in which several map-side joins meet in one shuffle."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources.tables import SPECS
from .blocks import fetch
from .groups import Store
from .joins import merge_seek, merge_sorted, replicate_join


@dataclass
class Dim:
    """A dimension of a star: the fact's foreign key, and what to keep of the dimension."""

    fk: str
    table: str
    columns: tuple[str, ...] = ()
    where: str | None = None
    #: Small tables joined to the dimension by replication: (table, own key, its key).
    with_small: list[tuple[DataFrame, str, str]] = field(default_factory=list)


FACT_KEY = ("l_orderkey", "l_pos")


def _side(store: Store, fact: str, dim: Dim, key: tuple[str, ...]) -> DataFrame:
    link = store.ordered(fact, dim.fk, key).select(*dict.fromkeys((*key, dim.fk)))
    d = store.ordered(dim.table, SPECS[dim.table].pk[0])
    if dim.where:
        d = d.where(dim.where)
    joined = merge_sorted(link, d, [(dim.fk, SPECS[dim.table].pk[0])])
    for small, own, other in dim.with_small:
        joined = replicate_join(joined, small, [(own, other)])
    return joined.select(*key, *[c for c in dim.columns if c not in key])


def star(
    store: Store, fact: str, dims: list[Dim], columns: tuple[str, ...] = (), where: str | None = None,
    missing: str = "stream", merge: str = "join", key: tuple[str, ...] | None = None, blocks: str | None = None,
) -> DataFrame:
    """Each dimension meets a link group of the fact map-side; the narrow results meet on the row key.

    ``columns`` of the fact that no link group has come from the base group, which is placed by the
    same key and does not move (``missing="stream"``), or are fetched by position after the
    merge from the block table at ``blocks`` (``"late"``).  ``merge="union"`` stacks tagged
    rows and groups them once instead of joining side by side; a row counts if every side has it.
    The row key must be unique, or rows would multiply: other keys are refused.
    """
    spec = SPECS[fact]
    key = key or spec.pk
    if tuple(key) != spec.pk:
        raise ValueError(f"rows of {fact} are not unique by {key}")
    sides = [_side(store, fact, d, key) for d in dims]
    if missing == "stream" or where:
        base = store.base(fact)
        base = base.where(where) if where else base
        sides.insert(0, base.select(*key, *[c for c in columns if c not in key]))
    if merge == "union":
        tagged = [s.withColumn("_gw_kind", F.lit(i)) for i, s in enumerate(sides)]
        both = tagged[0]
        for t in tagged[1:]:
            both = both.unionByName(t, allowMissingColumns=True)
        carried = [c for c in both.columns if c not in (*key, "_gw_kind")]
        one = both.groupBy(*key).agg(
            F.count(F.lit(1)).alias("_gw_n"), *[F.first(c, ignorenulls=True).alias(c) for c in carried]
        )
        out = one.where(F.col("_gw_n") == len(sides)).drop("_gw_n")
    else:
        out = sides[0]
        for s in sides[1:]:
            out = out.hint("merge").join(s, list(key))
    if missing == "late":
        if not blocks:
            raise ValueError("late columns need a block table")
        out = fetch(out, blocks, list(columns), pos=key[-1])
    return out


def _first(df: DataFrame, where: str | None) -> DataFrame:
    return df.where(where) if where else df


def chain3(store: Store, a: str, b: str, c: str, where: dict[str, str] | None = None) -> DataFrame:
    """a -> b -> c: the base of a meets (b in the order of its key to c, with c) on b's key."""
    where = where or {}
    ab, bc = _fk(a, b), _fk(b, c)
    left = _first(store.ordered(a, ab), where.get(a))
    need = tuple(SPECS[b].pk) + tuple(_columns(store, b))
    right = merge_sorted(
        _first(store.ordered(b, bc, need), where.get(b)), _first(store.base(c), where.get(c)), [(bc, SPECS[c].pk[0])]
    )
    return left.hint("merge").join(right, F.col(ab) == F.col(SPECS[b].pk[0]))


def chain4(
    store: Store, a: str, b: str, c: str, d: str, where: dict[str, str] | None = None,
    columns_a: tuple[str, ...] = (), columns_c: tuple[str, ...] = (), missing_a: str = "widen", missing_c: str = "widen",
    blocks_a: str | None = None,
) -> DataFrame:
    """(a by its key to b, with b) meets (c by its key to d, with d) on b's key to c.

    Columns that a link group lacks: it may be widened first; c's may come in as a third input,
    since c's base is placed by the meeting key (``stream``), or be looked up behind the meeting for
    the keys that are left (``late``); a's may be fetched by position
    afterwards (``late``) but not streamed, since a's rows do not hold the meeting key.
    """
    where = where or {}
    ab, bc, cd = _fk(a, b), _fk(b, c), _fk(c, d)
    if missing_a == "stream":
        raise ValueError("rows of the first table do not hold the meeting key")
    left = merge_sorted(
        _first(store.ordered(a, ab, tuple(columns_a) if missing_a == "widen" else ()), where.get(a)),
        _first(store.base(b), where.get(b)), [(ab, SPECS[b].pk[0])],
    )
    c_key = SPECS[c].pk[0]
    link_c = store.ordered(c, cd, tuple(columns_c) if missing_c == "widen" else ())
    if missing_c in ("stream", "late"):
        link_c = link_c.select(*dict.fromkeys((*SPECS[c].pk, cd)))
    right = merge_sorted(_first(link_c, where.get(c)), _first(store.base(d), where.get(d)), [(cd, SPECS[d].pk[0])])
    out = left.hint("merge").join(right, F.col(bc) == F.col(c_key))
    if missing_c == "stream":
        extra = store.base(c).select(F.col(c_key).alias("_gw_c"), *[x for x in columns_c if x not in (c_key, cd)])
        out = out.hint("merge").join(extra, F.col(bc) == F.col("_gw_c")).drop("_gw_c")
    if missing_c == "late":
        extra = store.base(c).select(F.col(c_key).alias("_gw_c"), *[x for x in columns_c if x not in (c_key, cd)])
        out = merge_seek(out, extra, (bc, "_gw_c")).drop("_gw_c")
    if missing_a == "late":
        out = fetch(out, blocks_a, [x for x in columns_a if x not in out.columns], pos=SPECS[a].pk[-1])
    return out


def chain(store: Store, tables: list[str], where: dict[str, str] | None = None) -> DataFrame:
    """A chain of any length: cut in the middle, each part joined map-side or in turn, parts met."""
    where = where or {}
    if len(tables) == 1:
        return _first(store.base(tables[0]), where.get(tables[0]))
    if len(tables) == 2:
        a, b = tables
        fk = _fk(a, b)
        return merge_sorted(
            _first(store.ordered(a, fk, tuple(_columns(store, a))), where.get(a)), _first(store.base(b), where.get(b)), [(fk, SPECS[b].pk[0])]
        )
    middle = len(tables) // 2
    left, right = chain(store, tables[:middle], where), chain(store, tables[middle:], where)
    return left.hint("merge").join(right, F.col(_fk(tables[middle - 1], tables[middle])) == F.col(SPECS[tables[middle]].pk[0]))


def _fk(a: str, b: str) -> str:
    """The column of a that refers to b."""
    return next(k[0] for k, t in SPECS[a].fks.items() if t == b and len(k) == 1)


def _columns(store: Store, table: str) -> list[str]:
    return list(store.ensure(table, SPECS[table].pk[0]).columns)


def replicated_grid(r: DataFrame, s: DataFrame, t: DataFrame, rs: tuple[str, str], st: tuple[str, str], side: int = 4) -> DataFrame:
    """r - s - t in one shuffle by sending tuples to several cells of a grid.

    A cell is a pair of hash shares of the two join keys.  A row of s belongs to one cell, a
    row of r to a line of cells and a row of t to a column; each cell joins what it has.
    """
    def share(c: str):
        return F.pmod(F.hash(F.col(c).cast("bigint")), F.lit(side))

    every = F.sequence(F.lit(0), F.lit(side - 1))
    gr = r.withColumn("_gx", share(rs[0])).withColumn("_gy", F.explode(every))
    gs = s.withColumn("_sx", share(rs[1])).withColumn("_sy", share(st[0]))
    gt = t.withColumn("_ty", share(st[1])).withColumn("_tx", F.explode(every))
    gr, gs, gt = (
        g.withColumn(n, F.col(x) * side + F.col(y)).drop(x, y)
        for g, n, x, y in ((gr, "_rc", "_gx", "_gy"), (gs, "_sc", "_sx", "_sy"), (gt, "_tc", "_tx", "_ty"))
    )
    met = gs.join(gr, (F.col("_sc") == F.col("_rc")) & (F.col(rs[1]) == F.col(rs[0])))
    return met.join(gt, (F.col("_sc") == F.col("_tc")) & (F.col(st[0]) == F.col(st[1]))).drop("_rc", "_sc", "_tc")


class MultiJoin:
    """Inputs with their own map step, combiner and partition key, and joiners over sets of them.

    A thin builder: each input is one branch of the plan and nothing runs before the result does.
    """

    def __init__(self) -> None:
        self._inputs: list[tuple[str, DataFrame]] = []
        self._joined: DataFrame | None = None

    def add_input(self, name: str, df: DataFrame, map_fn=None, combine=None, partition_by: list[str] | None = None) -> int:
        for step in (map_fn, combine):
            df = step(df) if step else df
        self._inputs.append((name, df.repartition(*[F.col(c) for c in partition_by]) if partition_by else df))
        return len(self._inputs) - 1

    def add_join(self, ids: list[int], on: list[str], how: str = "inner", residual: str | None = None, fn=None) -> int:
        """Join inputs on common columns.  ``fn`` takes what is joined so far and the next input instead, and returns
        their join: any condition, or any computation over both."""
        out = self._inputs[ids[0]][1]
        for i in ids[1:]:
            out = fn(out, self._inputs[i][1]) if fn else out.hint("merge").join(self._inputs[i][1], on, how)
        out = out.where(residual) if residual else out
        self._inputs.append((f"join{len(self._inputs)}", out))
        return len(self._inputs) - 1

    def result(self, i: int = -1) -> DataFrame:
        return self._inputs[i][1]
