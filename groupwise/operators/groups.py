"""Vertical groups: a table's columns in several sorted, bucketed copies, with deltas and versions."""

from __future__ import annotations

import hashlib
import json
import threading
from dataclasses import asdict, dataclass, replace
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.utils import AnalysisException

from ..plans import stats
from ..session import Files, configure, shared_folder
from ..sources.positions import assign_positions
from ..sources.tables import SPECS, load

LAYOUT_VERSION = 4
BUCKETS = 8
#: Bytes of a bucket from which a group is split.
MAX_BUCKET_BYTES = 512 << 20


@dataclass(frozen=True)
class GroupSpec:
    """One vertical group.

    ``kind`` is base (all columns, key order), link (row key, a foreign key and some columns, in
    foreign-key order), or range (a month folder per value of ``sort_key[0]``, sorted inside).
    ``sort_key`` names the order; rows are bucketed by its first column.  ``layout`` is the file format
    of the group: parquet or orc.  ``widths`` are mean bytes of the columns and ``bounds`` quantiles of the
    orderable ones, both gathered when the group was written.
    """

    table: str
    kind: str
    sort_key: tuple[str, ...]
    columns: tuple[str, ...]
    buckets: int = BUCKETS
    version: int = 0
    deltas: tuple[str, ...] = ()
    bytes: int = 0
    rows: int = 0
    layout: str = "parquet"
    widths: tuple[tuple[str, float], ...] = ()
    bounds: tuple[tuple[str, tuple[float, ...]], ...] = ()

    @property
    def name(self) -> str:
        return f"{self.table}__{self.kind}__{self.sort_key[0]}"


def _tuples(v):
    return tuple(_tuples(x) for x in v) if isinstance(v, list) else v


def buckets_for(size: int) -> int:
    """A power of two, so that buckets of about 512 MB hold the data and groups line up after a split."""
    n = BUCKETS
    while n * MAX_BUCKET_BYTES < size:
        n *= 2
    return n


class Store:
    """The groups of one data set, kept in the shared folder and named in a manifest.

    The manifest is the commit point: data go to a new folder first and are named in it last, so an
    interrupted build leaves nothing that a reader sees.
    """

    _open: dict[tuple[int, str], "Store"] = {}
    _lock = threading.RLock()

    def __init__(self, spark: SparkSession, sf_dir: str, home: str | None = None, buckets: int | None = None) -> None:
        self.spark, self.sf_dir = configure(spark), sf_dir
        self.files = Files(spark)
        self.buckets = buckets = buckets or buckets_for(self.files.size(sf_dir))
        # The bytes of the given tables are part of the name: changed tables get a store of their own.
        seen = f"{sf_dir}|{self.files.size(sf_dir)}|{LAYOUT_VERSION}|{buckets}"
        self.tag = hashlib.sha1(seen.encode()).hexdigest()[:10]
        self.root = f"{home or shared_folder(spark)}/{self.tag}"
        self._names = hashlib.sha1(self.root.encode()).hexdigest()[:10]
        self._manifest = f"{self.root}/manifest.json"
        self.groups: dict[str, GroupSpec] = {}
        self._attached: set[str] = set()
        self._seen: dict[tuple, int] = {}
        self.reload()

    @classmethod
    def of(cls, spark: SparkSession, sf_dir: str) -> "Store":
        """The store of a data set, opened once per session."""
        with cls._lock:
            key = (id(spark.sparkContext), sf_dir)
            if key not in cls._open:
                cls._open[key] = cls(spark, sf_dir)
            return cls._open[key]

    # ---- manifest ----

    def reload(self) -> None:
        if self.files.exists(self._manifest):
            raw = json.loads(self.files.read(self._manifest))
            self.groups = {k: GroupSpec(**{n: _tuples(v) for n, v in g.items()}) for k, g in raw.items()}

    def _commit(self, spec: GroupSpec | None, drop: str | None = None) -> None:
        with self._lock:
            self.reload()
            if spec:
                self.groups[spec.name] = spec
            if drop:
                self.groups.pop(drop, None)
            self.files.write(self._manifest, json.dumps({k: asdict(g) for k, g in self.groups.items()}, indent=1))

    def _folder(self, spec: GroupSpec) -> str:
        return f"{self.root}/{spec.name}/v{spec.version}"

    def _table(self, spec: GroupSpec) -> str:
        return f"gw_{self._names}_{spec.name}_v{spec.version}".lower()

    # ---- writing ----

    def _write(self, spec: GroupSpec, df: DataFrame) -> GroupSpec:
        old = self.groups.get(spec.name)
        if old and spec.version <= old.version:
            spec = replace(spec, version=old.version + 1)
        path = self._folder(spec)
        name = self._table(spec)
        self.spark.sql(f"DROP TABLE IF EXISTS {name}")
        self.files.remove(path)  # what an interrupted build may have left; no reader knows it
        df = df.select(*spec.columns)
        if spec.kind == "range":
            month = F.date_trunc("month", F.col(spec.sort_key[0])).cast("date").alias("gw_month")
            df = df.withColumn("gw_month", month).repartition("gw_month").sortWithinPartitions("gw_month", *spec.sort_key)
            df.write.partitionBy("gw_month").format(spec.layout).save(path)
        else:
            # One file per bucket: only then is a bucket scan sorted without a Sort.
            placed = df.repartition(spec.buckets, spec.sort_key[0])
            w = placed.write.bucketBy(spec.buckets, spec.sort_key[0]).sortBy(*spec.sort_key)
            w.option("path", path).format(spec.layout).saveAsTable(name)
            self._attached.add(name)
        facts = stats.gather(self._plain(spec).select(*spec.columns))
        done = replace(spec, bytes=self.files.size(path), **facts)
        self._commit(done)
        if old:  # the manifest names the new version: nothing opens the old one any more
            self._retire(old)
        return done

    def _plain(self, spec: GroupSpec) -> DataFrame:
        return self.spark.read.format(spec.layout).load(self._folder(spec))

    def _retire(self, old: GroupSpec) -> None:
        """Remove the files of versions before the last one; that one goes with the next build, since plans that were
        made before the change may still read it."""
        for v in range(old.version):
            past = replace(old, version=v)
            self.spark.sql(f"DROP TABLE IF EXISTS {self._table(past)}")
            self.files.remove(self._folder(past))
        kept = {f"v{old.version}", f"v{old.version + 1}", *self.groups[old.name].deltas, *old.deltas}
        for folder in self.files.folders(f"{self.root}/{old.name}"):
            if folder not in kept:
                self.files.remove(f"{self.root}/{old.name}/{folder}")

    def source(self, table: str) -> DataFrame:
        """A table before grouping; the fact table with its row positions."""
        df = load(self.spark, self.sf_dir, table)
        if table != "lineitem":
            return df
        keys = ["l_orderkey", *[c for c in df.columns if c != "l_orderkey"]]
        return assign_positions(df, keys, "l_pos", f"{self.root}/staging/lineitem_pos")

    def build_base(self, table: str, layout: str = "parquet") -> GroupSpec:
        """All columns in primary-key order."""
        df = self.source(table)
        return self._write(GroupSpec(table, "base", SPECS[table].pk, tuple(df.columns), self.buckets, layout=layout), df)

    def build_link(self, table: str, fk: str, extras: tuple[str, ...] = (), layout: str = "parquet") -> GroupSpec:
        """Row key, a foreign key and some columns, in foreign-key order; reads these columns only."""
        spec = SPECS[table]
        columns = tuple(dict.fromkeys((*spec.pk, fk, *extras)))
        rest = tuple(c for c in spec.pk if c != fk)
        base = self.ensure(table, spec.pk[0])
        return self._write(
            GroupSpec(table, "link", (fk, *rest), columns, self.buckets, layout=layout), self.read(base).select(*columns)
        )

    def build_all_links(self, table: str) -> list[GroupSpec]:
        """One link group for each foreign key that is not already the base order."""
        base = SPECS[table].pk[0]
        return [self.ensure(table, c) for c in dict.fromkeys(fk[0] for fk in SPECS[table].fks) if c != base]

    def build_range(self, table: str, column: str, columns: tuple[str, ...] = ()) -> GroupSpec:
        """An ad-hoc group in the order of a date, a folder for each month."""
        base = self.ensure(table, SPECS[table].pk[0])
        cols = columns or base.columns
        cols = tuple(dict.fromkeys((column, *SPECS[table].pk, *cols)))
        return self._write(GroupSpec(table, "range", (column,), cols, self.buckets), self.read(base))

    # ---- choosing ----

    @staticmethod
    def satisfies(have: tuple[str, ...], need: tuple[str, ...]) -> bool:
        """An order by (a, b) also serves a need for order by a."""
        return have[: len(need)] == need

    def choose(self, table: str, columns=(), order: tuple[str, ...] = ()) -> GroupSpec | None:
        """The smallest group that has the columns and, if asked for, the order."""
        fit = [
            g for g in self.groups.values()
            if g.table == table and set(columns) <= set(g.columns)
            and (not order or g.kind != "range" and self.satisfies(g.sort_key, order))
        ]
        return min(fit, key=lambda g: (g.bytes, g.name), default=None)

    def ensure(self, table: str, sort_column: str, columns: tuple[str, ...] = ()) -> GroupSpec:
        """The group that merge joins on a column need; built, or widened, at first use."""
        with self._lock:
            found = self.choose(table, columns, (sort_column,))
            if found:
                return found
            if SPECS[table].pk[0] == sort_column:
                return self.build_base(table)
            old = self.groups.get(f"{table}__link__{sort_column}")
            return self.build_link(table, sort_column, tuple(dict.fromkeys((*(old.columns if old else ()), *columns))))

    def widen(self, table: str, fk: str, columns: tuple[str, ...]) -> GroupSpec:
        """Add columns to a link group: a new version from the base group."""
        old = self.ensure(table, fk)
        return self.build_link(table, fk, tuple(dict.fromkeys((*old.columns, *columns))))

    def drop(self, name: str) -> None:
        """Discard a group; base groups stay."""
        spec = self.groups[name]
        if spec.kind == "base":
            raise ValueError("a base group cannot be dropped")
        self._commit(None, drop=name)
        self.spark.sql(f"DROP TABLE IF EXISTS {self._table(spec)}")
        self.files.remove(f"{self.root}/{name}")

    # ---- reading ----

    def read(self, spec: GroupSpec, with_deltas: bool = True) -> DataFrame:
        """A group as a DataFrame; with deltas it is complete but no longer sorted."""
        if spec.kind == "range":
            main = self._plain(spec)
        else:
            main = self.spark.table(self._attach(spec))
        main = main.select(*spec.columns)
        for d in spec.deltas if with_deltas else ():
            main = main.unionByName(self.spark.read.format(spec.layout).load(f"{self.root}/{spec.name}/{d}").select(*spec.columns))
        return main

    def read_range(self, spec: GroupSpec, low: str, high: str) -> DataFrame:
        """Rows of a range group and its deltas with low <= date < high; only the months between are read."""
        spec = self.groups.get(spec.name, spec)
        c = F.col(spec.sort_key[0])
        months = (F.col("gw_month") >= F.trunc(F.lit(low).cast("date"), "month")) & (F.col("gw_month") <= F.lit(high).cast("date"))
        inside = months & (c >= F.lit(low).cast("timestamp_ntz")) & (c < F.lit(high).cast("timestamp_ntz"))
        parts = [self._plain(spec), *[self.spark.read.format(spec.layout).load(f"{self.root}/{spec.name}/{d}") for d in spec.deltas]]
        return reduce(DataFrame.unionByName, [p.where(inside).select(*spec.columns) for p in parts])

    def _attach(self, spec: GroupSpec) -> str:
        """Name the bucket files of an earlier session in this session's catalog."""
        name = self._table(spec)
        if name in self._attached and self.spark.catalog.tableExists(name):
            return name
        fields = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in self._plain(spec).schema)
        try:
            self.spark.sql(
                f"CREATE TABLE IF NOT EXISTS {name} ({fields}) USING {spec.layout} CLUSTERED BY ({spec.sort_key[0]}) "
                f"SORTED BY ({', '.join(spec.sort_key)}) INTO {spec.buckets} BUCKETS LOCATION '{self._folder(spec)}'"
            )
        except AnalysisException as e:  # another thread was first
            if "ALREADY_EXISTS" not in str(e):
                raise
        self._attached.add(name)
        return name

    def base(self, table: str) -> DataFrame:
        return self.read(self.ensure(table, SPECS[table].pk[0]))

    def ordered(self, table: str, column: str, columns: tuple[str, ...] = ()) -> DataFrame:
        """A table's rows in the order of a column, at least the named columns."""
        return self.read(self.ensure(table, column, columns))

    # ---- updates ----

    def append(self, table: str, batch: DataFrame, batch_id: str) -> None:
        """Add rows to every group of a table, each as a delta in the group's own order and folders.

        A batch id that a group already has is skipped, so a batch may be sent again.
        """
        for spec in [g for g in self.groups.values() if g.table == table]:
            delta = f"delta={batch_id}"
            if delta in spec.deltas:
                continue
            path = f"{self.root}/{spec.name}/{delta}"
            rows = batch.select(*spec.columns)
            if spec.kind == "range":
                month = F.date_trunc("month", F.col(spec.sort_key[0])).cast("date").alias("gw_month")
                placed = rows.withColumn("gw_month", month).repartition("gw_month").sortWithinPartitions("gw_month", *spec.sort_key)
                placed.write.mode("overwrite").partitionBy("gw_month").format(spec.layout).save(path)
            else:
                placed = rows.repartition(spec.buckets, spec.sort_key[0]).sortWithinPartitions(*spec.sort_key)
                placed.write.mode("overwrite").format(spec.layout).save(path)
            self._commit(replace(spec, deltas=(*spec.deltas, delta)))

    def compact(self, name: str) -> GroupSpec:
        """Merge main and deltas into a new version, sorted and bucketed again."""
        spec = self.groups[name]
        if not spec.deltas:
            return spec
        done = self._write(replace(spec, version=spec.version + 1, deltas=()), self.read(spec))
        return self.split(name) if done.bytes > done.buckets * MAX_BUCKET_BYTES else done

    def split(self, name: str, max_bucket: int = MAX_BUCKET_BYTES) -> GroupSpec:
        """Twice as many buckets, and twice again until each is below the threshold, in one rewrite; a neighbour with a
        half or a quarter of them still lines up bucket by bucket."""
        spec = self.groups[name]
        buckets = 2 * spec.buckets
        while buckets * max_bucket < spec.bytes:
            buckets *= 2
        return self._write(replace(spec, version=spec.version + 1, buckets=buckets, deltas=()), self.read(spec))

    # ---- SQL, and what queries used ----

    def views(self, tables: list[str] | None = None, prefix: str = "") -> list[str]:
        """Temporary views over the groups under readable names: ``table`` for the base group and
        ``table_by_column`` for the others, with all deltas."""
        out = []
        for g in list(self.groups.values()):
            if tables is None or g.table in tables:
                name = f"{prefix}{g.table}" if g.kind == "base" else f"{prefix}{g.table}_by_{g.sort_key[0]}"
                self.read(g).createOrReplaceTempView(name)
                out.append(name)
        return sorted(out)

    def note(self, table: str, columns: tuple[str, ...], by: str, share: float, is_date: bool = False) -> None:
        """Remember what a query read, for advice on groups.  Each use is written beside the manifest when it is first
        seen in a session; further ones are counted in memory."""
        seen = (table, columns, by, share, is_date)
        with self._lock:
            self._seen[seen] = self._seen.get(seen, 0) + 1
            if self._seen[seen] == 1:
                name = hashlib.sha1(repr(seen).encode()).hexdigest()[:16]
                self.files.write(f"{self.root}/seen/{name}.json", json.dumps(seen))

    def noted(self) -> list[tuple[tuple[str, tuple[str, ...], str, float, bool], int]]:
        """What queries of this and earlier sessions read, and how often."""
        out = {}
        for f in self.files.names(f"{self.root}/seen"):
            if f.endswith(".json"):
                seen = _tuples(json.loads(self.files.read(f"{self.root}/seen/{f}")))
                out[seen] = max(1, self._seen.get(seen, 0))
        return sorted(out.items(), key=repr)
