"""Session settings, shared folders and measures of what a plan does."""

from __future__ import annotations

import atexit
import contextlib
import re
import tempfile
import time
import uuid
import zipfile
from dataclasses import dataclass
from pathlib import Path

from pyspark.sql import DataFrame, SparkSession

#: Run-time settings that the plans rely on.  All are safe for correctness.
SETTINGS = {
    "spark.sql.legacy.bucketedTableScan.outputOrdering": "true",
    "spark.sql.requireAllClusterKeysForCoPartition": "false",
    "spark.sql.sources.bucketing.enabled": "true",
    "spark.sql.sources.bucketing.autoBucketedScan.enabled": "true",
    "spark.sql.adaptive.enabled": "true",
    "spark.sql.adaptive.skewJoin.enabled": "true",
    "spark.sql.session.timeZone": "UTC",
}


def configure(spark: SparkSession) -> SparkSession:
    """Set what can be set at run time; a session started elsewhere stays as it is otherwise."""
    for k, v in SETTINGS.items():
        if spark.conf.get(k, None) != v:
            spark.conf.set(k, v)
    return spark


def build(cores: int | str = "*", **conf: str) -> SparkSession:
    b = SparkSession.builder.master(f"local[{cores}]").appName("groupwise").config("spark.ui.enabled", "false")
    for k, v in {**SETTINGS, **conf}.items():
        b = b.config(k, v)
    return b.getOrCreate()


_shipped: set[str] = set()


def ship(spark: SparkSession) -> None:
    """Send this package to the executors, once per application.

    Python functions of an operator name its modules, which a worker may not find on its own path.
    """
    sc = spark.sparkContext
    if sc.applicationId in _shipped:
        return
    home = Path(__file__).resolve().parent
    target = Path(tempfile.mkdtemp(prefix="groupwise-")).resolve() / f"{home.name}.zip"
    with zipfile.ZipFile(target, "w", zipfile.ZIP_DEFLATED) as z:
        for f in sorted(home.rglob("*.py")):
            z.write(f, f.relative_to(home.parent))
    sc.addPyFile(str(target))
    _shipped.add(sc.applicationId)


def shared_folder(spark: SparkSession) -> str:
    """A folder that the driver and all executors reach: next to the checkpoints."""
    named = spark.conf.get("spark.groupwise.home", None)
    if named:
        return named
    checkpoints = spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if checkpoints:
        return f"{checkpoints.rstrip('/')}/groupwise"
    if not spark.sparkContext.master.startswith("local"):
        raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    return "/tmp/groupwise"  # driver and executors are one process


_scratch: dict[str, SparkSession] = {}


def scratch(spark: SparkSession, kind: str) -> str:
    """A new folder below the shared one for results of one run; it goes when the driver's Python ends."""
    path = f"{shared_folder(spark)}/{kind}/{uuid.uuid4().hex}"
    if not _scratch:
        atexit.register(_clean)
    _scratch[path] = spark
    return path


def discard(path: str) -> None:
    """Remove a scratch folder whose readers are done."""
    spark = _scratch.pop(path, None)
    if spark is not None:
        Files(spark).remove(path)


def _clean() -> None:
    with contextlib.suppress(Exception):  # the session may have ended first
        for path in list(_scratch):
            discard(path)


class Files:
    """Files of the shared folder, through Spark's own file systems."""

    def __init__(self, spark: SparkSession) -> None:
        self._jvm = spark.sparkContext._jvm
        self._conf = spark.sparkContext._jsc.hadoopConfiguration()

    def _at(self, path: str):
        p = self._jvm.org.apache.hadoop.fs.Path(path)
        return p.getFileSystem(self._conf), p

    def exists(self, path: str) -> bool:
        fs, p = self._at(path)
        return fs.exists(p)

    def read(self, path: str) -> str:
        fs, p = self._at(path)
        stream = fs.open(p)
        try:
            return self._jvm.org.apache.commons.io.IOUtils.toString(stream, "UTF-8")
        finally:
            stream.close()

    def write(self, path: str, text: str) -> None:
        """Write aside, then rename: readers see the old file or the new one."""
        fs, p = self._at(f"{path}.{time.time_ns()}")
        out = fs.create(p, True)
        out.write(bytearray(text.encode()))
        out.close()
        _, to = self._at(path)
        fs.delete(to, False)
        fs.rename(p, to)

    def remove(self, path: str) -> None:
        fs, p = self._at(path)
        fs.delete(p, True)

    def size(self, path: str) -> int:
        """Bytes of all data files under a folder."""
        fs, p = self._at(path)
        if not fs.exists(p):
            return 0
        total, files = 0, fs.listFiles(p, True)
        while files.hasNext():
            f = files.next()
            if not f.getPath().getName().startswith(("_", ".")):
                total += f.getLen()
        return total

    def copy(self, source: str, target: str) -> int:
        """Copy the bytes of one file; returns how many."""
        fs, p = self._at(source)
        to, q = self._at(target)
        self._jvm.org.apache.hadoop.fs.FileUtil.copy(fs, p, to, q, False, True, self._conf)
        return to.getFileStatus(q).getLen()

    def local(self, path: str) -> str:
        """The path as Arrow's file systems take it: without the scheme of local files."""
        return path.removeprefix("file://").removeprefix("file:")

    def names(self, path: str) -> list[str]:
        """Data files right under a folder."""
        fs, p = self._at(path)
        found = [s for s in fs.listStatus(p) if s.isFile()] if fs.exists(p) else []
        return sorted(n for n in (s.getPath().getName() for s in found) if not n.startswith(("_", ".")))

    def folders(self, path: str) -> list[str]:
        fs, p = self._at(path)
        return sorted(s.getPath().getName() for s in fs.listStatus(p) if s.isDirectory()) if fs.exists(p) else []


# ---- measures ----------------------------------------------------------------------------------


def plan_text(df: DataFrame) -> str:
    """The physical plan before adaptive changes."""
    return df._jdf.queryExecution().executedPlan().toString()


@dataclass(frozen=True)
class Shape:
    """Operators of a physical plan that move, sort or replicate rows."""

    exchanges: int
    sorts: int
    broadcasts: int
    merge_joins: int


def shape(df: DataFrame) -> Shape:
    text = plan_text(df).split("== Initial Plan ==")[-1]
    n = lambda word: len(re.findall(rf"(?m)^[\s:+\-*()\d]*{word}\b", text))
    return Shape(n("Exchange"), n("Sort"), n("BroadcastExchange"), n("SortMergeJoin"))


@dataclass
class Work:
    """Bytes and rounds of everything that ran inside a ``measured`` block."""

    seconds: float = 0.0
    stages: int = 0
    input_bytes: int = 0
    shuffle_bytes: int = 0
    output_bytes: int = 0
    largest_task_shuffle: int = 0


class measured:
    """``with measured(spark) as w:`` fills ``w`` from the status store at the end."""

    def __init__(self, spark: SparkSession) -> None:
        self._spark, self.work = spark, Work()

    def _stages(self) -> list:
        sc = self._spark.sparkContext
        sc._jsc.sc().listenerBus().waitUntilEmpty(30_000)
        gateway = sc._gateway
        quantiles = gateway.new_array(gateway.jvm.double, 1)
        quantiles[0] = 1.0
        none = gateway.jvm.java.util.ArrayList()
        found = sc._jsc.sc().statusStore().stageList(none, False, True, quantiles, none)
        return [found.apply(i) for i in range(found.size())]

    def __enter__(self) -> Work:
        self._before = {(s.stageId(), s.attemptId()) for s in self._stages()}
        self._t = time.perf_counter()
        return self.work

    def __exit__(self, *_) -> None:
        w = self.work
        w.seconds = time.perf_counter() - self._t
        for s in self._stages():
            if (s.stageId(), s.attemptId()) not in self._before and s.numCompleteTasks():
                w.stages += 1
                w.input_bytes += s.inputBytes()
                w.shuffle_bytes += s.shuffleWriteBytes()
                w.output_bytes += s.outputBytes()
                spread = s.taskMetricsDistributions()
                if spread.isDefined():
                    read = spread.get().shuffleReadMetrics().readBytes()
                    w.largest_task_shuffle = max(w.largest_task_shuffle, int(read.apply(0)))
