"""Session helpers: the shared work folder, tables written to it, and size-checked broadcasts."""

from __future__ import annotations

import tempfile
import threading
import uuid
from collections import Counter
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share.

    ``spark.checkpoint.dir`` wins; a checkpoint folder set in code comes next. With neither, a
    local master gets a temporary folder and a cluster gets a folder in the warehouse.
    """
    there = spark.conf.get("spark.checkpoint.dir", None)
    if there:
        return there.rstrip("/")
    sc = spark.sparkContext
    set_in_code = sc._jsc.sc().getCheckpointDir()
    if set_in_code.isDefined():
        return set_in_code.get().rstrip("/")
    if sc.master.startswith("local") and not sc.master.startswith("local-cluster"):
        own = "file://" + tempfile.mkdtemp(prefix="twinfold-checkpoints-")
    else:
        own = spark.conf.get("spark.sql.warehouse.dir").rstrip("/") + "/_checkpoints"
    sc.setCheckpointDir(own)
    return own


_writers: Counter[str] = Counter()
_lock = threading.Lock()
CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


@contextmanager
def shuffles_cleaned(spark: SparkSession):
    """Shuffle files of a write go as it ends. Writes of one session may overlap: the setting returns with the last of them."""
    key = str(spark._jsparkSession.sessionUUID())
    with _lock:
        _writers[key] += 1
        if _writers[key] == 1:
            _before[key] = spark.conf.get(CLEANUP, "false")
            spark.conf.set(CLEANUP, "true")
    try:
        yield
    finally:
        with _lock:
            _writers[key] -= 1
            if not _writers[key]:
                spark.conf.set(CLEANUP, _before.pop(key))


_before: dict[str, str] = {}


class Workspace:
    """Tables of one run, written as Parquet below the shared folder.

    A written table cuts the lineage: losing an executor later costs a reread, not a recompute. A name is
    written once, as earlier plans may still read it. The folder goes when the driver's JVM ends, or by ``drop``.
    """

    def __init__(self, spark: SparkSession, name: str):
        self.spark = spark
        self.root = f"{shared_dir(spark)}/twinfold-{name}-{uuid.uuid4().hex[:12]}"
        self.written: set[str] = set()

    def path(self, name: str) -> str:
        return f"{self.root}/{name}"

    def keep(self, df: DataFrame, name: str) -> DataFrame:
        """Write the table and return a reader of it; a name that is already written is numbered."""
        first, given, n = not self.written, name, 1
        while name in self.written:
            n += 1
            name = f"{given}-{n}"
        self.written.add(name)
        with shuffles_cleaned(self.spark):
            df.write.mode("overwrite").parquet(self.path(name))
        if first:
            target, files = self._files(self.root)
            files.deleteOnExit(target)
        return self.spark.read.schema(df.schema).parquet(self.path(name))

    def finish(self, df: DataFrame, name: str = "result") -> DataFrame:
        """Keep the table and drop all others of the run."""
        out = self.keep(df, name)
        for other in self.written - {name}:
            self.drop(other)
        return out

    def _files(self, path: str):
        target = self.spark._jvm.org.apache.hadoop.fs.Path(path)
        return target, target.getFileSystem(self.spark._jsc.hadoopConfiguration())

    def drop(self, name: str = "") -> None:
        target, files = self._files(self.path(name) if name else self.root)
        files.delete(target, True)
        self.written = self.written - {name} if name else set()


def spread(df: DataFrame, bytes_per_core: int = 32 << 20) -> DataFrame:
    """Rows of a scan dealt out where it is too small to give every core a task, as a file of one row group is; larger
    tables and anything but a scan stay as they are. The rows are the same either way."""
    cores = df.sparkSession.sparkContext.defaultParallelism
    plan = df._jdf.queryExecution().optimizedPlan()
    small = plan.collectLeaves().size() == 1 and int(str(plan.stats().sizeInBytes())) < cores * bytes_per_core
    return df.repartition(cores) if small else df


def broadcast_if_small(df: DataFrame, rows: int, limit: int = 200_000) -> DataFrame:
    """Hint a broadcast only when the counted rows are under the limit; otherwise leave it to the planner."""
    return F.broadcast(df) if rows <= limit else df


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")
