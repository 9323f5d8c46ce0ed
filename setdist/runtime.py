"""What every part shares about the running session: the shared folder, written tables and
shipping this package to the Python workers."""

from __future__ import annotations

import io
import os
import tempfile
import uuid
import zipfile
from contextlib import contextmanager
from pathlib import Path

from pyspark.sql import DataFrame, SparkSession

_CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def shared_dir(spark: SparkSession) -> str:
    """The folder all executors share: spark.checkpoint.dir of the session. Only where that is
    unset (tests on one machine) a local folder is made and set as checkpoint folder."""
    sc = spark.sparkContext
    found = spark.conf.get("spark.checkpoint.dir", None) or sc.getConf().get("spark.checkpoint.dir")
    found = found or sc.getCheckpointDir()
    if not found:
        if not sc.master.startswith("local") or sc.master.startswith("local-cluster"):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        found = "file://" + tempfile.mkdtemp(prefix="setdist-")
        sc.setCheckpointDir(found)
    return found.rstrip("/")


@contextmanager
def shuffle_files_dropped(spark: SparkSession):
    """While it holds, a finished query's shuffle files go at once instead of at the driver's next
    garbage collection, where the session lets that be set."""
    before = spark.conf.get(_CLEANUP, None)
    can = spark.conf.isModifiable(_CLEANUP)
    if can:
        spark.conf.set(_CLEANUP, "true")
    try:
        yield
    finally:
        if can:
            spark.conf.unset(_CLEANUP) if before is None else spark.conf.set(_CLEANUP, before)


class Scratch:
    """Written tables under the shared folder, each a cut of the lineage that outlives a lost
    executor. `drop` removes one as soon as nothing reads it; the rest go with the JVM."""

    def __init__(self, spark: SparkSession, name: str):
        self.spark = spark
        self.root = f"{shared_dir(spark)}/setdist-{name}-{uuid.uuid4().hex}"
        jvm = spark.sparkContext._jvm
        self._path = jvm.org.apache.hadoop.fs.Path
        self._fs = self._path(self.root).getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())
        self._fs.deleteOnExit(self._path(self.root))

    def put(self, df: DataFrame, tag: str, compression: str = "zstd") -> DataFrame:
        path = f"{self.root}/{tag}"
        with shuffle_files_dropped(self.spark):
            df.write.option("compression", compression).parquet(path)
        return self.spark.read.schema(df.schema).parquet(path)

    def bytes(self, tag: str) -> int:
        return int(self._fs.getContentSummary(self._path(f"{self.root}/{tag}")).getLength())

    def drop(self, tag: str) -> None:
        self._fs.delete(self._path(f"{self.root}/{tag}"), True)


def ship_package(spark: SparkSession) -> None:
    """Sends this package to the Python workers, once a session."""
    sc = spark.sparkContext
    if getattr(sc, "_setdist_shipped", False):
        return
    home, out = Path(__file__).parent, io.BytesIO()
    with zipfile.ZipFile(out, "w") as z:
        for p in sorted(home.rglob("*.py")):
            z.write(p, f"{home.name}/{p.relative_to(home)}")
    path = os.path.join(tempfile.mkdtemp(prefix="setdist-"), "setdist_workers.zip")
    Path(path).write_bytes(out.getvalue())
    sc.addPyFile(path)
    sc._setdist_shipped = True


def partitions(spark: SparkSession, rows: DataFrame | None = None, part_bytes: int = 256 << 20) -> int:
    """Shuffle partitions of the session, or more if the plan's own estimate of `rows` needs them to keep
    a part at `part_bytes`."""
    least = int(spark.conf.get("spark.sql.shuffle.partitions"))
    if rows is None:
        return least
    size = int(str(rows._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
    return min(max(least, -(-size // part_bytes)), 1_000_000)
