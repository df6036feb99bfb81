"""Session helpers: a default local session, and the shared folder for intermediate tables."""

from __future__ import annotations

import atexit
import gc
import os
import sys
import tempfile
import uuid
import zipfile
from pathlib import Path

from pyspark.sql import DataFrame, SparkSession

_PACKAGE = Path(__file__).resolve().parent
_written: list[str] = []
#: Arrow batches that keep a Python worker's memory small on long texts: setting -> (Spark's default, ours). Set only where still the default.
_BATCHES = {"spark.sql.execution.arrow.maxRecordsPerBatch": ("10000", "1024"), "spark.sql.execution.arrow.maxBytesPerBatch": ("67108864b", "16m")}


def get_spark(app: str = "pairforge", cores: str | int = "*", **conf: str) -> SparkSession:
    """A session with the settings the operators are tuned for; a running session wins."""
    b = SparkSession.builder.appName(app).master(f"local[{cores}]")
    base = {
        "spark.sql.adaptive.enabled": "true",
        "spark.sql.session.timeZone": "UTC",
        "spark.sql.execution.arrow.pyspark.enabled": "true",
        "spark.ui.enabled": "false",
        "spark.ui.showConsoleProgress": "false",
    }
    for k, v in (base | conf).items():
        b = b.config(k, v)
    return b.getOrCreate()


def shared_dir(spark: SparkSession) -> str:
    """The cluster's shared folder (spark.checkpoint.dir). Where none is set, a local master gets a folder of its own; a cluster is refused, as its executors could not share it."""
    at = spark.conf.get("spark.checkpoint.dir", None)
    if not at:
        made = spark.sparkContext._jsc.sc().getCheckpointDir()
        if made.isDefined():
            at = made.get()
        elif not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        else:
            at = f"file://{tempfile.mkdtemp(prefix='pairforge-')}"
            spark.sparkContext.setCheckpointDir(at)
    return at.rstrip("/")


def staged(df: DataFrame, name: str = "t", partition_by: list[str] | None = None) -> DataFrame:
    """Write df to the shared folder and read it back: cuts lineage and survives lost executors."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/pairforge-{name}-{uuid.uuid4().hex}"
    if not _written:
        atexit.register(_sweep)
    _written.append(path)
    w = df.write.option("compression", "zstd")
    (w.partitionBy(*partition_by) if partition_by else w).parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._staged_path = path
    return out


def drop_staged(df: DataFrame) -> None:
    """Delete a table made by staged(), once nothing reads it any more."""
    path = getattr(df, "_staged_path", None)
    if path:
        _delete(df.sparkSession, path)
        _written.remove(path)


def _delete(spark: SparkSession, path: str) -> None:
    jvm = spark.sparkContext._jvm
    p = jvm.org.apache.hadoop.fs.Path(path)
    p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(p, True)


def _sweep() -> None:
    spark = SparkSession.getActiveSession()
    for path in list(_written):
        try:
            if spark is not None:
                _delete(spark, path)
        except Exception:  # the session may be gone at exit
            return


def ship_package(spark: SparkSession) -> None:
    """Make this package importable in Python workers where PYTHONPATH does not have it yet."""
    for key, (usual, ours) in _BATCHES.items():
        if spark.conf.get(key, usual) == usual:
            spark.conf.set(key, ours)
    root = str(_PACKAGE.parent)
    sc = spark.sparkContext
    if getattr(sc, "_pairforge_shipped", False):
        return
    seen = [os.path.abspath(p) for p in os.environ.get("PYTHONPATH", "").split(os.pathsep) if p]
    if root not in seen and os.path.abspath(os.getcwd()) != root:
        at = os.path.join(tempfile.mkdtemp(prefix="pairforge-"), "pairforge_pkg.zip")
        with zipfile.ZipFile(at, "w") as z:
            for p in _PACKAGE.rglob("*.py"):
                z.write(p, p.relative_to(_PACKAGE.parent))
        sc.addPyFile(at)
        sys.path[:] = [p for p in sys.path if not p.endswith("pairforge_pkg.zip")]
    sc._pairforge_shipped = True


def release(spark: SparkSession) -> None:
    """Let Spark drop the shuffle files of plans that nothing refers to any more.

    They go when the driver collects its garbage, which a long job of several stages does not wait for.
    """
    gc.collect()
    spark.sparkContext._jvm.System.gc()
