"""Where intermediate tables go, reuse of tables within a session, memory of Python workers."""

from __future__ import annotations

import atexit
import ctypes
import shutil
import tempfile
import uuid
from collections.abc import Callable

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

_ROOTS: dict[str, str] = {}
_KEPT: dict[tuple, DataFrame] = {}


def shared_root(spark: SparkSession) -> str:
    """This application's folder in ``spark.checkpoint.dir``; a temporary one where that is unset and the JVM is single."""
    app = spark.sparkContext.applicationId
    if app not in _ROOTS:
        base = spark.sparkContext.getConf().get("spark.checkpoint.dir", None)
        if base is None:
            master = spark.sparkContext.master
            if not master.startswith("local") or master.startswith("local-cluster"):
                raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
            base = tempfile.mkdtemp(prefix="trajcrowd-")
            atexit.register(shutil.rmtree, base, True)
        path = f"{base.rstrip('/')}/trajcrowd-core-{app}"
        hadoop = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
        fs = hadoop.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())
        fs.mkdirs(hadoop)
        fs.deleteOnExit(hadoop)
        _ROOTS[app] = path
    return _ROOTS[app]


def stored(df: DataFrame, tag: str) -> DataFrame:
    """``df`` written to the shared folder and read again: lineage is cut and lost executors cost nothing."""
    path = f"{shared_root(df.sparkSession)}/{tag}-{uuid.uuid4().hex[:12]}"
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def kept(spark: SparkSession, key: tuple, make: Callable[[], DataFrame]) -> DataFrame:
    """The table of ``key``, made and stored on first use in this application."""
    full = (spark.sparkContext.applicationId, *key)
    if full not in _KEPT:
        _KEPT[full] = stored(make(), str(key[0]))
    return _KEPT[full]


def forget(spark: SparkSession) -> None:
    """Lets go of all tables of ``kept`` (for timing)."""
    for key in [k for k in _KEPT if k[0] == spark.sparkContext.applicationId]:
        del _KEPT[key]


def trim() -> None:
    """Gives memory that a worker has freed back to the system: workers live on while other stages need it."""
    pa.default_memory_pool().release_unused()
    if hasattr(libc := ctypes.CDLL(None), "malloc_trim"):
        libc.malloc_trim(0)


#: Rows of a group from which a worker gives back what its steps took.
LARGE_GROUP = 1 << 14


def tidy(kernel: Callable) -> Callable:
    """``kernel`` of one group, followed by ``trim`` where the group was large."""

    def run(rows):
        try:
            return kernel(rows)
        finally:
            if len(rows) >= LARGE_GROUP:
                trim()

    return run
