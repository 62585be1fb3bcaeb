"""What every module needs of a session: the package on the executors and a shared folder for staged tables."""

from __future__ import annotations

import atexit
import contextlib
import ctypes
import gc
import os
import tempfile
import uuid
import zipfile
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

_shipped: dict[str, bool] = {}
_folders: dict[str, str] = {}
_staged: dict[str, object] = {}  # paths of this application's staged tables, with their session
_tables: dict[str, str] = {}  # names under which some of them are registered


def ship(spark: SparkSession) -> None:
    """Send this package to the executors once per application, so that kernels can be imported there."""
    app = spark.sparkContext.applicationId
    if app in _shipped:
        return
    root = os.path.dirname(os.path.abspath(__file__))
    target = os.path.join(tempfile.mkdtemp(prefix="twoscan-ship-"), "twoscan_pkg.zip")
    with zipfile.ZipFile(target, "w") as z:
        for folder, _, names in os.walk(root):
            for n in names:
                if n.endswith(".py"):
                    full = os.path.join(folder, n)
                    z.write(full, os.path.join("twoscan", os.path.relpath(full, root)))
    spark.sparkContext.addPyFile(target)
    _shipped[app] = True


def shared_folder(spark: SparkSession) -> str:
    """The folder of ``spark.checkpoint.dir``; a temporary one only in single-process local mode without that setting."""
    found = spark.conf.get("spark.checkpoint.dir", None)
    if found:
        return found.rstrip("/")
    master = spark.sparkContext.master
    if not master.startswith("local") or master.startswith("local-cluster"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
    app = spark.sparkContext.applicationId
    if app not in _folders:
        _folders[app] = tempfile.mkdtemp(prefix="twoscan-shared-")
    return _folders[app]


def stage(df: DataFrame, tag: str) -> DataFrame:
    """Write ``df`` as a Parquet table in the shared folder and read it back: cuts lineage and survives lost executors."""
    spark = df.sparkSession
    path = f"{shared_folder(spark)}/{tag}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    back = spark.read.schema(df.schema).parquet(path)
    back._staged_at = path
    track(spark, path)
    return back


def track(spark: SparkSession, path: str, table: str | None = None) -> None:
    """Have a path of the shared folder, and the table registered on it, removed when the application ends in order."""
    if not _staged:
        atexit.register(_sweep)
    _staged[path] = spark
    if table:
        _tables[path] = table


def _delete(spark: SparkSession, path: str) -> None:
    sc = spark.sparkContext
    where = sc._jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(sc._jsc.hadoopConfiguration()).delete(where, True)
    _staged.pop(path, None)
    if path in _tables:
        spark.sql(f"DROP TABLE IF EXISTS {_tables.pop(path)}")


def _sweep() -> None:
    """Remove what is left when the application ends in order; results may read staged tables until then."""
    for path, spark in list(_staged.items()):
        with contextlib.suppress(Exception):  # the session may be gone already
            _delete(spark, path)


def unstage(*tables: DataFrame | None) -> None:
    """Delete staged tables that nothing reads any more."""
    for df in tables:
        path = getattr(df, "_staged_at", None)
        if path:
            _delete(df.sparkSession, path)


#: Rows of a narrow table that are sent to every executor: some 50 MB there.
MOST_SENT = 500_000


def sent_if_small(staged: DataFrame, most: int = MOST_SENT) -> DataFrame:
    """A staged narrow table, marked for broadcast if it has no more than ``most`` rows; else joins shuffle as they do."""
    return F.broadcast(staged) if staged.count() <= most else staged


def tidy() -> None:
    """Give memory that a Python worker has freed back to the system: workers live on and run other tasks."""
    gc.collect()
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):
        ctypes.CDLL(None).malloc_trim(0)


def tidied(run: Callable[[Iterator], Iterator]) -> Callable[[Iterator], Iterator]:
    """``run`` over a partition's batches, and ``tidy`` once they are through."""

    def wrapped(batches: Iterator) -> Iterator:
        yield from run(batches)
        tidy()

    return wrapped


def slots(spark: SparkSession) -> int:
    """Tasks that run at once, as far as the session knows."""
    return max(2, spark.sparkContext.defaultParallelism)
