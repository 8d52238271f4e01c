"""Shared-folder tables that cut lineage, and size-checked broadcasting.

Intermediate results go to Parquet tables below the folder that the session
names in ``spark.checkpoint.dir``; every executor sees that folder, so losing an
executor costs a re-read and nothing else.  Where the setting is absent, a local
session gets a temporary folder and a cluster the folder of its warehouse.
"""

from __future__ import annotations

import atexit
import contextlib
import ctypes
import os
import tempfile
import uuid
import zipfile
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

_local_root: list[str] = []


def shared_root(spark: SparkSession) -> str:
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named
    if spark.sparkContext.master.startswith("local") and not spark.sparkContext.master.startswith("local-cluster"):
        if not _local_root:
            _local_root.append(tempfile.mkdtemp(prefix="corpus-tables-"))
        return "file://" + _local_root[0]
    return spark.conf.get("spark.sql.warehouse.dir").rstrip("/") + "/_work"


class Workspace:
    """Tables of one run of one operator; each name can be dropped as soon as it has been used.

    What is left goes by ``close``, by ``close_since`` once a result that was read from it is saved, or when the driver ends.
    """

    def __init__(self, spark: SparkSession, name: str) -> None:
        self.spark = spark
        self.base = f"{shared_root(spark).rstrip('/')}/{name}-{uuid.uuid4().hex}"
        self._conf = spark._jsc.hadoopConfiguration()
        if not _open:
            atexit.register(close_since, 0)
        _open.append(self)

    def save(self, df: DataFrame, name: str) -> DataFrame:
        path = f"{self.base}/{name}"
        df.write.mode("overwrite").parquet(path)
        return self.spark.read.schema(df.schema).parquet(path)

    def _delete(self, at: str) -> None:
        path = self.spark._jvm.org.apache.hadoop.fs.Path(at)
        path.getFileSystem(self._conf).delete(path, True)

    def drop(self, *names: str) -> None:
        for name in names:
            self._delete(f"{self.base}/{name}")

    def close(self) -> None:
        self._delete(self.base)


_open: list[Workspace] = []


def opened() -> int:
    """A mark for ``close_since``."""
    return len(_open)


def close_since(mark: int) -> None:
    """Deletes all workspaces opened since the mark; one whose session is gone stays where it is."""
    while len(_open) > mark:
        with contextlib.suppress(Exception):
            _open.pop().close()


def _release() -> None:
    """Gives freed memory back to the system: Python workers live on between tasks, and what they keep, their executor lacks."""
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (OSError, AttributeError):  # another C library
        pass


def tidy(run: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """The same function for mapInArrow, with the worker's memory released at the end of each task."""

    def tidied(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        try:
            yield from run(batches)
        finally:
            _release()

    return tidied


def partitions(spark: SparkSession, n: int, per: int) -> int:
    """Shuffle partitions for n entries at about ``per`` each: never below the session's setting."""
    return max(int(spark.conf.get("spark.sql.shuffle.partitions")), -(-n // per))


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


_shipped: set[str] = set()


def ship(spark: SparkSession) -> None:
    """Sends this package to the executors, once a session, unless their Python path has it anyway."""
    root = os.path.dirname(os.path.dirname(os.path.dirname(os.path.abspath(__file__))))
    app = spark.sparkContext.applicationId
    if app in _shipped or os.getcwd() == root or root in os.environ.get("PYTHONPATH", "").split(os.pathsep):
        return
    path = os.path.join(tempfile.mkdtemp(prefix="package-"), "spanindex_package.zip")
    with zipfile.ZipFile(path, "w") as z:
        for folder, _, files in os.walk(os.path.join(root, "spanindex")):
            for f in files:
                if f.endswith(".py"):
                    full = os.path.join(folder, f)
                    z.write(full, os.path.relpath(full, root))
    spark.sparkContext.addPyFile(path)
    _shipped.add(app)


def shipped(f: Callable[[SparkSession, str], DataFrame]) -> Callable[[SparkSession, str], DataFrame]:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        ship(spark)
        return f(spark, sf_dir)

    return run
