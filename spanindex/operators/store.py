"""Tier files: key-sorted Parquet below one folder a generation, a manifest, and the store's primitive operations."""

from __future__ import annotations

import gc
import json
import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

_local: list[str] = []


def shared_folder(spark: SparkSession) -> str:
    """The folder that spark.checkpoint.dir names; where unset a temporary one for local sessions, on a cluster one below the warehouse."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    if spark.sparkContext.master.startswith("local") and not spark.sparkContext.master.startswith("local-cluster"):
        if not _local:
            _local.append(tempfile.mkdtemp(prefix="interval-tiers-"))
        return "file://" + _local[0]
    return spark.conf.get("spark.sql.warehouse.dir").rstrip("/") + "/_tiers"


def fresh_path(spark: SparkSession, name: str) -> str:
    return f"{shared_folder(spark)}/{name}-{uuid.uuid4().hex}"


class Files:
    """Small file operations of the session's file system."""

    def __init__(self, spark: SparkSession, base: str) -> None:
        self.spark, self.base = spark, base.rstrip("/")
        self._path = spark._jvm.org.apache.hadoop.fs.Path
        self._fs = self._path(self.base).getFileSystem(spark._jsc.hadoopConfiguration())

    def exists(self, name: str) -> bool:
        return self._fs.exists(self._path(f"{self.base}/{name}"))

    def names(self, folder: str) -> list[str]:
        at = self._path(f"{self.base}/{folder}")
        return sorted(s.getPath().getName() for s in self._fs.listStatus(at)) if self._fs.exists(at) else []

    def delete(self, name: str) -> None:
        self._fs.delete(self._path(f"{self.base}/{name}"), True)

    def touch(self, name: str) -> None:
        self._fs.create(self._path(f"{self.base}/{name}"), True).close()

    def _versions(self, name: str) -> list[int]:
        stem = name.removesuffix(".json")
        numbers = [n[len(stem) + 1 : -5] for n in self.names(".") if n.startswith(f"{stem}-") and n.endswith(".json")]
        return sorted(int(n) for n in numbers if n.isdigit())

    def put_json(self, name: str, value: dict) -> None:
        """Published as the next numbered version by one rename; a reader takes the highest, so a stop at any point leaves the old one or the new one.

        The version before is kept for readers that have just looked; older ones go.
        """
        stem, have = name.removesuffix(".json"), self._versions(name)
        aside = self._path(f"{self.base}/_{stem}.{uuid.uuid4().hex}")
        out = self._fs.create(aside, True)
        out.write(bytearray(json.dumps(value).encode()))
        out.close()
        final = self._path(f"{self.base}/{stem}-{have[-1] + 1 if have else 0:09d}.json")
        if self._fs.exists(final) or not self._fs.rename(aside, final):
            raise OSError(f"another writer has published {name}")
        for n in have[:-1]:
            self.delete(f"{stem}-{n:09d}.json")

    def get_json(self, name: str) -> dict:
        have = self._versions(name)
        if not have:
            raise FileNotFoundError(f"{self.base}/{name}")
        stream = self._fs.open(self._path(f"{self.base}/{name.removesuffix('.json')}-{have[-1]:09d}.json"))
        try:
            return json.loads(self.spark._jvm.org.apache.commons.io.IOUtils.toString(stream, "UTF-8"))
        finally:
            stream.close()

    def size(self, name: str) -> int:
        """Bytes below a folder."""
        return self._fs.getContentSummary(self._path(f"{self.base}/{name}")).getLength()


def release(spark: SparkSession) -> None:
    """Has the driver see what nothing refers to any more, so that the shuffle files of ended jobs are deleted now, not when its memory fills."""
    gc.collect()
    spark._jvm.System.gc()


def write_sorted(df: DataFrame, path: str, keys: list[str], partition_by: str | None = None, n: int | None = None, mode: str = "overwrite") -> DataFrame:
    """Bulk load: range-partitioned and sorted on the keys, so row-group statistics prune range reads; zstd, since snappy's files of postings are twice as large."""
    ranged = df.repartitionByRange(n, *keys) if n else df.repartitionByRange(*keys)
    writer = ranged.sortWithinPartitions(*keys).write.mode(mode).option("compression", "zstd").option("parquet.block.size", 8 << 20)
    (writer.partitionBy(partition_by) if partition_by else writer).parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def write(df: DataFrame, path: str) -> DataFrame:
    """An intermediate table, anew."""
    df.write.mode("overwrite").parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def write_append(df: DataFrame, path: str, partition_by: str | None = None) -> DataFrame:
    """Direct write: no ordering step, files as they come."""
    writer = df.write.mode("append")
    (writer.partitionBy(partition_by) if partition_by else writer).parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def get(tier: DataFrame, column: str, key) -> DataFrame:
    return tier.where(F.col(column) == key)


def any_of(column: str, ranges: list[tuple[int, int]]) -> Column:
    """Column within one of the closed ranges of integers: comparisons that reach the files' statistics, where a long IN list would be widened to one range.

    Written as text, since one expression of a hundred comparisons is made faster than a hundred columns.
    """
    one = lambda x, y: f"{column} = {x}" if x == y else f"{column} BETWEEN {x} AND {y}"

    def either(parts: list[str]) -> str:  # a balanced tree, so that no pass recurses deeply
        return parts[0] if len(parts) == 1 else f"({either(parts[: len(parts) // 2])} OR {either(parts[len(parts) // 2 :])})"

    return F.expr(either([one(x, y) for x, y in ranges])) if ranges else F.lit(False)


def gathered(keys: list[int], most: int = 128) -> list[tuple[int, int]]:
    """At most so many ranges that hold all keys, cut at the widest gaps."""
    keys = sorted(set(keys))
    gaps = sorted(range(1, len(keys)), key=lambda i: keys[i - 1] - keys[i])[: most - 1]
    cuts = [0, *sorted(gaps), len(keys)]
    return [(keys[a], keys[b - 1]) for a, b in zip(cuts[:-1], cuts[1:], strict=True)]


def multi_get(tier: DataFrame, column: str, keys: list) -> DataFrame:
    """Batched point reads: the keys sorted and distinct, answered by one scan that skips files and row groups."""
    if not keys:
        return tier.limit(0)
    if not isinstance(keys[0], int):
        return tier.where(F.col(column).isin(sorted(set(keys))))
    ranges = gathered(keys)
    found = tier.where(any_of(column, ranges))
    return found if all(x == y for x, y in ranges) else found.where(F.col(column).isin(sorted(set(keys))))


def scan(tier: DataFrame, low=None, high=None, column: str = "key", side: str | None = None, other_at_least=None) -> DataFrame:
    """Rows with low <= key <= high, either bound open; optionally of one side or with a least other end."""
    conditions: list[Column] = []
    if low is not None:
        conditions.append(F.col(column) >= low)
    if high is not None:
        conditions.append(F.col(column) <= high)
    if side is not None:
        conditions.append(F.col("side") == side)
    if other_at_least is not None:
        conditions.append(F.col("other") >= other_at_least)
    for c in conditions:
        tier = tier.where(c)
    return tier
