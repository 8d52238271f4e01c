"""Connected components by alternating star contractions, lineage cut after every round."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .store import Workspace, tidy


def _forest(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """A spanning forest of the edges of one partition, each node tied to the least of its tree."""
    parent: dict[int, int] = {}
    for batch in batches:
        for a, b in zip(batch["a"].to_pylist(), batch["b"].to_pylist(), strict=True):
            for x in (a, b):
                parent.setdefault(x, x)
            while parent[a] != a:
                parent[a] = parent[parent[a]]
                a = parent[a]
            while parent[b] != b:
                parent[b] = parent[parent[b]]
                b = parent[b]
            if a != b:
                parent[max(a, b)] = min(a, b)
    rows = []
    for x in parent:
        r = x
        while parent[r] != r:
            r = parent[r]
        if r != x:
            rows.append((x, r))
    if rows:
        at = np.array(rows, dtype=np.int64)
        yield pa.record_batch([pa.array(at[:, 0]), pa.array(at[:, 1])], names=["a", "b"])


def components(edges: DataFrame, ws: Workspace, name: str = "cc") -> DataFrame:
    """node, root (the least node of its component) for every node of edges(a, b); isolated nodes don't appear."""
    current = ws.save(edges.where("a != b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).mapInArrow(tidy(_forest), "a bigint, b bigint"), f"{name}0")
    state, turn = None, 0
    while True:
        mark = tuple(current.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first())
        if mark == state:
            break
        state, turn = mark, turn + 1
        both = current.union(current.select("b", "a")).toDF("u", "v")
        least = F.least(F.min("v").over(Window.partitionBy("u")), F.col("u"))
        large = both.withColumn("m", least).where("v > u").select(F.col("v").alias("a"), F.col("m").alias("b")).where("a != b").distinct()
        low = F.min("b").over(Window.partitionBy("a"))
        small = large.withColumn("m", low).select(F.explode(F.array(F.struct("a", F.col("m").alias("b")), F.struct(F.col("b").alias("a"), F.col("m").alias("b")))).alias("e")).select("e.a", "e.b").where("a != b").distinct()
        following = ws.save(small, f"{name}{turn}")
        ws.drop(f"{name}{turn - 1}")
        current = following
    roots = current.groupBy("a").agg(F.min("b").alias("root")).toDF("node", "root")
    return roots.union(current.select(F.col("b").alias("node"), F.col("b").alias("root")).distinct().join(current.select(F.col("a").alias("node")).distinct(), "node", "left_anti"))
