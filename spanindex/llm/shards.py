"""Packed shuffles: numeric entries travel as binary columns, one row per task flush and shard.

A shard is a range of a 64-bit hash, so every entry with one hash value meets in
one partition.  Packing removes the per-row cost of a shuffle of billions of
small records; ``repartitionById`` puts each shard in a partition of its own.
Columns travel as byte planes, and those that ascend in the input (``STEADY``) as
differences, so the shuffle's compression finds the bytes that say nothing.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

#: Entries that a map task holds back before it writes a row for each shard.
FLUSH_ENTRIES = 1_000_000
#: Columns that are stored as differences of neighbours.
STEADY = ("doc", "a")


def planes(values: np.ndarray, steady: bool) -> bytes:
    """First bytes of all values, then second bytes, and so on."""
    if steady:
        values = values.copy()
        values[1:] -= values[:-1].copy()
    return values.view(np.uint8).reshape(-1, values.itemsize).T.tobytes()


def unplaned(blob: pa.Buffer, dtype: str, steady: bool) -> np.ndarray:
    size = np.dtype(dtype).itemsize
    values = np.ascontiguousarray(np.frombuffer(blob, np.uint8).reshape(size, -1).T).view(dtype).ravel()
    return np.cumsum(values, dtype=dtype) if steady else values


class Packer:
    """Collects column arrays and cuts them by shard; names and dtypes of the columns are fixed."""

    def __init__(self, n_shards: int, dtypes: dict[str, str], flush: int = FLUSH_ENTRIES) -> None:
        self.n, self.dtypes, self.flush_at = n_shards, dtypes, flush
        self.held: list[tuple[np.ndarray, ...]] = []
        self.count = 0

    @staticmethod
    def schema(dtypes: dict[str, str]) -> str:
        return "shard int, " + ", ".join(f"{k} binary" for k in dtypes)

    def add(self, hashes: np.ndarray, *columns: np.ndarray) -> Iterator[pa.RecordBatch]:
        if not len(hashes):
            return
        shard = (((hashes.view(np.uint64) >> np.uint64(32)) * np.uint64(self.n)) >> np.uint64(32)).astype(np.int32)
        self.held.append((shard, *(c.astype(t, copy=False) for c, t in zip(columns, self.dtypes.values(), strict=True))))
        self.count += len(hashes)
        if self.count >= self.flush_at:
            yield from self.flush()

    def flush(self) -> Iterator[pa.RecordBatch]:
        if not self.held:
            return
        cols = [np.concatenate(c) for c in zip(*self.held, strict=True)]
        self.held, self.count = [], 0
        order = np.argsort(cols[0], kind="stable")
        shard = cols[0][order]
        starts = np.flatnonzero(np.r_[True, shard[1:] != shard[:-1]])
        ends = np.r_[starts[1:], len(shard)]
        arrays = [pa.array(shard[starts], pa.int32())]
        for name, c in zip(self.dtypes, cols[1:], strict=True):
            c = c[order]
            arrays.append(pa.array([planes(c[a:b], name in STEADY) for a, b in zip(starts.tolist(), ends.tolist(), strict=True)], pa.binary()))
        yield pa.record_batch(arrays, names=["shard", *self.dtypes])


def unpack(batches: Iterator[pa.RecordBatch], dtypes: dict[str, str]) -> dict[str, np.ndarray] | None:
    """All entries of a partition, or None if it has none."""
    parts: dict[str, list[np.ndarray]] = {k: [] for k in dtypes}
    for batch in batches:
        for k, t in dtypes.items():
            for v in batch.column(batch.schema.get_field_index(k)):
                parts[k].append(unplaned(v.as_buffer(), t, k in STEADY))
    if not next(iter(parts.values())):
        return None
    return {k: np.concatenate(v) for k, v in parts.items()}


def exchange(packed: DataFrame, n_shards: int) -> DataFrame:
    return packed.repartitionById(n_shards, packed["shard"])


def runs(sorted_values: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Start and length of each run of equal values."""
    if not len(sorted_values):
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    starts = np.flatnonzero(np.r_[True, sorted_values[1:] != sorted_values[:-1]])
    return starts, np.diff(np.r_[starts, len(sorted_values)])
