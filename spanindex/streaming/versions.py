"""Streams of events into intervals: stateful versions, late events, window counts, and a sink into a maintained index."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

OUT = "op string, item_id bigint, lo bigint, hi bigint"
STATE = "items array<bigint>, times array<bigint>"


def _step(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
    items, times = (list(x) for x in state.get) if state.exists else ([], [])
    before = list(zip(times, items, strict=True))
    fresh = pd.concat(list(frames))
    mark = max(0, state.getCurrentWatermarkMs()) * 1000
    late = fresh[fresh["t"] < mark]
    fresh = fresh[fresh["t"] >= mark]
    after = sorted(before + list(zip(fresh["t"].tolist(), fresh["event_id"].tolist(), strict=True)))
    # of versions that a late event splits, the old one goes and its parts come; what stays is not repeated
    old = {(x[1], x[0], y[0]) for x, y in zip(before, before[1:])}
    new = [(x[1], x[0], y[0]) for x, y in zip(after, after[1:])]
    kept = old & set(new)
    rows = [("-", *v) for v in sorted(old - kept)] + [("+", *v) for v in new if v not in kept]
    rows += [("late", i, t, None) for i, t in zip(late["event_id"].tolist(), late["t"].tolist(), strict=True)]
    # nothing before the watermark can come any more, so of the events before it only the last has a neighbour to wait for
    first = max([i for i, x in enumerate(after) if x[0] < mark], default=0)
    state.update(([x[1] for x in after[first:]], [x[0] for x in after[first:]]))
    yield pd.DataFrame(rows, columns=["op", "item_id", "lo", "hi"]).astype({"item_id": "int64", "lo": "int64", "hi": "Int64"})


def versions(stream: DataFrame, entity: str = "user_id", delay: str = "7 days") -> DataFrame:
    """(op, item_id, lo, hi) for a stream of (entity, event_id, t in microseconds): each event closes its entity's open version.

    The newest version of an entity stays open and is not put out.  An event that falls before another splits the version between its
    neighbours (delete one, insert two).  State holds an entity's events from the watermark on and the last one before it; the watermark stays
    ``delay`` behind the newest event.  Events older than the watermark come too late: they change nothing and are put out with op 'late' (lo:
    their time), to be counted.
    """
    marked = stream.withColumn("_at", F.timestamp_micros("t")).withWatermark("_at", delay)
    return marked.groupBy(entity).applyInPandasWithState(_step, OUT, STATE, "append", GroupStateTimeout.NoTimeout)


def sink(maintained):
    """For foreachBatch: commits a micro-batch of changes under its number, so a repeated one changes nothing."""

    def write(batch: DataFrame, number: int) -> None:
        seq = (number + 1) * 2
        # within a batch what is inserted last stands: deletes get the lower number
        ops = batch.where("op != 'late'").select((F.lit(seq) + F.when(F.col("op") == "-", 0).otherwise(1)).alias("seq"), "op", "item_id", "lo", "hi")
        maintained.apply(ops, f"stream-{number}")

    return write


def tumbling(stream: DataFrame, at: str, width: str, watermark: str) -> DataFrame:
    return stream.withWatermark(at, watermark).groupBy(F.window(at, width), "event_type").agg(F.count("*").alias("n"))


def sliding(stream: DataFrame, at: str, width: str, slide: str, watermark: str) -> DataFrame:
    return stream.withWatermark(at, watermark).groupBy(F.window(at, width, slide), "event_type").agg(F.count("*").alias("n"))


def session_counts(stream: DataFrame, entity: str, at: str, gap: str, watermark: str) -> DataFrame:
    return stream.withWatermark(at, watermark).groupBy(entity, F.session_window(at, gap)).agg(F.count("*").alias("n"))
