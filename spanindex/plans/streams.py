"""Streaming queries run to their end over the events table."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import store
from ..sources import derive, fixtures
from ..sources.fixtures import FIXTURES, HOUR
from ..streaming import versions


def _replay(spark: SparkSession, sf_dir: str, n_files: int = 4, late: bool = False) -> DataFrame:
    """The events as a file stream in time order; ``late`` swaps the middle two files."""
    path = store.fresh_path(spark, "replay")
    events = spark.read.parquet(f"{sf_dir}/events.parquet").select("event_id", "user_id", "event_type", derive.micros("ts").alias("t"), F.timestamp_micros(derive.micros("ts")).alias("at"))
    low, high = events.agg(F.min("t"), F.max("t")).first()
    order = [0, 2, 1, 3] if late else [0, 1, 2, 3]
    for i in order:
        a, b = low + (high + 1 - low) * i // n_files, low + (high + 1 - low) * (i + 1) // n_files
        events.where((F.col("t") >= a) & (F.col("t") < b)).coalesce(1).write.mode("append").parquet(path)
    return spark.readStream.schema(events.schema).option("maxFilesPerTrigger", 1).parquet(path)


def _finish(stream: DataFrame, mode: str = "append") -> DataFrame:
    """All output of a stream, through a Parquet sink a micro-batch folder each, so that no memory table holds it."""
    spark = stream.sparkSession
    base = store.fresh_path(spark, "stream")

    def write(batch: DataFrame, number: int) -> None:
        batch.withColumn("_batch", F.lit(number)).write.mode("overwrite").parquet(f"{base}/out/b={number}")

    q = stream.writeStream.outputMode(mode).option("checkpointLocation", f"{base}/checkpoint-{uuid.uuid4().hex}").trigger(availableNow=True).foreachBatch(write).start()
    q.awaitTermination()
    return spark.read.parquet(f"{base}/out").drop("b")


def _stream_versions(spark: SparkSession, sf_dir: str, late: bool = False) -> DataFrame:
    # a file is a quarter of the 29 days, and a swapped one comes two quarters late
    log = _finish(versions.versions(_replay(spark, sf_dir, late=late).select("event_id", "user_id", "t"), delay="16 days"))
    # deletes of a micro-batch come before its inserts; the last operation on a triple stands
    ops = log.withColumn("seq", F.col("_batch") * 2 + F.when(F.col("op") == "-", 0).otherwise(1))
    last = ops.groupBy("item_id", "lo", "hi").agg(F.max_by("op", "seq").alias("op"))
    return last.where("op = '+'").select("item_id", "lo", "hi")


def _stream_too_late(spark: SparkSession, sf_dir: str) -> DataFrame:
    """With a day's patience the swapped file comes too late as a whole: its events are counted and the rest are as if it had never come."""
    log = _finish(versions.versions(_replay(spark, sf_dir, late=True).select("event_id", "user_id", "t"), delay="1 day"))
    kinds = log.groupBy("item_id", "lo", "hi").agg(F.max_by("op", F.struct("_batch", F.col("op") == "+")).alias("op"))
    return kinds.where("op != '-'").groupBy("op").agg(F.count("*").alias("n"))


_CLOSED = "SELECT item_id, lo, hi FROM (SELECT event_id AS item_id, epoch_us(ts) AS lo, lead(epoch_us(ts)) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS hi FROM events) WHERE hi IS NOT NULL"


def _complete(counts: DataFrame) -> DataFrame:
    last = _finish(counts, "complete")
    return last.where(F.col("_batch") == last.agg(F.max("_batch")).first()[0]).drop("_batch")


def _tumbling(spark: SparkSession, sf_dir: str) -> DataFrame:
    c = _complete(versions.tumbling(_replay(spark, sf_dir), "at", "1 day", "2 days"))
    return c.select(F.unix_micros("window.start").alias("t0"), "event_type", "n")


def _sliding(spark: SparkSession, sf_dir: str) -> DataFrame:
    c = _complete(versions.sliding(_replay(spark, sf_dir), "at", "6 hours", "3 hours", "2 days"))
    return c.select(F.unix_micros("window.start").alias("t0"), "event_type", "n")


def _session(spark: SparkSession, sf_dir: str) -> DataFrame:
    c = _complete(versions.session_counts(_replay(spark, sf_dir), "user_id", "at", "4 hours", "2 days"))
    return c.select("user_id", F.unix_micros("session_window.start").alias("lo"), (F.unix_micros("session_window.end") - 4 * HOUR).alias("hi"), "n")


def queries() -> dict:
    return {
        "stream_versions": lambda s, d: _stream_versions(s, d),
        "stream_late_split": lambda s, d: _stream_versions(s, d, late=True),
        "stream_too_late": _stream_too_late,
        "stream_tumbling": _tumbling,
        "stream_sliding": _sliding,
        "stream_session": _session,
    }


def oracle_sql() -> dict[str, str]:
    day = 24 * HOUR
    sessions = f"SELECT user_id, t, sum(o) OVER (PARTITION BY user_id ORDER BY t, event_id ROWS UNBOUNDED PRECEDING) AS no FROM (SELECT *, CASE WHEN t - lag(t) OVER (PARTITION BY user_id ORDER BY t, event_id) >= {4 * HOUR} THEN 1 ELSE 0 END AS o FROM (SELECT event_id, user_id, epoch_us(ts) AS t FROM events))"
    return {
        "stream_versions": _CLOSED,
        "stream_late_split": _CLOSED,
        "stream_too_late": "WITH x AS (SELECT epoch_us(ts) AS t, user_id FROM events), s AS (SELECT min(t) AS a, max(t) + 1 - min(t) AS w FROM x), y AS (SELECT t, user_id, t >= a + w * 1 // 4 AND t < a + w * 2 // 4 AS late FROM x, s) SELECT 'late' AS op, count(*) AS n FROM y WHERE late HAVING count(*) > 0 UNION ALL SELECT '+', CAST(sum(n - 1) AS BIGINT) FROM (SELECT count(*) AS n FROM y WHERE NOT late GROUP BY user_id) HAVING sum(n - 1) > 0",
        "stream_tumbling": f"SELECT epoch_us(ts) // {day} * {day} AS t0, event_type, count(*) AS n FROM events GROUP BY 1, 2",
        "stream_sliding": f"SELECT t0, event_type, count(*) AS n FROM (SELECT event_type, unnest([epoch_us(ts) // {3 * HOUR} * {3 * HOUR}, epoch_us(ts) // {3 * HOUR} * {3 * HOUR} - {3 * HOUR}]) AS t0 FROM events) GROUP BY 1, 2",
        "stream_session": f"SELECT user_id, min(t) AS lo, max(t) AS hi, count(*) AS n FROM ({sessions}) GROUP BY user_id, no",
    }


__all__ = ["FIXTURES", "fixtures", "oracle_sql", "queries"]
