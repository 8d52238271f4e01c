"""Analytics over intervals and hits: profiles, concurrency, groupings."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import tree


def enrich(hits: DataFrame, details: DataFrame, key: str = "item_id", item: str = "item_id") -> DataFrame:
    """Hits with the columns of their items in another table, equal ids joined; hits without details go, as in an inner join."""
    return hits.join(details if key == item else details.withColumnRenamed(key, item), item)


def alive_profile(iv: DataFrame, width: int) -> DataFrame:
    """bucket, n_alive: intervals alive at some instant of each bucket of the given width; sums of differences, no explosion."""
    steps = iv.select(F.explode(F.array(F.struct(F.floor(F.col("lo") / width).alias("bucket"), F.lit(1).alias("d")), F.struct((F.floor(F.col("hi") / width) + 1).alias("bucket"), F.lit(-1).alias("d")))).alias("s")).select("s.*")
    per = steps.groupBy("bucket").agg(F.sum("d").alias("d"))
    # one row for each bucket that is an endpoint's: the window is over buckets, not intervals
    return per.select("bucket", F.sum("d").over(Window.orderBy("bucket")).cast("bigint").alias("n_alive"))


def max_concurrency(iv: DataFrame, m: int = 64) -> DataFrame:
    """The most intervals alive at one instant: running sums within ranges of instants, on top of the sums of the ranges before."""
    begins, ends = iv.groupBy(F.col("lo").alias("key")).agg(F.count("*").alias("n_in")), iv.groupBy(F.col("hi").alias("key")).agg(F.count("*").alias("n_out"))
    both = begins.join(ends, "key", "full").select("key", F.coalesce("n_in", F.lit(0)).alias("n_in"), F.coalesce("n_out", F.lit(0)).alias("n_out"))
    placed = both.withColumn("_b", tree.bucket_of(F.col("key"), tree.splitters(both.select("key"), m)))
    earlier = Window.orderBy("_b").rowsBetween(Window.unboundedPreceding, -1)
    starts = placed.groupBy("_b").agg(F.sum(F.col("n_in") - F.col("n_out")).alias("d")).select("_b", F.coalesce(F.sum("d").over(earlier), F.lit(0)).alias("_start"))
    w = Window.partitionBy("_b").orderBy("key")
    # an interval is alive at its end, so ends count from the next instant on
    running = F.col("_start") + F.sum("n_in").over(w) - F.coalesce(F.sum("n_out").over(w.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    return placed.join(F.broadcast(starts), "_b").select(running.alias("alive")).agg(F.max("alive").cast("bigint").alias("max_alive"))
