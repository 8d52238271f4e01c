"""Cost measures: sizes, rows and nodes touched, timings."""

from __future__ import annotations

import statistics
import time
from collections.abc import Callable
from concurrent.futures import ThreadPoolExecutor

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators import batch, store
from ..operators.index import Index


def tree_visits(index: Index, queries: DataFrame) -> DataFrame:
    """qid, gets, rounds: nodes whose span meets each query (single reads) and levels (batched reads), by arithmetic alone."""
    h, s = index.height, index.n_slots
    at_a = batch.located(queries.select(F.col("qid").alias("pid"), F.col("a").alias("at")), index).select(F.col("pid").alias("qid"), F.col("r").alias("ra"), F.col("exact").alias("ea"))
    at_b = batch.located(queries.select(F.col("qid").alias("pid"), F.col("b").alias("at")), index).select(F.col("pid").alias("qid"), F.col("r").alias("rb"))
    first = F.greatest(F.lit(0), F.when(F.col("ea"), F.col("ra") - 1).otherwise(F.col("ra")))
    last = F.least(F.lit(s - 1), F.col("rb"))
    wide = F.transform(F.sequence(F.lit(0), F.lit(h)), lambda j: F.call_function("shiftright", F.col("last"), j) - F.call_function("shiftright", F.col("first"), j) + 1)
    return at_a.join(at_b, "qid").withColumns({"first": first.cast("bigint"), "last": last.cast("bigint")}).select("qid", F.aggregate(wide, F.lit(0).cast("bigint"), lambda x, y: x + y).alias("gets"), F.lit(h + 1).cast("bigint").alias("rounds"))


def boundary_rows_read(index: Index, queries: DataFrame) -> DataFrame:
    """qid, range_rows, prefix_rows: boundary rows inside each query, and right-pointing rows up to its begin."""
    ends = lambda c, inclusive, side: _count_below(index, queries, c, inclusive, side)
    upto, below, prefix = ends("b", True, None), ends("a", False, None), ends("a", True, "R")
    return upto.join(below.withColumnRenamed("n", "m"), "qid").join(prefix.withColumnRenamed("n", "prefix_rows"), "qid").select("qid", (F.col("n") - F.col("m")).alias("range_rows"), "prefix_rows")


def _count_below(index: Index, queries: DataFrame, column: str, inclusive: bool, side: str | None) -> DataFrame:
    """For each query the number of boundary rows with key <= (or <) its bound: counts by key, summed in splitter buckets, looked up as-of."""
    from pyspark.sql import Window

    from ..operators import tree

    rows = index.boundary.where(F.col("side") == side) if side else index.boundary
    known = rows.groupBy("key").count().select("key", F.col("count").alias("c"), F.lit(None).cast("bigint").alias("qid"), F.lit(0 if inclusive else 1).alias("_kind"))
    asked = queries.select(F.col(column).alias("key"), F.lit(0).cast("bigint").alias("c"), "qid", F.lit(1 if inclusive else 0).alias("_kind"))
    both = known.unionByName(asked).withColumn("_b", tree.bucket_of(F.col("key"), index.cuts))
    own = F.sum("c").over(Window.partitionBy("_b").orderBy("key", "_kind").rowsBetween(Window.unboundedPreceding, 0))
    before = Window.orderBy("_b").rowsBetween(Window.unboundedPreceding, -1)
    starts = both.groupBy("_b").agg(F.sum("c").alias("s")).select("_b", F.coalesce(F.sum("s").over(before), F.lit(0)).alias("_start"))
    return both.withColumn("_own", own).where("qid IS NOT NULL").join(F.broadcast(starts), "_b").select("qid", (F.col("_own") + F.col("_start")).cast("bigint").alias("n"))


def time_runs(make: Callable[[], DataFrame], reps: int = 20, seconds: float | None = None) -> tuple[float, float, int]:
    """Mean and standard deviation in seconds, and the number of runs; every run goes to the noop sink.

    With ``seconds`` no run starts after so long, five runs (or ``reps``, if fewer) excepted.
    """
    took: list[float] = []
    while len(took) < reps and (seconds is None or sum(took) < seconds or len(took) < 5):
        began = time.perf_counter()
        make().write.format("noop").mode("overwrite").save()
        took.append(time.perf_counter() - began)
    return statistics.mean(took), statistics.stdev(took) if len(took) > 1 else 0.0, len(took)


def pooled_gets(tier: DataFrame, column: str, keys: list, n_threads: int = 8) -> int:
    """Rows found by one job a key from a pool of threads: the variant that batched reads replace."""
    with ThreadPoolExecutor(n_threads) as pool:
        return sum(pool.map(lambda k: store.get(tier, column, k).count(), keys))
