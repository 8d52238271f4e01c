"""Optimal length buckets and token-budget batches.

``pack`` counts tokens (maximal runs of non-blank characters), gathers the global
length histogram, finds by dynamic programming the bucket boundaries that
minimise total padding, and cuts each bucket into batches whose padded size
stays within the token budget.

Defined results
  * null, empty or blank text: zero tokens, bucket -1, null batch (never batched);
  * a text longer than the budget: a batch of its own, never cut;
  * repeated rows: each is a sequence of its own; equal lengths are batched by doc_id;
  * null doc_id: batched like any other, after the numbered ones of its bucket;
  * empty table: no rows; other columns of the input are ignored.

Only the histogram reaches the driver: one row per distinct length, whatever the
number of documents.  Ranks inside a bucket come from per-range row numbers plus
prefix sums of range counts, so no window ever spans a whole bucket.  Ranges are
cut by Spark's range partitioner, hence hold about as many rows each however the
ids are spread; rows without id are spread by the task that read them.
"""

from __future__ import annotations

from bisect import bisect_left

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .store import Workspace, partitions, table

BLANK = " \\t\\n\\r\\f"
#: Rows per rank range.
RANGE_ROWS = 1 << 20


def boundaries(histogram: list[tuple[int, int]], k: int) -> list[int]:
    """Upper bounds of at most k buckets with the least padding over (length, count) rows.

    Minimises sum(count * (bound - length)).  Each round of the dynamic program
    is a lower envelope of lines queried at increasing lengths, so the whole
    takes O(k * distinct lengths) exact integer steps.
    """
    rows = sorted((length, n) for length, n in histogram if n)
    if not rows:
        return []
    n = len(rows)
    lengths = [r[0] for r in rows]
    counts, sums = [0], [0]
    for length, c in rows:
        counts.append(counts[-1] + c)
        sums.append(sums[-1] + c * length)
    k = min(k, n)
    cost: list[int | None] = [0] + [None] * n
    back: list[list[int]] = []
    for _ in range(k):
        new: list[int | None] = [0] + [None] * n
        came = [0] * (n + 1)
        hull: list[tuple[int, int, int]] = []  # slope, intercept, index
        head = 0
        for j in range(1, n + 1):
            i = j - 1
            if cost[i] is not None:
                m, b = -counts[i], cost[i] + sums[i]
                while len(hull) - head >= 2:
                    (m1, b1, _), (m2, b2, _) = hull[-2], hull[-1]
                    if (b - b1) * (m1 - m2) <= (b2 - b1) * (m1 - m):
                        hull.pop()
                    else:
                        break
                hull.append((m, b, i))
            x = lengths[j - 1]
            while len(hull) - head >= 2 and hull[head + 1][0] * x + hull[head + 1][1] <= hull[head][0] * x + hull[head][1]:
                head += 1
            if len(hull) > head:
                m, b, i = hull[head]
                new[j] = x * counts[j] - sums[j] + m * x + b
                came[j] = i
        back.append(came)
        cost = new
    bounds, j = [], n
    for came in reversed(back):
        if j == 0:
            break
        bounds.append(lengths[j - 1])
        j = came[j]
    return bounds[::-1]


def padding(histogram: list[tuple[int, int]], bounds: list[int]) -> int:
    """Padding tokens that the given bounds cost."""
    return sum(n * (bounds[bisect_left(bounds, length)] - length) for length, n in histogram)


def token_lengths(docs: DataFrame) -> DataFrame:
    return docs.select("doc_id", F.coalesce(F.regexp_count("text", F.lit(f"[^{BLANK}]+")), F.lit(0)).cast("bigint").alias("n_tokens"))


def pack(docs: DataFrame, buckets: int = 16, token_budget: int = 65536, workspace: Workspace | None = None) -> DataFrame:
    """doc_id, n_tokens, bucket, bucket_len, batch_id, slot: one row for each input row."""
    spark = docs.sparkSession
    ws = workspace or Workspace(spark, "packing")
    lengths = ws.save(token_lengths(docs).withColumn("_salt", F.when(F.col("doc_id").isNull(), F.spark_partition_id())), "lengths")
    histogram = [(r[0], r[1]) for r in lengths.where("n_tokens > 0").groupBy("n_tokens").count().collect()]
    bounds = boundaries(histogram, buckets)
    bucket, bound = F.lit(-1), F.lit(None).cast("bigint")
    for i in reversed(range(len(bounds))):
        at = (F.col("n_tokens") > 0) & (F.col("n_tokens") <= bounds[i])
        bucket, bound = F.when(at, i).otherwise(bucket), F.when(at, F.lit(bounds[i]).cast("bigint")).otherwise(bound)
    n_ranges = partitions(spark, lengths.count(), RANGE_ROWS)
    ranged = lengths.withColumns({"bucket": bucket.cast("int"), "bucket_len": bound}).repartitionByRange(n_ranges, F.col("doc_id").asc_nulls_last(), "_salt")
    placed = ws.save(ranged.withColumn("_range", F.spark_partition_id()).drop("_salt"), "placed")
    ws.drop("lengths")
    before = Window.partitionBy("bucket").orderBy("_range").rowsBetween(Window.unboundedPreceding, -1)
    starts = placed.groupBy("bucket", "_range").count().select("bucket", "_range", F.coalesce(F.sum("count").over(before), F.lit(0)).alias("_start"))
    own = Window.partitionBy("bucket", "_range").orderBy(F.col("doc_id").asc_nulls_last(), "n_tokens")
    ranked = placed.withColumn("_own", F.row_number().over(own) - 1).join(starts, ["bucket", "_range"])
    rank = F.col("_start") + F.col("_own")
    room = F.greatest(F.lit(1).cast("bigint"), F.floor(F.lit(token_budget) / F.col("bucket_len")))
    return ranked.select(
        "doc_id",
        "n_tokens",
        "bucket",
        "bucket_len",
        F.when(F.col("bucket") >= 0, F.floor(rank / room)).cast("bigint").alias("batch_id"),
        F.when(F.col("bucket") >= 0, F.pmod(rank, room)).cast("bigint").alias("slot"),
    )


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack(table(spark, sf_dir, "documents"))
