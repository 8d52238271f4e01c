"""Making intervals (item_id, lo, hi) out of other tables."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F


def micros(c: str) -> Column:
    """Microseconds since the epoch of a timestamp without zone, whatever the session's zone."""
    return F.expr(f"(unix_date(CAST({c} AS DATE)) * 86400L + hour({c}) * 3600L + minute({c}) * 60L) * 1000000L + CAST(extract(SECOND FROM {c}) * 1000000 AS BIGINT)")


def days(c: str) -> Column:
    return F.unix_date(F.col(c).cast("date")).cast("bigint")


def versions(df: DataFrame, entity: str, at: str, item: str) -> DataFrame:
    """Implicit intervals: a version lasts until its entity's next one, the last until the latest time of all."""
    horizon = df.agg(F.max(at).alias("_horizon"))
    following = F.lead(at).over(Window.partitionBy(entity).orderBy(at, item))
    return df.withColumn("_next", following).crossJoin(F.broadcast(horizon)).select(F.col(item).alias("item_id"), F.col(at).alias("lo"), F.coalesce("_next", "_horizon").alias("hi"))


def explicit(df: DataFrame, item: str, lo: str, hi: str) -> DataFrame:
    """Explicit intervals from a pair of columns, in either order."""
    return df.select(F.col(item).alias("item_id"), F.least(lo, hi).alias("lo"), F.greatest(lo, hi).alias("hi"))


def envelope(df: DataFrame, item: str, value: str) -> DataFrame:
    return df.groupBy(F.col(item).alias("item_id")).agg(F.min(value).alias("lo"), F.max(value).alias("hi"))


def sessions(df: DataFrame, entity: str, at: str, gap: int, tie: str) -> DataFrame:
    """entity * 1000 + session number, first and last instant; a gap of more than ``gap`` opens a session."""
    w = Window.partitionBy(entity).orderBy(at, tie)
    opens = F.coalesce((F.col(at) - F.lag(at).over(w) > gap).cast("int"), F.lit(0))
    numbered = df.withColumn("_opens", opens).withColumn("_no", F.sum("_opens").over(w.rowsBetween(Window.unboundedPreceding, 0)))
    return numbered.groupBy(entity, "_no").agg(F.min(at).alias("lo"), F.max(at).alias("hi")).select((F.col(entity) * 1000 + F.col("_no")).alias("item_id"), "lo", "hi")


def offsets(df: DataFrame, item: str, length: str, per_range: int = 4096) -> DataFrame:
    """Spans laid end to end in the order of ids: sums within id ranges, then sums of the ranges before."""
    ranged = df.select(F.col(item).alias("item_id"), F.col(length).alias("_n"), F.floor(F.col(item) / per_range).alias("_range"))
    before = Window.orderBy("_range").rowsBetween(Window.unboundedPreceding, -1)
    starts = ranged.groupBy("_range").agg(F.sum("_n").alias("_sum")).select("_range", F.coalesce(F.sum("_sum").over(before), F.lit(0)).alias("_start"))
    own = Window.partitionBy("_range").orderBy("item_id").rowsBetween(Window.unboundedPreceding, 0)
    placed = ranged.withColumn("_end", F.sum("_n").over(own)).join(F.broadcast(starts), "_range")
    return placed.select("item_id", (F.col("_start") + F.col("_end") - F.col("_n")).alias("lo"), (F.col("_start") + F.col("_end")).alias("hi"))


def validate(df: DataFrame, on_bad: str = "raise", horizon=None) -> DataFrame:
    """Open ends get the horizon (by default the greatest end); rows without lo go; inverted rows raise, go or are swapped."""
    if horizon is None:
        df = df.crossJoin(F.broadcast(df.agg(F.max(F.greatest("lo", "hi")).alias("_horizon")))).withColumn("hi", F.coalesce("hi", "_horizon")).drop("_horizon")
    else:
        df = df.withColumn("hi", F.coalesce("hi", F.lit(horizon)))
    df = df.where("lo IS NOT NULL AND item_id IS NOT NULL")
    if on_bad == "swap":
        return df.select("item_id", F.least("lo", "hi").alias("lo"), F.greatest("lo", "hi").alias("hi"))
    if on_bad == "drop":
        return df.where("lo <= hi")
    if on_bad != "raise":
        raise ValueError(f"on_bad must be raise, drop or swap: {on_bad!r}")
    return df.withColumn("hi", F.when(F.col("lo") <= F.col("hi"), F.col("hi")).otherwise(F.raise_error(F.lit("an interval ends before it begins"))))


def read(spark: SparkSession, path: str, fmt: str = "parquet", item: str = "item_id", lo: str = "lo", hi: str = "hi", schema: str | None = None, **options) -> DataFrame:
    """Intervals of a Parquet, ORC, CSV or JSON source, columns mapped by name."""
    reader = spark.read.format(fmt).options(**options)
    if schema:
        reader = reader.schema(schema)
    return reader.load(path).select(F.col(item).alias("item_id"), F.col(lo).alias("lo"), F.col(hi).alias("hi"))
