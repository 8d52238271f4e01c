"""Interval data sets on the given tables, and their SQL."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from . import derive

HOUR, DAY = 3_600_000_000, 86_400_000_000
#: Piecewise-linear warp of 30 days to 730 with a burst at day 182 and most begins in the last 90 days: (from, to, start, times, over).
WARP = ((0, 3 * DAY, 0, 182, 3), (3 * DAY, 15 * DAY // 2, 182 * DAY, 2, 9), (15 * DAY // 2, 21 * DAY // 2, 183 * DAY, 457, 3), (21 * DAY // 2, None, 640 * DAY, 60, 13))


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def warp(x: Column) -> Column:
    out = None
    for begin, end, start, times, over in reversed(WARP):
        value = F.lit(start) + F.floor((x - begin) * times / F.lit(over).cast("decimal(20,0)")).cast("bigint")
        out = value if out is None else F.when(x < end, value).otherwise(out)
    return out


def _warp_sql(x: str) -> str:
    cases = [f"WHEN {x} < {end} THEN {start} + (({x}) - {begin}) * {times} // {over}" for begin, end, start, times, over in WARP[:-1]]
    begin, _, start, times, over = WARP[-1]
    return f"CASE {' '.join(cases)} ELSE {start} + (({x}) - {begin}) * {times} // {over} END"


def _events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "events").select("event_id", "user_id", derive.micros("ts").alias("t"))


def event_versions(spark: SparkSession, sf_dir: str) -> DataFrame:
    return derive.versions(_events(spark, sf_dir), "user_id", "t", "event_id")


def event_skew(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = _events(spark, sf_dir)
    start = F.broadcast(e.agg((F.floor(F.min("t") / F.lit(DAY).cast("decimal(20,0)")) * DAY).cast("bigint").alias("_start")))
    return derive.versions(e.crossJoin(start).select("event_id", "user_id", warp(F.col("t") - F.col("_start")).alias("t")), "user_id", "t", "event_id")


def order_versions(spark: SparkSession, sf_dir: str) -> DataFrame:
    o = load(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", derive.days("o_orderdate").alias("t"))
    return derive.versions(o, "o_custkey", "t", "o_orderkey")


def shipping(spark: SparkSession, sf_dir: str) -> DataFrame:
    return derive.envelope(load(spark, sf_dir, "lineitem").select("l_orderkey", derive.days("l_shipdate").alias("t")), "l_orderkey", "t")


def order_lifetime(spark: SparkSession, sf_dir: str) -> DataFrame:
    o = load(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("item_id"), derive.days("o_orderdate").alias("d"))
    j = o.join(shipping(spark, sf_dir), "item_id").select("item_id", F.least("d", "lo").alias("x"), F.greatest("d", "hi").alias("y"))
    return derive.explicit(j, "item_id", "x", "y")


def price_band(spark: SparkSession, sf_dir: str) -> DataFrame:
    return derive.envelope(load(spark, sf_dir, "lineitem"), "l_partkey", "l_extendedprice")


def user_sessions(spark: SparkSession, sf_dir: str) -> DataFrame:
    return derive.sessions(_events(spark, sf_dir), "user_id", "t", 4 * HOUR, "event_id")


def doc_spans(spark: SparkSession, sf_dir: str) -> DataFrame:
    return derive.offsets(load(spark, sf_dir, "documents"), "doc_id", "n_chars")


def spoiled_shipping(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Shipping with open ends (keys divisible by 97) and inverted rows (by 89) made on purpose."""
    s = shipping(spark, sf_dir)
    turned = F.col("item_id") % 89 == 0
    return s.select("item_id", F.when(turned, F.col("hi") + 1).otherwise(F.col("lo")).alias("lo"), F.when(F.col("item_id") % 97 == 0, F.lit(None)).when(turned, F.col("lo")).otherwise(F.col("hi")).alias("hi"))


_VERSIONS = "SELECT {item} AS item_id, t AS lo, coalesce(lead(t) OVER (PARTITION BY {entity} ORDER BY t, {item}), max(t) OVER ()) AS hi FROM ({src})"
_EVENTS = "SELECT event_id, user_id, epoch_us(ts) AS t FROM events"
_DAY = "CAST(date_diff('day', DATE '1970-01-01', CAST({} AS DATE)) AS BIGINT)"
_SHIP = f"SELECT l_orderkey AS item_id, min({_DAY.format('l_shipdate')}) AS lo, max({_DAY.format('l_shipdate')}) AS hi FROM lineitem GROUP BY 1"


@dataclass(frozen=True)
class Fixture:
    make: Callable[[SparkSession, str], DataFrame]
    sql: str


FIXTURES: dict[str, Fixture] = {
    "event_versions": Fixture(event_versions, _VERSIONS.format(item="event_id", entity="user_id", src=_EVENTS)),
    "event_skew": Fixture(
        event_skew,
        _VERSIONS.format(item="event_id", entity="user_id", src=f"SELECT event_id, user_id, {_warp_sql('x')} AS t FROM (SELECT event_id, user_id, t - (min(t) OVER ()) // {DAY} * {DAY} AS x FROM ({_EVENTS}))"),
    ),
    "order_versions": Fixture(order_versions, _VERSIONS.format(item="o_orderkey", entity="o_custkey", src=f"SELECT o_orderkey, o_custkey, {_DAY.format('o_orderdate')} AS t FROM orders")),
    "shipping": Fixture(shipping, _SHIP),
    "order_lifetime": Fixture(order_lifetime, f"SELECT item_id, least(d, lo) AS lo, greatest(d, hi) AS hi FROM (SELECT o_orderkey AS item_id, {_DAY.format('o_orderdate')} AS d FROM orders) JOIN ({_SHIP}) USING (item_id)"),
    "price_band": Fixture(price_band, "SELECT l_partkey AS item_id, min(l_extendedprice) AS lo, max(l_extendedprice) AS hi FROM lineitem GROUP BY 1"),
    "sessions": Fixture(
        user_sessions,
        f"SELECT user_id * 1000 + no AS item_id, min(t) AS lo, max(t) AS hi FROM (SELECT *, CAST(sum(o) OVER (PARTITION BY user_id ORDER BY t, event_id ROWS UNBOUNDED PRECEDING) AS BIGINT) AS no FROM (SELECT *, CASE WHEN t - lag(t) OVER (PARTITION BY user_id ORDER BY t, event_id) > {4 * HOUR} THEN 1 ELSE 0 END AS o FROM ({_EVENTS}))) GROUP BY user_id, no",
    ),
    "doc_spans": Fixture(doc_spans, "SELECT doc_id AS item_id, CAST(e - n_chars AS BIGINT) AS lo, CAST(e AS BIGINT) AS hi FROM (SELECT doc_id, n_chars, sum(n_chars) OVER (ORDER BY doc_id ROWS UNBOUNDED PRECEDING) AS e FROM documents)"),
}
SPOILED_SQL = f"SELECT item_id, CASE WHEN item_id % 89 = 0 THEN hi + 1 ELSE lo END AS lo, CASE WHEN item_id % 97 = 0 THEN NULL WHEN item_id % 89 = 0 THEN lo ELSE hi END AS hi FROM ({_SHIP})"

#: Worked example: four items, and an endpoint (30) that no item has.
EXAMPLE = [("w", 5, 22), ("x", 10, 20), ("y", 15, 25), ("z", 18, 22)]
EXAMPLE_EXTRA = [30]


def example(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame(EXAMPLE, "item_id string, lo bigint, hi bigint")
