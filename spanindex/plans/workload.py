"""Query sets and update runs on the fixtures, each with its SQL."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..operators import tree
from ..operators.index import HITS, Index
from ..sources.fixtures import DAY, FIXTURES, HOUR


@dataclass(frozen=True)
class QuerySet:
    """One query on a fixture: centred of a width, between two values, a share of the span, or calibrated to a selectivity."""

    fixture: str
    width: int | None = None
    between: tuple | None = None
    share: tuple[int, int] | None = None
    selectivity: tuple[int, int] | None = None

    def bounds(self, index: Index) -> tuple:
        if self.between:
            return self.between
        if self.share:
            span = index.high - index.low
            return index.low + span * self.share[0] // 100, index.low + span * self.share[1] // 100
        if self.selectivity:
            row = calibrated(index, self.selectivity).where("qid = 50").first()
            return row["a"], row["b"]
        a = (index.low + index.high) // 2 - self.width // 2
        return a, a + self.width

    def sql(self) -> str:
        """Common table expressions iv and p(a, b)."""
        iv = f"iv AS MATERIALIZED ({FIXTURES[self.fixture].sql})"
        if self.between:
            return f"{iv}, p AS (SELECT CAST({self.between[0]} AS DOUBLE) AS a, CAST({self.between[1]} AS DOUBLE) AS b)"
        if self.share:
            x, y = self.share
            return f"{iv}, s AS (SELECT min(lo) AS x, max(hi) AS y FROM iv), p AS (SELECT x + (y - x) * {x} // 100 AS a, x + (y - x) * {y} // 100 AS b FROM s)"
        if self.selectivity:
            return f"{iv}, {calibrated_sql(self.selectivity)}, p AS (SELECT a, b FROM queries WHERE qid = 50)"
        return f"{iv}, s AS (SELECT (min(lo) + max(hi)) // 2 - {self.width // 2} AS a FROM iv), p AS (SELECT a, a + {self.width} AS b FROM s)"


SETS: dict[str, QuerySet] = {
    "narrow": QuerySet("event_versions", 6 * HOUR),
    "wide": QuerySet("event_versions", 12 * DAY),
    "skew2": QuerySet("event_skew", selectivity=(2, 100)),
    "skew25": QuerySet("event_skew", selectivity=(25, 100)),
    "skew75": QuerySet("event_skew", selectivity=(75, 100)),
    "orders7": QuerySet("order_versions", 7),
    "orders365": QuerySet("order_versions", 365),
    "ship": QuerySet("shipping", 30),
    "price": QuerySet("price_band", between=(20000.0, 30000.0)),
    "docs": QuerySet("doc_spans", share=(25, 26)),
}
STABS: dict[str, QuerySet] = {
    "events": QuerySet("event_versions", 0),
    "skew": QuerySet("event_skew", 0),
    "orders": QuerySet("order_versions", 0),
    "ship": QuerySet("shipping", 0),
    "price": QuerySet("price_band", between=(25000.0, 25000.0)),
    "docs": QuerySet("doc_spans", 0),
}
ANSWER = "SELECT DISTINCT item_id, lo, hi FROM iv, p WHERE lo <= b AND hi >= a"


def order_statistics(df: DataFrame, column: str, m: int | None = None) -> DataFrame:
    """value, i: the i-th smallest value, from 0; ties in any order."""
    keys = df.select(F.col(column).alias("key"))
    cuts = tree.splitters(keys, m or tree.slices(keys.count()))
    placed = keys.withColumn("_b", tree.bucket_of(F.col("key"), cuts))
    before = Window.orderBy("_b").rowsBetween(Window.unboundedPreceding, -1)
    starts = placed.groupBy("_b").count().select("_b", F.coalesce(F.sum("count").over(before), F.lit(0)).alias("_start"))
    own = F.row_number().over(Window.partitionBy("_b").orderBy("key")) - 1
    return placed.withColumn("_own", own).join(F.broadcast(starts), "_b").select(F.col("key").alias("value"), (F.col("_start") + F.col("_own")).cast("bigint").alias("i"))


def calibrated(index: Index, selectivity: tuple[int, int]) -> DataFrame:
    """qid, a, b of 100 queries that each meet the given share of the intervals."""
    iv = index.boundary.where("side = 'R'").select(F.col("key").alias("lo"), F.col("other").alias("hi"))
    n = iv.count()
    k = (n * selectivity[0] + selectivity[1] // 2) // selectivity[1]
    his, los = order_statistics(iv, "hi"), order_statistics(iv, "lo")
    anchors = iv.sparkSession.range(100).select(F.col("id").alias("qid"), F.floor(F.col("id") * (n - k) / 100).alias("i"))
    first = his.groupBy("value").agg(F.min("i").alias("below"))
    at = F.broadcast(anchors).join(his, "i").select("qid", F.col("value").alias("a"))
    want = at.join(first, F.col("a") == F.col("value")).select("qid", "a", (F.col("below") + k - 1).alias("i"))
    return want.join(los, "i").select("qid", "a", F.greatest(F.col("a"), F.col("value")).alias("b"))


def calibrated_sql(selectivity: tuple[int, int]) -> str:
    k = f"((n * {selectivity[0]} + {selectivity[1] // 2}) // {selectivity[1]})"
    return (
        "n_ AS (SELECT count(*) AS n FROM iv), h_ AS MATERIALIZED (SELECT hi AS v, row_number() OVER (ORDER BY hi) - 1 AS i, rank() OVER (ORDER BY hi) - 1 AS below FROM iv), "
        "l_ AS MATERIALIZED (SELECT lo AS v, row_number() OVER (ORDER BY lo) - 1 AS i FROM iv), "
        f"queries AS MATERIALIZED (SELECT t AS qid, h_.v AS a, greatest(h_.v, l_.v) AS b FROM (SELECT unnest(range(0, 100)) AS t), n_, h_, l_ WHERE h_.i = t * (n - {k}) // 100 AND l_.i = h_.below + {k} - 1)"
    )


def trace(iv: DataFrame, width: int) -> DataFrame:
    """qid, a, b: windows that open at the begin of every (n / 100)-th item."""
    step = max(1, iv.count() // 100)
    return iv.where(F.col("item_id") % step == 0).select(F.col("item_id").alias("qid"), F.col("lo").alias("a"), (F.col("lo") + width).alias("b"))


def trace_sql(width: int) -> str:
    return f"step_ AS (SELECT greatest(1, count(*) // 100) AS step FROM iv), queries AS MATERIALIZED (SELECT item_id AS qid, lo AS a, lo + {width} AS b FROM iv, step_ WHERE item_id % step = 0)"


WIDTHS = {"instant": 0, "narrow": 6 * HOUR, "wide": 12 * DAY}


def operations(iv: DataFrame, pct: int, full: bool = True) -> tuple[DataFrame, DataFrame]:
    """(indexed intervals, changes): the rest arrives as inserts; ``full`` adds deletes, updates and re-inserts."""
    own = F.col("item_id") % 100 < pct
    op = lambda df, seq, sign, hi="hi": df.select(F.lit(seq).cast("bigint").alias("seq"), F.lit(sign).alias("op"), "item_id", "lo", F.col(hi).alias("hi"))
    ops = op(iv.where(~own), 1, "+")
    if full:
        changed = iv.where(F.col("item_id") % 11 == 5).withColumn("new_hi", F.col("lo") + F.expr("(hi - lo) div 2")).where("new_hi != hi")
        again = iv.where(F.col("item_id") % 13 == 2)
        for part in (op(iv.where(F.col("item_id") % 7 == 3), 2, "-"), op(changed, 3, "+", "new_hi"), op(changed, 4, "-"), op(again, 5, "-"), op(again, 6, "+")):
            ops = ops.unionByName(part)
    return iv.where(own).select(*HITS), ops


def operations_sql(pct: int, full: bool = True) -> str:
    """Common table expressions ops(seq, op, item_id, lo, hi), base rows as operation 0, and now(item_id, lo, hi)."""
    rows = [f"SELECT CAST(CASE WHEN item_id % 100 < {pct} THEN 0 ELSE 1 END AS BIGINT) AS seq, '+' AS op, item_id, lo, hi FROM iv"]
    if full:
        changed = "(SELECT *, lo + (hi - lo) // 2 AS new_hi FROM iv WHERE item_id % 11 = 5 AND lo + (hi - lo) // 2 != hi)"
        rows += ["SELECT 2, '-', item_id, lo, hi FROM iv WHERE item_id % 7 = 3", f"SELECT 3, '+', item_id, lo, new_hi FROM {changed}", f"SELECT 4, '-', item_id, lo, hi FROM {changed}", "SELECT 5, '-', item_id, lo, hi FROM iv WHERE item_id % 13 = 2", "SELECT 6, '+', item_id, lo, hi FROM iv WHERE item_id % 13 = 2"]
    return f"ops AS MATERIALIZED ({' UNION ALL '.join(rows)}), last_ AS (SELECT item_id, lo, hi, arg_max(op, seq) AS op FROM ops GROUP BY item_id, lo, hi), now AS (SELECT item_id, lo, hi FROM last_ WHERE op = '+')"
