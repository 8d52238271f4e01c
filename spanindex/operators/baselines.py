"""The ways of answering without an index, over a trimmed and unsorted copy (id and two ends)."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import relations
from ..sources import derive
from .index import HITS


def filter_scan(iv: DataFrame, a, b) -> DataFrame:
    """Store-side filter: every row is read and compared."""
    return iv.select(*HITS).where(relations.intersects(F.col("lo"), F.col("hi"), a, b))


def begin_range(iv: DataFrame, a, b) -> DataFrame:
    """Only begins are known: misses whatever began before the query."""
    return iv.select(*HITS).where(F.col("lo").between(a, b))


def either_range(iv: DataFrame, a, b) -> DataFrame:
    """Ranges on both ends: misses intervals that reach over the whole query."""
    return iv.select(*HITS).where(F.col("lo").between(a, b) | F.col("hi").between(a, b))


def prefixed_key(sorted_iv: DataFrame, a, b) -> DataFrame:
    """Data sorted on (lo, hi): a pruned range for what begins inside, a scan of all before for the rest."""
    begins = sorted_iv.select(*HITS).where(F.col("lo").between(a, b))
    rest = sorted_iv.select(*HITS).where((F.col("lo") < a) & (F.col("hi") >= a))
    return begins.union(rest)


def sql_scan(spark: SparkSession, view: str, a, b) -> DataFrame:
    return spark.sql(f"SELECT item_id, lo, hi FROM {view} WHERE lo <= :b AND hi >= :a", args={"a": a, "b": b})


def derive_then_filter(events: DataFrame, entity: str, at: str, item: str, a, b) -> DataFrame:
    """Implicit intervals made anew for each query."""
    return filter_scan(derive.versions(events, entity, at, item), a, b)
