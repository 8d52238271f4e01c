"""SQL surface: inlined SQL functions, table functions for tree keys, and views over an index."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.functions import pandas_udf, udtf


@udtf(returnType="node_key bigint")
class StabPath:
    """Keys of the nodes from a leaf's slot up to the root, for trees of height h."""

    def eval(self, slot: int, h: int) -> Iterator[tuple[int]]:
        for j in range(h + 1):
            yield ((1 << (h - j)) + (slot >> j),)


@udtf(returnType="node_key bigint")
class IntervalCover:
    """Keys of the canonical nodes that cover the slots p .. q - 1, for trees of height h."""

    def eval(self, p: int, q: int, h: int) -> Iterator[tuple[int]]:
        for j in range(h + 1):
            pj, qj = (p + (1 << j) - 1) >> j, q >> j
            if pj < qj and pj & 1:
                yield ((1 << (h - j)) + pj,)
            if pj < qj and qj & 1:
                yield ((1 << (h - j)) + qj - 1,)


def max_concurrency(lo: pd.Series, hi: pd.Series) -> int:
    """Grouped reduction: the most intervals alive at one instant."""
    steps = pd.concat([pd.DataFrame({"at": lo, "step": 1}), pd.DataFrame({"at": hi, "step": -1})])
    # an interval is alive at its end, so begins come before ends at one instant
    return int(steps.sort_values(["at", "step"], ascending=[True, False])["step"].cumsum().max()) if len(lo) else 0


def register(spark: SparkSession) -> None:
    """Makes spans_overlap and span_relation (inlined, so their comparisons reach the scan) the aggregate max_alive and the two table functions known to SQL."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION spans_overlap(lo BIGINT, hi BIGINT, a BIGINT, b BIGINT) RETURNS BOOLEAN RETURN lo <= b AND hi >= a")
    spark.sql(
        "CREATE OR REPLACE TEMPORARY FUNCTION span_relation(lo BIGINT, hi BIGINT, a BIGINT, b BIGINT) RETURNS STRING RETURN "
        "CASE WHEN hi < a THEN 'before' WHEN lo > b THEN 'after' WHEN lo <= a AND hi >= b THEN 'covering' WHEN lo >= a AND hi <= b THEN 'contained' "
        "WHEN lo < a THEN 'over_left_edge' ELSE 'over_right_edge' END"
    )
    spark.udf.register("max_alive", pandas_udf(max_concurrency, "bigint"))
    spark.udtf.register("stab_path", StabPath)
    spark.udtf.register("interval_cover", IntervalCover)


def views(index, name: str) -> None:
    """Temporary views <name>_boundary, <name>_ranks, <name>_postings and, where there is one, <name>_journal."""
    index.boundary.createOrReplaceTempView(f"{name}_boundary")
    index.ranks.createOrReplaceTempView(f"{name}_ranks")
    index.postings.createOrReplaceTempView(f"{name}_postings")
    if index.journal is not None:
        index.journal.createOrReplaceTempView(f"{name}_journal")


def stab_sql(index, name: str, a) -> DataFrame:
    """A stab written in SQL over the views and the path function."""
    leaves, spike = index.leaves(a)
    spark = index.spark
    keys = " UNION ".join(f"SELECT node_key FROM stab_path({slot}, {index.height})" for slot in leaves) or "SELECT CAST(NULL AS BIGINT) AS node_key"
    own = f" UNION SELECT CAST({-(spike + 1)} AS BIGINT)" if spike is not None else ""
    return spark.sql(f"SELECT DISTINCT p.item_id, p.lo, p.hi FROM {name}_postings p JOIN ({keys}{own}) k ON p.node_key = k.node_key")
