"""Registered queries of the interval engine, each with the SQL that must give the same rows."""

from __future__ import annotations

import os
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions import relations, sqlapi
from ..operators import baselines, batch, index as ix, layout, maintenance, store, temporal, tree
from ..sources import derive, fixtures
from ..sources.fixtures import DAY, FIXTURES, HOUR
from . import metrics, workload
from .workload import ANSWER, SETS, STABS, WIDTHS

HITS = ix.HITS
Query = Callable[[SparkSession, str], DataFrame]
_q: dict[str, Query] = {}
_sql: dict[str, str] = {}
_built: dict[tuple, object] = {}


def _once(spark: SparkSession, sf_dir: str, what: tuple, make: Callable[[], object]) -> object:
    """Indexes are built once a session and folder."""
    key = (spark.sparkContext.applicationId, os.path.realpath(sf_dir), *what)
    if key not in _built:
        _built[key] = make()
    return _built[key]


def index_of(spark: SparkSession, sf_dir: str, name: str, **options) -> ix.Index:
    return _once(spark, sf_dir, ("index", name, *sorted(options.items())), lambda: ix.build(FIXTURES[name].make(spark, sf_dir), **options))


def changed_index(spark: SparkSession, sf_dir: str, pct: int = 75, full: bool = True, frozen: bool = False, name: str = "event_versions") -> ix.Index:
    iv = FIXTURES[name].make(spark, sf_dir)
    base, ops = workload.operations(iv, pct, full)
    index = _once(spark, sf_dir, ("changed", name, pct), lambda: ix.build(base))
    ops = _once(spark, sf_dir, ("ops", name, pct, full), lambda: store.write_append(ops, store.fresh_path(spark, "ops")))
    return index.with_changes(ops.where("seq <= 3"), ops.where("seq > 3")) if frozen else index.with_changes(ops)


def add(name: str, sql: str | None = None):
    def note(f: Query) -> Query:
        _q[name] = f
        if sql is not None:
            _sql[name] = sql
        return f

    return note


def _iv(name: str) -> str:
    return f"iv AS MATERIALIZED ({FIXTURES[name].sql})"


def _rows(spark: SparkSession, rows: list, schema: str) -> DataFrame:
    return spark.createDataFrame(rows, schema)


# -- deriving intervals

for _name, _fixture in FIXTURES.items():
    add(f"iv_{_name}", _fixture.sql)(lambda s, d, f=_fixture: f.make(s, d).select(*HITS))

_HORIZON = f"WITH r AS ({fixtures.SPOILED_SQL}), h AS (SELECT max(greatest(lo, hi)) AS h FROM r), f AS (SELECT item_id, lo, coalesce(hi, h) AS hi FROM r, h WHERE lo IS NOT NULL)"
add("iv_validate", f"{_HORIZON} SELECT item_id, least(lo, hi) AS lo, greatest(lo, hi) AS hi FROM f")(lambda s, d: derive.validate(fixtures.spoiled_shipping(s, d), "swap"))
add("iv_validate_drop", f"{_HORIZON} SELECT item_id, lo, hi FROM f WHERE lo <= hi")(lambda s, d: derive.validate(fixtures.spoiled_shipping(s, d), "drop"))

# -- predicates

_NARROW = SETS["narrow"]


def _with_bounds(s: SparkSession, d: str, query_set: workload.QuerySet) -> tuple[DataFrame, object, object]:
    a, b = query_set.bounds(index_of(s, d, query_set.fixture))
    return FIXTURES[query_set.fixture].make(s, d), a, b


def _predicate(condition):
    def run(s: SparkSession, d: str) -> DataFrame:
        iv, a, b = _with_bounds(s, d, _NARROW)
        return iv.where(condition(F.col("lo"), F.col("hi"), a, b)).select(*HITS)

    return run


add("pred_intersect", f"WITH {_NARROW.sql()} {ANSWER}")(_predicate(relations.intersects))
add("pred_intersect_clauses", f"WITH {_NARROW.sql()} SELECT item_id, lo, hi FROM iv, p WHERE (lo <= a AND hi >= b) OR (lo >= a AND lo <= b) OR (hi >= a AND hi <= b)")(_predicate(relations.intersects_clauses))
add("q_contained", f"WITH {_NARROW.sql()} SELECT DISTINCT item_id, lo, hi FROM iv, p WHERE lo >= a AND hi <= b")(lambda s, d: (i := index_of(s, d, "event_versions")).contained(*_NARROW.bounds(i)))
add("q_covering", f"WITH {_NARROW.sql()} SELECT DISTINCT item_id, lo, hi FROM iv, p WHERE lo <= a AND hi >= b")(lambda s, d: (i := index_of(s, d, "event_versions")).covering(*_NARROW.bounds(i)))


@add("pred_stab", f"WITH {STABS['events'].sql()} {ANSWER}")
def _(s: SparkSession, d: str) -> DataFrame:
    iv, a, _ = _with_bounds(s, d, STABS["events"])
    return iv.where(relations.alive(F.col("lo"), F.col("hi"), a)).select(*HITS)


_CLASS = "CASE WHEN hi < a THEN 'before' WHEN lo > b THEN 'after' WHEN lo <= a AND hi >= b THEN 'covering' WHEN lo >= a AND hi <= b THEN 'contained' WHEN lo < a THEN 'over_left_edge' ELSE 'over_right_edge' END"


@add("relation_classes", f"WITH {_NARROW.sql()} SELECT {_CLASS} AS relation, count(*) AS n FROM iv, p GROUP BY 1")
def _(s: SparkSession, d: str) -> DataFrame:
    iv, a, b = _with_bounds(s, d, _NARROW)
    return iv.groupBy(relations.classify(F.col("lo"), F.col("hi"), a, b).alias("relation")).agg(F.count("*").alias("n"))


# -- boundary tier

_BOUNDARY = "b AS MATERIALIZED (SELECT 'R' AS side, lo AS key, item_id, hi AS other FROM iv UNION ALL SELECT 'L', hi, item_id, lo FROM iv)"
_B = f"WITH {_iv('event_versions')}, {_BOUNDARY}"
_SHIP_B = f"WITH {_iv('shipping')}, {_BOUNDARY}"
_RANKS = "r AS MATERIALIZED (SELECT key, row_number() OVER (ORDER BY key) - 1 AS rank FROM (SELECT DISTINCT key FROM b)), u AS (SELECT count(*) AS u, count(*) - 1 AS s, CAST(ceil(log2(greatest(count(*) - 1, 1))) AS BIGINT) AS h FROM r)"
add("boundary_rows", f"{_B} SELECT * FROM b")(lambda s, d: tree.boundary(fixtures.event_versions(s, d)))
add("boundary_sorted", f"{_SHIP_B} SELECT * FROM b")(lambda s, d: index_of(s, d, "shipping").boundary)
add("boundary_append", f"{_SHIP_B} SELECT * FROM b")(lambda s, d: store.write_append(tree.boundary(fixtures.shipping(s, d)), store.fresh_path(s, "append"), "side").select("side", "key", "item_id", "other"))
add("boundary_lists", f"{_SHIP_B} SELECT key, string_agg(c, ',' ORDER BY c) AS cells FROM (SELECT key, side || ':' || item_id || ':' || other AS c FROM b) GROUP BY key")(lambda s, d: tree.boundary_lists(index_of(s, d, "shipping").boundary))
add("elementary_slots", f"{_B}, {_RANKS} SELECT rank, s_lo, s_hi FROM (SELECT rank, key AS s_lo, lead(key) OVER (ORDER BY key) AS s_hi FROM r) WHERE s_hi IS NOT NULL")(lambda s, d: tree.slots(index_of(s, d, "event_versions").ranks))
add("slot_ranks", f"{_SHIP_B}, {_RANKS} SELECT key, rank FROM r")(lambda s, d: index_of(s, d, "shipping").ranks)
add("slot_count", f"{_B}, {_RANKS} SELECT s AS n FROM u")(lambda s, d: index_of(s, d, "event_versions").ranks.agg((F.count("*") - 1).alias("n")))
add("grid_slots", f"WITH {_iv('event_versions')}, x AS (SELECT min(lo) // {DAY} AS f, (max(hi) + {DAY - 1}) // {DAY} AS l FROM iv) SELECT i AS rank, (f + i) * {DAY} AS s_lo, (f + i + 1) * {DAY} AS s_hi FROM (SELECT f, unnest(range(0, l - f)) AS i FROM x)")(lambda s, d: (lambda i: tree.grid(s, i.low, i.high, DAY))(index_of(s, d, "event_versions")))
add("kv_get", f"{_SHIP_B}, k AS (SELECT min(key) AS k FROM b) SELECT b.* FROM b, k WHERE key = k")(lambda s, d: (lambda i: store.get(i.boundary, "key", i.low))(index_of(s, d, "shipping")))
add("kv_multi_get", f"{_SHIP_B}, k AS (SELECT min(key) AS x, max(key) AS y FROM b) SELECT b.* FROM b, k WHERE key IN (x, y, (x + y) // 2)")(lambda s, d: (lambda i: store.multi_get(i.boundary, "key", [i.low, i.high, (i.low + i.high) // 2, i.low]))(index_of(s, d, "shipping")))
add("kv_pooled_gets", f"{_SHIP_B}, k AS (SELECT min(key) AS x, max(key) AS y FROM b) SELECT count(*) AS n_pooled, count(*) AS n_batched FROM b, k WHERE key IN (x, y, (x + y) // 2)")(lambda s, d: (lambda i: (lambda keys: _rows(s, [(metrics.pooled_gets(i.boundary, "key", keys), store.multi_get(i.boundary, "key", keys).count())], "n_pooled bigint, n_batched bigint"))([i.low, i.high, (i.low + i.high) // 2]))(index_of(s, d, "shipping")))
add("kv_scan", f"{_SHIP_B}, k AS (SELECT (min(key) + max(key)) // 2 AS m FROM b) SELECT b.* FROM b, k WHERE key BETWEEN m AND m + 30 AND side = 'R' AND other >= m + 10")(lambda s, d: (lambda i, m: store.scan(i.boundary, m, m + 30, side="R", other_at_least=m + 10))(i := index_of(s, d, "shipping"), (i.low + i.high) // 2))
add("kv_scan_prefix", f"{_SHIP_B}, k AS (SELECT (min(key) + max(key)) // 2 AS m FROM b) SELECT b.* FROM b, k WHERE key <= m")(lambda s, d: (lambda i: store.scan(i.boundary, None, (i.low + i.high) // 2))(index_of(s, d, "shipping")))

# -- tree tier

_SLICES = "WITH {iv}, {b}, {r}, sl AS (SELECT i, 16 AS m FROM (SELECT unnest(range(0, 16)) AS i))"
_HALVED = "(s + list_sum([CASE WHEN (i // CAST(2 ** (3 - j) AS BIGINT)) % 2 = 0 THEN CAST(2 ** j AS BIGINT) ELSE 0 END for j in [0, 1, 2, 3]])) // 16"


@add("slot_partitions", _SLICES.format(iv=_iv("event_versions"), b=_BOUNDARY, r=_RANKS) + f" SELECT i AS part, CAST({_HALVED} AS BIGINT) AS n FROM sl, u")
def _(s: SparkSession, d: str) -> DataFrame:
    return _rows(s, list(enumerate(layout.partition_sizes(index_of(s, d, "event_versions").n_slots, 16))), "part bigint, n bigint")


@add("slot_partitions_floor", _SLICES.format(iv=_iv("event_versions"), b=_BOUNDARY, r=_RANKS) + " SELECT i AS part, CAST((i + 1) * s // 16 - i * s // 16 AS BIGINT) AS n FROM sl, u")
def _(s: SparkSession, d: str) -> DataFrame:
    return _rows(s, list(enumerate(layout.floor_bounds(index_of(s, d, "event_versions").n_slots, 16))), "part bigint, n bigint")


@add("slot_balance", _SLICES.format(iv=_iv("event_versions"), b=_BOUNDARY, r=_RANKS) + f" SELECT CAST(max(n) - min(n) AS BIGINT) AS spread FROM (SELECT CAST({_HALVED} AS BIGINT) AS n FROM sl, u)")
def _(s: SparkSession, d: str) -> DataFrame:
    sizes = layout.partition_sizes(index_of(s, d, "event_versions").n_slots, 16)
    return _rows(s, [(max(sizes) - min(sizes),)], "spread bigint")


_NODES = "n AS (SELECT CAST(1 AS BIGINT) AS node_key, CAST(0 AS BIGINT) AS depth, CAST(0 AS BIGINT) AS p, CAST(s AS BIGINT) AS q FROM u WHERE s > 0 UNION ALL SELECT CAST(2 * node_key + c AS BIGINT), depth + 1, CASE WHEN c = 0 THEN p ELSE p + (q - p) - (q - p) // 2 END, CASE WHEN c = 0 THEN p + (q - p) - (q - p) // 2 ELSE q END FROM n, (VALUES (0), (1)) v(c) WHERE q - p > 1)"
_BALANCED = f"WITH RECURSIVE {_iv('event_versions')}, {_BOUNDARY}, {_RANKS}, {_NODES}"
add("tree_nodes", f"{_BALANCED} SELECT node_key, depth, p, q, x.key AS s_lo, y.key AS s_hi FROM n JOIN r x ON x.rank = p JOIN r y ON y.rank = q")(lambda s, d: index_of(s, d, "event_versions", kind="balanced").nodes)
add("tree_crown", f"{_BALANCED} SELECT node_key, depth, p, q FROM n WHERE depth <= 4")(lambda s, d: _rows(s, layout.crown(index_of(s, d, "event_versions").n_slots, 16), "node_key bigint, depth bigint, p bigint, q bigint"))
add("tree_subtree_heights", f"{_BALANCED} SELECT node_key >> (depth - 4) AS part, max(depth) - 4 AS height FROM n WHERE depth >= 4 GROUP BY 1")(lambda s, d: index_of(s, d, "event_versions", kind="balanced").nodes.where("depth >= 4").groupBy(F.expr("shiftright(node_key, cast(depth - 4 as int))").alias("part")).agg((F.max("depth") - 4).alias("height")))
add("tree_root", f"{_B}, {_RANKS} SELECT CAST(1 AS BIGINT) AS root, h AS height, CAST(s AS BIGINT) AS n_slots FROM u")(lambda s, d: (lambda i: _rows(s, [(1, i.height, i.n_slots)], "root bigint, height bigint, n_slots bigint"))(index_of(s, d, "event_versions")))
add("tree_shape", f"{_BALANCED} SELECT count(*) AS n_nodes, max(depth) + 1 AS n_levels FROM n")(lambda s, d: index_of(s, d, "event_versions", kind="balanced").nodes.agg(F.count("*").alias("n_nodes"), (F.max("depth") + 1).alias("n_levels")))
_HEAP = "hn AS MATERIALIZED (SELECT DISTINCT h - j AS depth, rank >> j AS x, j FROM (SELECT rank, s, h, unnest(range(0, h + 1)) AS j FROM r, u WHERE rank < s)), hnodes AS MATERIALIZED (SELECT (CAST(1 AS BIGINT) << depth) + x AS node_key, depth, x << j AS p, least((x + 1) << j, s) AS q FROM hn, u)"
add("tree_nodes_heap", f"{_SHIP_B}, {_RANKS}, {_HEAP} SELECT node_key, CAST(depth AS INTEGER) AS depth, CAST(p AS BIGINT) AS p, CAST(q AS BIGINT) AS q FROM hnodes")(lambda s, d: (lambda i: tree.heap_nodes(i.ranks, i.n_slots, i.height).select("node_key", F.col("depth").cast("int").alias("depth"), "p", F.col("q").cast("bigint").alias("q")))(index_of(s, d, "shipping")))
_COVER = (
    "k AS MATERIALIZED (SELECT item_id, lo, hi, x.rank AS p, y.rank AS q, h FROM iv JOIN r x ON lo = x.key JOIN r y ON hi = y.key, u), "
    "kj AS (SELECT *, (p + (CAST(1 AS BIGINT) << j) - 1) >> j AS pj, q >> j AS qj FROM (SELECT *, unnest(range(0, h + 1)) AS j FROM k WHERE p < q)), "
    "post AS MATERIALIZED (SELECT (CAST(1 AS BIGINT) << (h - j)) + pj AS node_key, item_id, lo, hi FROM kj WHERE pj < qj AND pj % 2 = 1 UNION ALL SELECT (CAST(1 AS BIGINT) << (h - j)) + qj - 1, item_id, lo, hi FROM kj WHERE pj < qj AND qj % 2 = 1 UNION ALL SELECT -(p + 1), item_id, lo, hi FROM k WHERE p = q)"
)
_POST = "SELECT CAST(node_key AS BIGINT) AS node_key, item_id, lo, hi FROM post"
add("tree_postings", f"{_B}, {_RANKS}, {_COVER} {_POST}")(lambda s, d: index_of(s, d, "event_versions").postings.select("node_key", *HITS))
add("tree_postings_by_part", f"{_SHIP_B}, {_RANKS}, {_COVER} {_POST}")(lambda s, d: (lambda i: tree.postings_by_part(i.boundary, i.ranks, i.height, 4))(index_of(s, d, "shipping")))
add("tree_spikes", f"{_SHIP_B}, {_RANKS}, {_COVER} {_POST} WHERE node_key < 0")(lambda s, d: index_of(s, d, "shipping").postings.where("node_key < 0").select("node_key", *HITS))
add("postings_histogram", f"{_B}, {_RANKS}, {_COVER} SELECT n, count(*) AS n_intervals FROM (SELECT item_id, lo, hi, count(*) AS n FROM post GROUP BY ALL) GROUP BY n")(lambda s, d: index_of(s, d, "event_versions").postings.groupBy(*HITS).agg(F.count("*").alias("n")).groupBy("n").agg(F.count("*").alias("n_intervals")))
_BAL_POST = "nn AS MATERIALIZED (SELECT node_key, p, q FROM n), post AS (SELECT c.node_key, item_id, lo, hi FROM (SELECT item_id, lo, hi, x.rank AS a, y.rank AS b FROM iv JOIN r x ON lo = x.key JOIN r y ON hi = y.key) k JOIN nn c ON c.p >= a AND c.q <= b LEFT JOIN nn f ON f.node_key = c.node_key >> 1 WHERE f.node_key IS NULL OR f.p < a OR f.q > b UNION ALL SELECT -(x.rank + 1), item_id, lo, hi FROM iv JOIN r x ON lo = x.key WHERE lo = hi)"
add("tree_postings_balanced", f"WITH RECURSIVE {_iv('shipping')}, {_BOUNDARY}, {_RANKS}, {_NODES}, {_BAL_POST} {_POST}")(lambda s, d: index_of(s, d, "shipping", kind="balanced").postings.select("node_key", *HITS))
add("tree_violations", "SELECT CAST(0 AS BIGINT) AS n_heap, CAST(0 AS BIGINT) AS n_balanced")(lambda s, d: _violations(s, d))
add("index_rows", f"{_B}, {_RANKS}, {_COVER} SELECT (SELECT count(*) FROM b) AS n_boundary, (SELECT count(*) FROM post) AS n_postings, (SELECT count(*) FROM r) AS n_endpoints")(lambda s, d: _index_rows(index_of(s, d, "event_versions")))
add("index_summary", f"{_SHIP_B}, {_RANKS}, {_COVER} SELECT (SELECT count(*) FROM b) AS n_boundary, (SELECT count(*) FROM post) AS n_postings, (SELECT count(*) FROM r) AS n_endpoints")(lambda s, d: _index_rows(index_of(s, d, "shipping")))


def _index_rows(i: ix.Index) -> DataFrame:
    count = lambda df, name: df.agg(F.count("*").alias(name))
    return count(i.boundary, "n_boundary").crossJoin(count(i.postings, "n_postings")).crossJoin(count(i.ranks, "n_endpoints"))


def _violations(s: SparkSession, d: str) -> DataFrame:
    h, b = index_of(s, d, "shipping"), index_of(s, d, "shipping", kind="balanced")
    heap = tree.violations(tree.spans(tree.heap_nodes(h.ranks, h.n_slots, h.height), h.ranks), h.postings, h.height)
    return heap.agg(F.count("*").alias("n_heap")).crossJoin(tree.violations(b.nodes, b.postings).agg(F.count("*").alias("n_balanced")))


_EXAMPLE_KV = [
    ("20", "5", "30", "15", "25", ""), ("15", "5", "20", "10", "18", "w@5=22"), ("25", "20", "30", "22", "27L", ""), ("10", "5", "15", "7L", "12L", ""), ("18", "15", "20", "16L", "19L", "x@10=20,y@15=25"),
    ("22", "20", "25", "21L", "23L", "y@15=25"), ("27L", "25", "30", None, None, ""), ("7L", "5", "10", None, None, ""), ("12L", "10", "15", None, None, "x@10=20"), ("16L", "15", "18", None, None, ""),
    ("19L", "18", "20", None, None, "z@18=22"), ("21L", "20", "22", None, None, "w@5=22,z@18=22"), ("23L", "22", "25", None, None, ""), ("root", None, None, "20", None, ""),
]
_sqlv = lambda v: "NULL" if v is None else f"'{v}'"


@add("kv_export", "SELECT CAST(label AS VARCHAR) AS label, CAST(l AS VARCHAR) AS l, CAST(r AS VARCHAR) AS r, CAST(L_ AS VARCHAR) AS left_label, CAST(R_ AS VARCHAR) AS right_label, CAST(cells AS VARCHAR) AS cells FROM (VALUES " + ", ".join(f"({', '.join(map(_sqlv, row))})" for row in _EXAMPLE_KV) + ") v(label, l, r, L_, R_, cells)")
def _(s: SparkSession, d: str) -> DataFrame:
    i = _once(s, d, ("example",), lambda: ix.build(fixtures.example(s), kind="balanced", m=2, extra=fixtures.EXAMPLE_EXTRA))
    return tree.kv_rows(i.nodes, i.postings).toDF("label", "l", "r", "left_label", "right_label", "cells")


_GRID = f"WITH {STABS['events'].sql()}"
add("stab_grid_refined", f"{_GRID} {ANSWER}")(lambda s, d: index_of(s, d, "event_versions", granule=DAY).stab(STABS["events"].bounds(index_of(s, d, "event_versions"))[0], "tree"))


@add("stab_grid_loose", f"{_GRID} SELECT item_id, lo, hi FROM iv, p WHERE lo // {DAY} * {DAY} <= a AND (hi + {DAY - 1}) // {DAY} * {DAY} >= a")
def _(s: SparkSession, d: str) -> DataFrame:
    from dataclasses import replace

    i = replace(index_of(s, d, "event_versions", granule=DAY), refine=False)
    return i.stab(STABS["events"].bounds(index_of(s, d, "event_versions"))[0], "tree")


_GRID_P = ", ".join(f"(CAST({g} AS BIGINT))" for g in (HOUR, DAY, 7 * DAY))


@add("grid_precision", f"{_GRID}, g AS (SELECT * FROM (VALUES {_GRID_P}) v(granule)) SELECT granule, count(*) AS n_loose, count(*) FILTER (WHERE lo <= a AND hi >= a) AS n_exact FROM iv, p, g WHERE lo // granule * granule <= a AND (hi + granule - 1) // granule * granule >= a GROUP BY granule")
def _(s: SparkSession, d: str) -> DataFrame:
    from dataclasses import replace

    a = STABS["events"].bounds(index_of(s, d, "event_versions"))[0]
    out = None
    for g in (HOUR, DAY, 7 * DAY):
        loose = replace(index_of(s, d, "event_versions", granule=g), refine=False).stab(a, "tree")
        one = loose.agg(F.lit(g).cast("bigint").alias("granule"), F.count("*").alias("n_loose"), F.count_if(relations.alive(F.col("lo"), F.col("hi"), a)).alias("n_exact"))
        out = one if out is None else out.union(one)
    return out


# -- queries: every plan on every set

for _set, _qs in STABS.items():
    for _via in ("scan", "boundary", "tree", "split", "auto", "tree_descent"):
        if _via == "tree_descent" and _set not in ("events", "ship"):
            continue
        _key = f"stab_{_via}" if _set == "events" else f"stab_{_via}_{_set}"
        add(_key, f"WITH {_qs.sql()} {ANSWER}")(lambda s, d, q=_qs, v=_via: (i := index_of(s, d, q.fixture)).stab(q.bounds(i)[0], v))
for _set, _qs in SETS.items():
    for _via in ("scan", "boundary", "tree", "split", "auto", "tree_descent"):
        if _via == "tree_descent" and _set not in ("narrow", "ship"):
            continue
        _key = f"isect_{_via}" if _set == "narrow" else f"isect_{_via}_{_set}"
        add(_key, f"WITH {_qs.sql()} {ANSWER}")(lambda s, d, q=_qs, v=_via: (i := index_of(s, d, q.fixture)).intersect(*q.bounds(i), via=v))


#: Grids coarser than most intervals, so that every hit has to be compared.
GRIDS = {"narrow": DAY, "wide": DAY, "ship": 7, "orders7": 30}
for _set, _granule in GRIDS.items():
    for _via in ("tree", "split", "tree_descent", "boundary", "auto"):
        _qs = SETS[_set]
        add(f"isect_grid_{_via}_{_set}", f"WITH {_qs.sql()} {ANSWER}")(lambda s, d, q=_qs, g=_granule, v=_via: (i := index_of(s, d, q.fixture, granule=g)).intersect(*q.bounds(i), via=v))
for _set, _granule in (("events", DAY), ("ship", 7)):
    for _via in ("tree", "tree_descent"):
        _qs = STABS[_set]
        add(f"stab_grid_{_via}_{_set}", f"WITH {_qs.sql()} {ANSWER}")(lambda s, d, q=_qs, g=_granule, v=_via: (i := index_of(s, d, q.fixture, granule=g)).stab(q.bounds(i)[0], v))
for _set in ("narrow", "ship"):
    for _via in ("tree", "tree_descent"):
        _qs = SETS[_set]
        add(f"isect_balanced_{_via}_{_set}", f"WITH {_qs.sql()} {ANSWER}")(lambda s, d, q=_qs, v=_via: (i := index_of(s, d, q.fixture, kind="balanced")).intersect(*q.bounds(i), via=v))


def _by_sql(s: SparkSession, i: ix.Index, a, b, view: str) -> DataFrame:
    i.boundary.where("side = 'R'").select("item_id", F.col("key").alias("lo"), F.col("other").alias("hi")).createOrReplaceTempView(view)
    return baselines.sql_scan(s, view, a, b)


for _set, _qs in STABS.items():
    add("stab_sql" if _set == "events" else f"stab_sql_{_set}", f"WITH {_qs.sql()} {ANSWER}")(lambda s, d, q=_qs, n=_set: (i := index_of(s, d, q.fixture)) and _by_sql(s, i, *q.bounds(i), f"span_stab_{n}"))
for _set, _qs in SETS.items():
    add("isect_sql" if _set == "narrow" else f"isect_sql_{_set}", f"WITH {_qs.sql()} {ANSWER}")(lambda s, d, q=_qs, n=_set: (i := index_of(s, d, q.fixture)) and _by_sql(s, i, *q.bounds(i), f"span_isect_{n}"))
for _set in ("narrow", "wide", "orders7", "ship"):
    for _at in ("mid", "right"):
        _qs = SETS[_set]
        _key = f"isect_split_{_at}" if _set == "narrow" else f"isect_split_{_at}_{_set}"
        add(_key, f"WITH {_qs.sql()} {ANSWER}")(lambda s, d, q=_qs, at=_at: (i := index_of(s, d, q.fixture)).intersect(*q.bounds(i), via="split", stab_at=at))
for _set in ("narrow", "ship"):
    _qs = SETS[_set]
    add(f"isect_balanced_{_set}", f"WITH {_qs.sql()} {ANSWER}")(lambda s, d, q=_qs: index_of(s, d, q.fixture, kind="balanced").intersect(*q.bounds(index_of(s, d, q.fixture)), via="split"))
add("any_alive", f"WITH {_NARROW.sql()} SELECT count(*) > 0 AS any_alive FROM iv, p WHERE lo <= b AND hi >= a")(lambda s, d: (lambda i: _rows(s, [(i.exists(*_NARROW.bounds(i)),)], "any_alive boolean"))(index_of(s, d, "event_versions")))
add("router_choices", "SELECT * FROM (VALUES ('instant', 'tree'), ('narrow', 'split'), ('wide', 'split'), ('all', 'scan')) v(query_set, plan)")(lambda s, d: _routes(index_of(s, d, "event_versions"), s))


def _routes(i: ix.Index, s: SparkSession) -> DataFrame:
    asked = {"instant": STABS["events"].bounds(i), "narrow": SETS["narrow"].bounds(i), "wide": SETS["wide"].bounds(i), "all": (i.low, i.high)}
    return _rows(s, [(k, i.route(*v)) for k, v in asked.items()], "query_set string, plan string")


# -- batches of queries

_TRACE = {k: f"WITH {_iv('event_versions')}, {workload.trace_sql(w)}" for k, w in WIDTHS.items()}
_PER = "SELECT qid, count(*) AS n FROM (SELECT DISTINCT qid, item_id, lo, hi FROM queries, iv WHERE lo <= b AND hi >= a) GROUP BY qid"


def _counts(hits: DataFrame) -> DataFrame:
    return hits.groupBy("qid").agg(F.count("*").alias("n"))


def _trace(s: SparkSession, d: str, width: int) -> DataFrame:
    return workload.trace(fixtures.event_versions(s, d), width)


add("batch_stab", f"{_TRACE['instant']} SELECT DISTINCT qid, item_id, lo, hi FROM queries, iv WHERE lo <= a AND hi >= a")(lambda s, d: batch.stab(index_of(s, d, "event_versions"), _trace(s, d, 0).select("qid", "a")))
add("batch_stab_boundary", f"{_TRACE['instant']} SELECT DISTINCT qid, item_id, lo, hi FROM queries, iv WHERE lo <= a AND hi >= a")(lambda s, d: batch.stab(index_of(s, d, "event_versions"), _trace(s, d, 0).select("qid", "a"), via="boundary"))
add("batch_isect_rows", f"{_TRACE['narrow']} SELECT DISTINCT qid, item_id, lo, hi FROM queries, iv WHERE lo <= b AND hi >= a")(lambda s, d: batch.intersect(index_of(s, d, "event_versions"), _trace(s, d, WIDTHS["narrow"])))
for _name, _width in WIDTHS.items():
    for _via in ("boundary", "tree", "split"):
        add(f"batch_isect_{_name}_{_via}", f"{_TRACE[_name]} {_PER}")(lambda s, d, w=_width, v=_via: _counts(batch.intersect(index_of(s, d, "event_versions"), _trace(s, d, w), v)))
for _name, _sel in (("skew2", (2, 100)), ("skew25", (25, 100)), ("skew75", (75, 100))):
    for _via in ("boundary", "tree", "split"):
        add(f"batch_isect_{_name}_{_via}", f"WITH {_iv('event_skew')}, {workload.calibrated_sql(_sel)} {_PER}")(lambda s, d, x=_sel, v=_via: (lambda i: _counts(batch.intersect(i, workload.calibrated(i, x), v)))(index_of(s, d, "event_skew")))
for _via in ("boundary", "tree", "split"):
    add(f"batch_grid_{_via}", f"{_TRACE['narrow']} {_PER}")(lambda s, d, v=_via: _counts(batch.intersect(index_of(s, d, "event_versions", granule=DAY), _trace(s, d, WIDTHS["narrow"]), v)))
add("batch_grid_stab", f"{_TRACE['instant']} SELECT DISTINCT qid, item_id, lo, hi FROM queries, iv WHERE lo <= a AND hi >= a")(lambda s, d: batch.stab(index_of(s, d, "event_versions", granule=DAY), _trace(s, d, 0).select("qid", "a")))
add("base_theta", f"{_TRACE['narrow']} SELECT qid, item_id, lo, hi FROM queries, iv WHERE lo <= b AND hi >= a")(lambda s, d: batch.theta(fixtures.event_versions(s, d), F.broadcast(_trace(s, d, WIDTHS["narrow"]))))
add("query_selectivity", f"{_TRACE['narrow']}, c AS ({_PER}) SELECT qid, n, (SELECT count(*) FROM (SELECT DISTINCT item_id, lo, hi FROM iv)) AS n_all FROM c")(lambda s, d: (lambda i: _counts(batch.intersect(i, _trace(s, d, WIDTHS["narrow"]))).crossJoin(F.broadcast(fixtures.event_versions(s, d).distinct().agg(F.count("*").alias("n_all")))))(index_of(s, d, "event_versions")))
add("overlap_pairs", f"WITH {_iv('sessions')} SELECT x.item_id AS id_a, y.item_id AS id_b FROM iv x JOIN iv y ON x.item_id < y.item_id AND x.lo <= y.hi AND y.lo <= x.hi")(lambda s, d: batch.overlap_pairs(index_of(s, d, "sessions"), fixtures.user_sessions(s, d)))

# -- updates

_OPS = f"WITH {_NARROW.sql()}, {workload.operations_sql(75)}"
_NOW = "SELECT DISTINCT item_id, lo, hi FROM now, p WHERE lo <= b AND hi >= a"


def _asked(s: SparkSession, d: str, query_set: workload.QuerySet) -> tuple:
    return query_set.bounds(index_of(s, d, "event_versions"))


add("stab_fresh", f"WITH {STABS['events'].sql()}, {workload.operations_sql(75)} {_NOW}")(lambda s, d: changed_index(s, d).stab(_asked(s, d, STABS["events"])[0], "fresh"))
add("isect_fresh", f"{_OPS} {_NOW}")(lambda s, d: changed_index(s, d).intersect(*_asked(s, d, _NARROW), via="fresh"))
add("isect_fresh_wide", f"WITH {SETS['wide'].sql()}, {workload.operations_sql(75)} {_NOW}")(lambda s, d: changed_index(s, d).intersect(*_asked(s, d, SETS["wide"]), via="fresh"))
add("isect_boundary_fresh", f"{_OPS} {_NOW}")(lambda s, d: changed_index(s, d).intersect(*_asked(s, d, _NARROW), via="boundary_fresh"))
add("isect_frozen", f"{_OPS} {_NOW}")(lambda s, d: changed_index(s, d, frozen=True).intersect(*_asked(s, d, _NARROW), via="fresh"))
add("journal_effective", f"{_OPS} SELECT item_id, lo, hi, arg_max(op, seq) AS op FROM ops WHERE seq > 0 GROUP BY item_id, lo, hi")(lambda s, d: ix.effective(changed_index(s, d).journal))
add("compacted_boundary", f"{_OPS} SELECT 'R' AS side, lo AS key, item_id, hi AS other FROM now UNION ALL SELECT 'L', hi, item_id, lo FROM now")(lambda s, d: maintenance.compact(changed_index(s, d), store.fresh_path(s, "compacted")))
for _set in ("orders7", "orders365", "ship", "skew25"):
    _qs = SETS[_set]
    _one = f"WITH {_qs.sql()}, {workload.operations_sql(75)} {_NOW}"
    _ask = lambda s, d, q, **how: (changed_index(s, d, name=q.fixture, **how), *q.bounds(index_of(s, d, q.fixture)))
    for _via in ("fresh", "boundary_fresh"):
        add(f"isect_{_via}_{_set}", _one)(lambda s, d, q=_qs, v=_via: (lambda i, a, b: i.intersect(a, b, via=v))(*_ask(s, d, q)))
    add(f"isect_frozen_{_set}", _one)(lambda s, d, q=_qs: (lambda i, a, b: i.intersect(a, b))(*_ask(s, d, q, frozen=True)))
    add(f"q_contained_fresh_{_set}", f"WITH {_qs.sql()}, {workload.operations_sql(75)} SELECT DISTINCT item_id, lo, hi FROM now, p WHERE lo >= a AND hi <= b")(lambda s, d, q=_qs: (lambda i, a, b: i.contained(a, b))(*_ask(s, d, q)))
    add(f"q_covering_fresh_{_set}", f"WITH {_qs.sql()}, {workload.operations_sql(75)} SELECT DISTINCT item_id, lo, hi FROM now, p WHERE lo <= a AND hi >= b")(lambda s, d, q=_qs: (lambda i, a, b: i.covering(a, b))(*_ask(s, d, q)))
for _set in ("orders", "ship", "skew"):
    _qs = STABS[_set]
    for _via in ("fresh", "boundary", "tree", "scan"):
        add(f"stab_changed_{_via}_{_set}", f"WITH {_qs.sql()}, {workload.operations_sql(75)} {_NOW}")(lambda s, d, q=_qs, v=_via: changed_index(s, d, name=q.fixture).stab(q.bounds(index_of(s, d, q.fixture))[0], v))
add("any_alive_fresh", f"{_OPS} SELECT count(*) > 0 AS any_alive FROM now, p WHERE lo <= b AND hi >= a")(lambda s, d: _rows(s, [(changed_index(s, d).exists(*_asked(s, d, _NARROW)),)], "any_alive boolean"))
_NOW_PER = f"{_TRACE['narrow']}, {workload.operations_sql(75)} SELECT qid, count(*) AS n FROM (SELECT DISTINCT qid, item_id, lo, hi FROM queries, now WHERE lo <= b AND hi >= a) GROUP BY qid"
for _via in ("boundary", "tree", "split"):
    add(f"batch_fresh_{_via}", _NOW_PER)(lambda s, d, v=_via: _counts(batch.intersect(changed_index(s, d), _trace(s, d, WIDTHS["narrow"]), v)))
for _pct in (10, 25, 50, 75, 90):
    for _name, _width in WIDTHS.items():
        _qs = STABS["events"] if _name == "instant" else SETS[_name]
        _one = f"WITH {_qs.sql()}, {workload.operations_sql(_pct, False)} {_NOW}"
        add(f"fresh_pct_{_pct}_{_name}_split", _one)(lambda s, d, p=_pct, q=_qs: changed_index(s, d, p, False).intersect(*_asked(s, d, q), via="fresh"))
        add(f"fresh_pct_{_pct}_{_name}_boundary", _one)(lambda s, d, p=_pct, q=_qs: changed_index(s, d, p, False).intersect(*_asked(s, d, q), via="boundary_fresh"))
add("cost_journal_point", f"{_OPS}, e AS (SELECT item_id, lo, hi, arg_max(op, seq) AS op FROM ops WHERE seq > 0 GROUP BY item_id, lo, hi) SELECT count(*) FILTER (WHERE lo <= a) AS left_rows, count(*) FILTER (WHERE lo <= a + (b - a) // 2) AS mid_rows FROM e, p")(lambda s, d: (lambda a, b: ix.effective(changed_index(s, d).journal).agg(F.count_if(F.col("lo") <= a).alias("left_rows"), F.count_if(F.col("lo") <= a + (b - a) // 2).alias("mid_rows")))(*_asked(s, d, _NARROW)))


def _maintained(s: SparkSession, d: str, step: str) -> maintenance.Maintained:
    """A maintained index of three quarters of the events, with the changes of one kind applied; twice, to show that this changes nothing."""

    def make() -> maintenance.Maintained:
        iv = fixtures.event_versions(s, d)
        base, _ = workload.operations(iv, 75, False)
        m = maintenance.Maintained.create(base)
        if step in ("insert", "all"):
            for _ in range(2):
                m.insert(iv.where("item_id % 100 >= 75"), 1, "rest")
        if step in ("delete", "all"):
            m.delete(iv.where("item_id % 7 = 3"), 2, "deleted")
        if step in ("update", "all"):
            m.update(iv.where("item_id % 11 = 5").withColumns({"new_lo": F.col("lo"), "new_hi": F.col("lo") + F.expr("(hi - lo) div 2")}), 3, "updated")
        if step == "all":
            m.freeze()
            m.build_next()
            again = iv.where("item_id % 13 = 2")  # arrive while the index is frozen
            m.delete(again, 5, "gone")
            m.insert(again, 6, "back")
        return m

    return _once(s, d, ("maintained", step), make)


def _swapped(s: SparkSession, d: str) -> maintenance.Maintained:
    m = _maintained(s, d, "all")
    if m.state["state"] == "frozen":
        m.swap()
        m.purge()
    return m


def _base_sql(*parts: str) -> str:
    base = "SELECT CAST(0 AS BIGINT) AS seq, '+' AS op, item_id, lo, hi FROM iv WHERE item_id % 100 < 75"
    return f"WITH {_NARROW.sql()}, ops AS ({' UNION ALL '.join([base, *parts])}), last_ AS (SELECT item_id, lo, hi, arg_max(op, seq) AS op FROM ops GROUP BY item_id, lo, hi), now AS (SELECT item_id, lo, hi FROM last_ WHERE op = '+')"


_CHANGED = "(SELECT *, lo + (hi - lo) // 2 AS new_hi FROM iv WHERE item_id % 11 = 5 AND lo + (hi - lo) // 2 != hi)"
for _step, _parts in {
    "insert": ["SELECT 1, '+', item_id, lo, hi FROM iv WHERE item_id % 100 >= 75"],
    "delete": ["SELECT 2, '-', item_id, lo, hi FROM iv WHERE item_id % 7 = 3"],
    "update": [f"SELECT 3, '+', item_id, lo, new_hi FROM {_CHANGED}", f"SELECT 4, '-', item_id, lo, hi FROM {_CHANGED}"],
}.items():
    add(f"upd_{_step}", f"{_base_sql(*_parts)} {_NOW}")(lambda s, d, x=_step: _maintained(s, d, x).index().intersect(*_asked(s, d, _NARROW), via="fresh"))
add("rebuild_result", f"{_OPS} {_NOW}")(lambda s, d: _swapped(s, d).index().intersect(*_asked(s, d, _NARROW), via="fresh"))
add("rebuild_replay", f"{_OPS} SELECT op, count(*) AS n FROM ops WHERE seq > 4 GROUP BY op")(lambda s, d: _swapped(s, d).index().journal.groupBy("op").agg(F.count("*").alias("n")))
add("rebuild_due", "SELECT false AS few_rows, true AS many_rows")(lambda s, d: (lambda m: _rows(s, [(m.due(maintenance.Policy(10**9, 10.0)), m.due(maintenance.Policy(1, 10.0)))], "few_rows boolean, many_rows boolean"))(_maintained(s, d, "insert")))

# -- baselines


def _base(f) -> Query:
    def run(s: SparkSession, d: str) -> DataFrame:
        iv, a, b = _with_bounds(s, d, _NARROW)
        return f(s, iv, a, b)

    return run


_N = f"WITH {_NARROW.sql()}"
add("base_scan_isect", f"{_N} {ANSWER}")(_base(lambda s, iv, a, b: baselines.filter_scan(iv, a, b)))
add("base_scan_stab", f"WITH {STABS['events'].sql()} {ANSWER}")(lambda s, d: (lambda iv, a, b: baselines.filter_scan(iv, a, b))(*_with_bounds(s, d, STABS["events"])))
add("base_begin_range", f"{_N} SELECT item_id, lo, hi FROM iv, p WHERE lo BETWEEN a AND b")(_base(lambda s, iv, a, b: baselines.begin_range(iv, a, b)))
add("base_either_range", f"{_N} SELECT item_id, lo, hi FROM iv, p WHERE lo BETWEEN a AND b OR hi BETWEEN a AND b")(_base(lambda s, iv, a, b: baselines.either_range(iv, a, b)))
add("base_begin_recall", f"{_N} SELECT count(*) FILTER (WHERE lo BETWEEN a AND b) AS n_begin, count(*) FILTER (WHERE lo BETWEEN a AND b OR hi BETWEEN a AND b) AS n_either, count(*) AS n_true FROM iv, p WHERE lo <= b AND hi >= a")(_base(lambda s, iv, a, b: baselines.filter_scan(iv, a, b).agg(F.count_if(F.col("lo").between(a, b)).alias("n_begin"), F.count_if(F.col("lo").between(a, b) | F.col("hi").between(a, b)).alias("n_either"), F.count("*").alias("n_true"))))
add("base_prefixed", f"{_N} {ANSWER}")(lambda s, d: (lambda iv, a, b: baselines.prefixed_key(_once(s, d, ("sorted",), lambda: store.write_sorted(iv, store.fresh_path(s, "prefixed"), ["lo", "hi"])), a, b))(*_with_bounds(s, d, _NARROW)))


@add("base_sql_isect", f"{_N} {ANSWER}")
def _(s: SparkSession, d: str) -> DataFrame:
    iv, a, b = _with_bounds(s, d, _NARROW)
    iv.createOrReplaceTempView("span_base")
    return baselines.sql_scan(s, "span_base", a, b)


@add("base_derive_isect", f"{_N} {ANSWER}")
def _(s: SparkSession, d: str) -> DataFrame:
    _, a, b = _with_bounds(s, d, _NARROW)
    return baselines.derive_then_filter(fixtures._events(s, d), "user_id", "t", "event_id", a, b)


# -- costs

_VISITS = (
    "at_ AS (SELECT qid, a, b, (SELECT max(rank) FROM r WHERE key <= a) AS ra, (SELECT max(rank) FROM r WHERE key <= b) AS rb, (SELECT count(*) FROM r WHERE key = a) AS ea FROM queries), "
    "fl AS (SELECT qid, greatest(0, CASE WHEN ea > 0 THEN ra - 1 ELSE ra END) AS f, least(s - 1, rb) AS l, h FROM at_, u)"
)
for _name, _width in WIDTHS.items():
    add(f"cost_tree_visits_{_name}", f"{_TRACE[_name]}, {_BOUNDARY}, {_RANKS}, {_VISITS} SELECT qid, CAST(sum((l >> j) - (f >> j) + 1) AS BIGINT) AS gets, any_value(h) + 1 AS rounds FROM (SELECT qid, f, l, h, unnest(range(0, h + 1)) AS j FROM fl) GROUP BY qid")(lambda s, d, w=_width: metrics.tree_visits(index_of(s, d, "event_versions"), _trace(s, d, w)))
    add(f"cost_boundary_rows_{_name}", f"{_TRACE[_name]}, {_BOUNDARY} SELECT qid, (SELECT count(*) FROM b x WHERE x.key BETWEEN a AND b) AS range_rows, (SELECT count(*) FROM b x WHERE x.key <= a AND side = 'R') AS prefix_rows FROM queries")(lambda s, d, w=_width: metrics.boundary_rows_read(index_of(s, d, "event_versions"), _trace(s, d, w)))
add("cost_overlap", f"{_N} SELECT count(*) FILTER (WHERE lo BETWEEN a AND b AND hi BETWEEN a AND b) AS both_ends, count(*) FILTER (WHERE lo <= a AND hi >= a AND (lo BETWEEN a AND b OR hi BETWEEN a AND b)) AS both_parts FROM iv, p")(_base(lambda s, iv, a, b: iv.agg(F.count_if(F.col("lo").between(a, b) & F.col("hi").between(a, b)).alias("both_ends"), F.count_if(relations.alive(F.col("lo"), F.col("hi"), a) & (F.col("lo").between(a, b) | F.col("hi").between(a, b))).alias("both_parts"))))
add("cost_scan_vs_gets", f"{_TRACE['narrow']}, {_BOUNDARY}, {_RANKS}, {_VISITS} SELECT qid, range_rows, gets FROM (SELECT qid, (SELECT count(*) FROM b x WHERE x.key BETWEEN a AND b) AS range_rows FROM queries) JOIN (SELECT qid, CAST(sum((l >> j) - (f >> j) + 1) AS BIGINT) AS gets FROM (SELECT qid, f, l, unnest(range(0, h + 1)) AS j FROM fl) GROUP BY qid) USING (qid)")(lambda s, d: (lambda i, q: metrics.boundary_rows_read(i, q).select("qid", "range_rows").join(metrics.tree_visits(i, q).select("qid", "gets"), "qid"))(index_of(s, d, "event_versions"), _trace(s, d, WIDTHS["narrow"])))


@add("exactness", "SELECT * FROM (VALUES ('boundary', 0, 0), ('tree', 0, 0), ('split', 0, 0)) v(plan, missing, extra)")
def _(s: SparkSession, d: str) -> DataFrame:
    i = index_of(s, d, "order_versions")
    q = workload.trace(fixtures.order_versions(s, d), 7)
    true = batch.theta(fixtures.order_versions(s, d), F.broadcast(q))
    out = None
    for via in ("boundary", "tree", "split"):
        got = batch.intersect(i, q, via)
        one = true.exceptAll(got).select(F.lit(1).alias("m"), F.lit(0).alias("e")).union(got.exceptAll(true).select(F.lit(0), F.lit(1))).agg(F.lit(via).alias("plan"), F.coalesce(F.sum("m"), F.lit(0)).cast("int").alias("missing"), F.coalesce(F.sum("e"), F.lit(0)).cast("int").alias("extra"))
        out = one if out is None else out.union(one)
    return out


# -- around the index

_EV = f"WITH {_NARROW.sql()}"


def _narrow_hits(s: SparkSession, d: str) -> DataFrame:
    i = index_of(s, d, "event_versions")
    return i.intersect(*_NARROW.bounds(i), via="split")


def _details(s: SparkSession, d: str) -> DataFrame:
    return fixtures.load(s, d, "events").select(F.col("event_id").alias("item_id"), "user_id", "event_type", "props", derive.micros("ts").alias("t"))


_JOINED = f"{_EV}, hit AS ({ANSWER}), e AS (SELECT hit.*, user_id, event_type, props FROM hit JOIN events ON event_id = item_id)"
_PAGES = lambda s, d: fixtures.load(s, d, "pages").select(F.col("page_id").alias("user_id"), "url")
add("alive_pages", f"{_JOINED} SELECT item_id, lo, hi, url FROM e JOIN pages ON user_id = page_id")(lambda s, d: temporal.enrich(_narrow_hits(s, d), _details(s, d)).join(_PAGES(s, d), "user_id").select(*HITS, "url"))
add("alive_by_host", f"{_JOINED} SELECT regexp_extract(url, '^[a-z]+://([^/]+)', 1) AS host, count(*) AS n FROM e JOIN pages ON user_id = page_id GROUP BY 1")(lambda s, d: temporal.enrich(_narrow_hits(s, d), _details(s, d)).join(_PAGES(s, d), "user_id").groupBy(F.regexp_extract("url", "^[a-z]+://([^/]+)", 1).alias("host")).agg(F.count("*").alias("n")))
add("alive_json_filter", f"{_JOINED} SELECT item_id, lo, hi FROM e WHERE CAST(json_extract_string(props, '$.k') AS BIGINT) % 2 = 0")(lambda s, d: temporal.enrich(_narrow_hits(s, d), _details(s, d)).where(F.get_json_object("props", "$.k").cast("bigint") % 2 == 0).select(*HITS))
add("alive_users", f"{_JOINED} SELECT DISTINCT user_id FROM e")(lambda s, d: temporal.enrich(_narrow_hits(s, d), _details(s, d)).select("user_id").distinct())
add("alive_both", f"WITH {STABS['events'].sql()} SELECT item_id, lo, hi FROM iv, p WHERE lo <= a AND hi >= a INTERSECT SELECT item_id, lo, hi FROM iv, p WHERE lo <= a + {HOUR} AND hi >= a + {HOUR}")(lambda s, d: (lambda i, a: i.stab(a).intersect(i.stab(a + HOUR)))(i := index_of(s, d, "event_versions"), STABS["events"].bounds(i)[0]))
add("alive_changed", f"WITH {STABS['events'].sql()} SELECT item_id, lo, hi FROM iv, p WHERE lo <= a AND hi >= a EXCEPT SELECT item_id, lo, hi FROM iv, p WHERE lo <= a + {HOUR} AND hi >= a + {HOUR}")(lambda s, d: (lambda i, a: i.stab(a).exceptAll(i.stab(a + HOUR)))(i := index_of(s, d, "event_versions"), STABS["events"].bounds(i)[0]))
for _how, _sqlhow in (("rollup", "ROLLUP (event_type, day)"), ("cube", "CUBE (event_type, day)"), ("grouping_sets", "GROUPING SETS ((event_type), (day))")):
    _base_q = f"{_JOINED}, g AS (SELECT event_type, lo // {DAY} AS day FROM e) SELECT event_type, day, count(*) AS n FROM g GROUP BY {_sqlhow}"

    def _grouped(s: SparkSession, d: str, how: str = _how) -> DataFrame:
        g = temporal.enrich(_narrow_hits(s, d), _details(s, d)).select("event_type", F.floor(F.col("lo") / DAY).alias("day"))
        if how == "grouping_sets":
            return g.groupingSets([[F.col("event_type")], [F.col("day")]], "event_type", "day").agg(F.count("*").alias("n"))
        return getattr(g, how)("event_type", "day").agg(F.count("*").alias("n"))

    add(f"hits_{_how}", _base_q)(_grouped)
add("version_rank", "SELECT event_id AS item_id, row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) AS version FROM events")(lambda s, d: _details(s, d).select("item_id", F.row_number().over(Window.partitionBy("user_id").orderBy("t", "item_id")).cast("bigint").alias("version")))
add("topk_longest", f"{_EV} SELECT item_id, lo, hi FROM iv, p WHERE lo <= b AND hi >= a ORDER BY hi - lo DESC, item_id LIMIT 10")(lambda s, d: _narrow_hits(s, d).orderBy((F.col("hi") - F.col("lo")).desc(), "item_id").limit(10))
add("alive_profile", f"WITH {_iv('event_versions')}, x AS (SELECT lo // {DAY} AS bucket, 1 AS d FROM iv UNION ALL SELECT hi // {DAY} + 1, -1 FROM iv) SELECT bucket, CAST(sum(sum(d)) OVER (ORDER BY bucket) AS BIGINT) AS n_alive FROM x GROUP BY bucket")(lambda s, d: temporal.alive_profile(fixtures.event_versions(s, d), DAY))
add("max_concurrency", f"WITH {_iv('shipping')}, x AS (SELECT lo AS k, 1 AS d, 0 AS o FROM iv UNION ALL SELECT hi, -1, 1 FROM iv) SELECT CAST(max(c) AS BIGINT) AS max_alive FROM (SELECT sum(d) OVER (ORDER BY k, o ROWS UNBOUNDED PRECEDING) AS c FROM (SELECT k, o, sum(d) AS d FROM x GROUP BY k, o))")(lambda s, d: temporal.max_concurrency(fixtures.shipping(s, d)))


@add("sql_table_function", f"WITH {STABS['events'].sql()} {ANSWER}")
def _(s: SparkSession, d: str) -> DataFrame:
    i = index_of(s, d, "event_versions")
    sqlapi.register(s)
    sqlapi.views(i, "span_events")
    return sqlapi.stab_sql(i, "span_events", STABS["events"].bounds(i)[0])


@add("sql_inlined_function", f"{_N} {ANSWER}")
def _(s: SparkSession, d: str) -> DataFrame:
    i = index_of(s, d, "event_versions")
    a, b = _NARROW.bounds(i)
    sqlapi.register(s)
    sqlapi.views(i, "span_events")
    return s.sql(f"SELECT item_id, key AS lo, other AS hi FROM span_events_boundary WHERE side = 'R' AND spans_overlap(key, other, {a}, {b})")


def queries() -> dict[str, Query]:
    from . import streams

    return _q | streams.queries()


def oracle_sql() -> dict[str, str]:
    from . import streams

    return _sql | streams.oracle_sql()
