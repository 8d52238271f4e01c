"""Many queries at once, by equi-joins on node keys and rank bins; and interval joins built on them."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import store, tree
from .index import HITS, Index, build, effective

BIN_SHIFT = 8
#: Node keys of one bin.
KEY_SHIFT = 10
#: Queries that are compared with every change of a journal; for more the inserts get an index of their own.
THETA_QUERIES = 10_000
#: Queries whose path keys are broadcast; for more the postings are shuffled.
PATH_QUERIES = 10_000
#: Pairs that one task of overlap_pairs finds.
TASK_PAIRS = 1 << 23


def located(points: DataFrame, index: Index, exact_keys: bool = False) -> DataFrame:
    """points(pid, at) with r (rank of the last endpoint <= at, or -1) and exact: an as-of join within splitter buckets.

    Endpoints are the tree's, or with ``exact_keys`` the boundary tier's (they differ in a grid index).
    """
    ranks, cuts = (index.key_ranks, index.key_cuts) if exact_keys else (index.ranks, index.cuts)
    known = ranks.select(F.col("key").alias("at"), "rank", F.lit(None).cast("bigint").alias("pid"), F.lit(0).alias("_kind"))
    asked = points.select("at", F.lit(None).cast("bigint").alias("rank"), "pid", F.lit(1).alias("_kind"))
    both = known.unionByName(asked).withColumn("_b", tree.bucket_of(F.col("at"), cuts))
    w = Window.partitionBy("_b").orderBy("at", "_kind").rowsBetween(Window.unboundedPreceding, 0)
    seen = both.withColumns({"_r": F.last("rank", True).over(w), "_key": F.last(F.when(F.col("_kind") == 0, F.col("at")), True).over(w)})
    # a point before every endpoint of its bucket belongs to the last endpoint of the buckets before
    before = Window.orderBy("_b").rowsBetween(Window.unboundedPreceding, -1)
    starts = both.groupBy("_b").agg(F.max("rank").alias("_max")).select("_b", F.coalesce(F.max("_max").over(before), F.lit(-1)).alias("_start"))
    return seen.where("_kind = 1").join(F.broadcast(starts), "_b").select("pid", "at", F.coalesce("_r", "_start").alias("r"), F.coalesce(F.col("_key") == F.col("at"), F.lit(False)).alias("exact"))


def _at(index: Index, queries: DataFrame, column: str, exact_keys: bool = False) -> DataFrame:
    return located(queries.select(F.col("qid").alias("pid"), F.col(column).alias("at")), index, exact_keys).withColumnRenamed("pid", "qid")


def _heap_only(index: Index) -> None:
    if index.kind != "heap":
        raise ValueError("batches by node keys need an index of the power-of-two layout")


def _path_keys(index: Index):
    h, s = index.height, index.n_slots
    one = F.lit(1).cast("bigint")

    def path(slot):
        return F.transform(F.sequence(F.lit(0), F.lit(h)), lambda j: F.call_function("shiftleft", one, F.lit(h) - j) + F.call_function("shiftright", slot, j))

    none = F.array().cast("array<bigint>")
    r, exact = F.col("r"), F.col("exact")
    right = F.when((r >= 0) & (r < s), path(r)).otherwise(none)
    left = F.when(exact & (r >= 1), path(r - 1)).otherwise(none)
    spike = F.when(exact, F.array(-(r + 1))).otherwise(none)
    return F.array_distinct(F.concat(right, left, spike))


def stab(index: Index, queries: DataFrame, via: str = "tree") -> DataFrame:
    """queries(qid, a) -> qid, item_id, lo, hi; as of now where the index has changes."""
    if via not in ("tree", "boundary"):
        raise ValueError(f"via must be tree or boundary: {via!r}")
    ranged = queries.select("qid", "a", F.col("a").alias("b"))
    found = _prefix(index, ranged) if via == "boundary" else _stab_tree(index, queries)
    return found if index.changes() is None else _fresh(index, found, ranged)


def _stab_tree(index: Index, queries: DataFrame) -> DataFrame:
    _heap_only(index)
    keys = _at(index, queries, "a").select("qid", F.col("at").alias("a"), F.explode(_path_keys(index)).alias("node_key"))
    hits = keys.join(index.postings, "node_key")
    if index.refine:
        hits = hits.where("lo <= a AND hi >= a")
    return hits.select("qid", *HITS).distinct()


def _fresh(index: Index, found: DataFrame, queries: DataFrame) -> DataFrame:
    """Hits as of the build, less what has been deleted since, with what has been inserted."""
    last = effective(index.changes())
    inserted = last.where("op = '+'").select(*HITS)
    if queries.count() > THETA_QUERIES:
        added = intersect(build(inserted), queries)
    else:
        added = theta(inserted, F.broadcast(queries))
    return found.join(last.where("op = '-'").select(*HITS), HITS, "left_anti").unionByName(added).distinct()


def _boundary_bins(index: Index) -> DataFrame:
    return index.ranked_boundary.withColumn("_bin", F.shiftright("rank", BIN_SHIFT))


def _rank_ranges(index: Index, queries: DataFrame) -> DataFrame:
    """qid, a, b, first and last rank of the boundary keys inside (first > last: none)."""
    left = _at(index, queries, "a", True).select("qid", F.col("at").alias("a"), F.when(F.col("exact"), F.col("r")).otherwise(F.col("r") + 1).alias("first"))
    right = _at(index, queries, "b", True).select("qid", F.col("at").alias("b"), F.col("r").alias("last"))
    return left.join(right, "qid")


def _range_rows(index: Index, ranges: DataFrame) -> DataFrame:
    bins = ranges.where("first <= last").select("*", F.explode(F.sequence(F.shiftright("first", BIN_SHIFT), F.shiftright("last", BIN_SHIFT))).alias("_bin"))
    return bins.join(_boundary_bins(index), "_bin").where("rank BETWEEN first AND last")


def _prefix(index: Index, queries: DataFrame) -> DataFrame:
    """Intervals that begin at or before a and reach to b or beyond, from the boundary tier alone: every row up to a counts, as in the single query."""
    upto = _at(index, queries, "a", True).select("qid", F.col("r").alias("upto")).join(queries, "qid")
    bins = upto.where("upto >= 0").select("qid", "a", "b", F.explode(F.sequence(F.lit(0).cast("bigint"), F.shiftright("upto", BIN_SHIFT))).alias("_bin"))
    rows = bins.join(_boundary_bins(index).where("side = 'R'"), "_bin").where("key <= a AND other >= b")
    return rows.select("qid", "item_id", F.col("key").alias("lo"), F.col("other").alias("hi")).distinct()


def intersect(index: Index, queries: DataFrame, via: str = "split") -> DataFrame:
    """queries(qid, a, b) -> qid, item_id, lo, hi; as of now where the index has changes."""
    plans = {"tree": _by_tree, "boundary": _by_boundary, "split": _by_split}
    if via not in plans:
        raise ValueError(f"via must be boundary, tree or split: {via!r}")
    found = plans[via](index, queries.select("qid", "a", "b"))
    return found if index.changes() is None else _fresh(index, found, queries.select("qid", "a", "b"))


def _ranged(index: Index, queries: DataFrame) -> DataFrame:
    """Intervals with an end inside the query, once each."""
    right = F.col("side") == "R"
    both = [F.when(right, F.col("key")).otherwise(F.col("other")).alias("lo"), F.when(right, F.col("other")).otherwise(F.col("key")).alias("hi")]
    inside = _range_rows(index, _rank_ranges(index, queries))
    return inside.where(right | (F.col("other") < F.col("a"))).select("qid", "item_id", *both)


def _by_boundary(index: Index, queries: DataFrame) -> DataFrame:
    return _ranged(index, queries).union(_prefix(index, queries)).distinct()


def _by_split(index: Index, queries: DataFrame) -> DataFrame:
    over = _stab_tree(index, queries.select("qid", "a")).join(queries, "qid").where("lo < a AND hi > b").select("qid", *HITS)
    return _ranged(index, queries).union(over)


def _by_tree(index: Index, queries: DataFrame) -> DataFrame:
    """Two parts that share no hit, so that hits are neither stored nor made distinct.

    Intervals over the query's first slot have one node on the path to it: an equi-join on node keys.  The others begin after that slot, where their
    first node does: per query one key range a level right of the path, and one of spike lists, met with the first nodes by bins of keys.
    """
    _heap_only(index)
    h, s = index.height, index.n_slots
    queries = store.write(queries.distinct(), store.fresh_path(index.spark, "queries"))
    at_a = _at(index, queries, "a").select("qid", F.col("at").alias("a"), F.col("r").alias("ra"), F.col("exact").alias("ea"))
    at_b = _at(index, queries, "b").select("qid", F.col("at").alias("b"), F.col("r").alias("rb"))
    first, last = F.greatest(F.lit(0), F.when(F.col("ea"), F.col("ra") - 1).otherwise(F.col("ra"))), F.least(F.lit(s - 1), F.col("rb"))
    beyond = (F.col("ra") == index.n_endpoints - 1) & ~F.col("ea")
    spans = at_a.join(at_b, "qid").where(~beyond & (F.col("rb") >= 0)).withColumns({"first": first.cast("bigint"), "last": last.cast("bigint")})
    one = F.lit(1).cast("bigint")

    def node(slot, j):
        return F.call_function("shiftleft", one, F.lit(h) - j) + F.call_function("shiftright", F.col(slot), j)

    def level(j):
        return F.struct((node("first", j) + 1).alias("x"), node("last", j).alias("y"))

    spike_first = F.when(F.col("ea"), F.col("ra")).otherwise(F.col("ra") + 1)
    spikes = F.array(F.struct((-(F.col("rb") + 1)).alias("x"), (-(spike_first + 1)).alias("y")))
    levels = F.when(F.col("first") <= F.col("last"), F.transform(F.sequence(F.lit(0), F.lit(h)), level)).otherwise(F.slice(spikes, 1, 0)) if s else F.slice(spikes, 1, 0)
    ranges = spans.select("qid", "a", "b", F.explode(F.concat(levels, spikes)).alias("k")).select("qid", "a", "b", "k.x", "k.y").where("x <= y")
    bins = ranges.withColumn("_bin", F.explode(F.sequence(F.shiftright("x", KEY_SHIFT), F.shiftright("y", KEY_SHIFT))))
    begun = index.postings if index.marked is None else index.marked.where("head").drop("head")
    after = bins.join(begun.withColumn("_bin", F.shiftright("node_key", KEY_SHIFT)), "_bin").where("node_key BETWEEN x AND y")
    paths = spans.where(F.lit(s > 0) & (F.col("first") <= F.col("last"))).select("qid", "a", "b", F.explode(F.transform(F.sequence(F.lit(0), F.lit(h)), lambda j: node("first", j))).alias("node_key"))
    over = index.postings.join(F.broadcast(paths) if queries.count() <= PATH_QUERIES else paths, "node_key")
    hits = after.select("qid", "a", "b", *HITS).union(over.select("qid", "a", "b", *HITS))
    if index.refine:
        hits = hits.where("lo <= b AND hi >= a")
    hits = hits.select("qid", *HITS)
    return hits if index.marked is not None else hits.distinct()


def overlap_pairs(index: Index, iv: DataFrame) -> DataFrame:
    """id_a < id_b of intervals that share a point: each pair is found once, where its later begin lies in the other, in the bin of that begin.

    Bins of ranks are a quarter as wide as an interval is on average, so about five rows an interval are shuffled, and no pair is: pairs leave the join as
    they are found.  The number of tasks follows that of the pairs; where bins are fewer, the begins of a bin are dealt out to several.
    """
    if index.changes() is not None:
        index = build(index.current())
    right = F.col("side") == "R"
    ranked = index.ranked_boundary
    n, covered = ranked.agg(F.count_if(right), F.coalesce(F.sum(F.when(right, -F.col("rank")).otherwise(F.col("rank"))), F.lit(0))).first()
    ranks = max(1, index.key_ranks.count())
    # at least 1 << BIN_SHIFT ends to a bin
    shift = (max(1, covered // max(1, 4 * n), (ranks << BIN_SHIFT) // max(1, 2 * n)) - 1).bit_length()
    parts = 1 + (covered * n // ranks + n) // TASK_PAIRS
    tasks, deals = max(int(index.spark.conf.get("spark.sql.shuffle.partitions")), parts), -(-parts // ((ranks >> shift) + 1))
    both = [F.when(right, F.col("key")).otherwise(F.col("other")).alias("lo"), F.when(right, F.col("other")).otherwise(F.col("key")).alias("hi")]
    whole = ranked.select("item_id", *both, "rank").groupBy(*HITS).agg(F.min("rank").alias("p"), F.max("rank").alias("q"))
    bins = whole.select(*HITS, F.explode(F.sequence(F.shiftright("p", shift), F.shiftright("q", shift))).alias("_bin"))
    bins = bins.withColumn("_deal", F.explode(F.sequence(F.lit(0), F.lit(deals - 1))))
    at = located(iv.select(*HITS).distinct().select(F.col("item_id").alias("pid"), F.col("lo").alias("at")), index, True)
    begins = at.select(F.col("pid").alias("qid"), "at", F.shiftright("r", shift).alias("_bin"), F.pmod(F.hash("pid"), F.lit(deals)).alias("_deal"))
    met = bins.repartition(tasks, "_bin", "_deal").join(begins.repartition(tasks, "_bin", "_deal"), ["_bin", "_deal"])
    earlier = (F.col("lo") < F.col("at")) | ((F.col("lo") == F.col("at")) & (F.col("item_id") < F.col("qid")))
    found = met.where((F.col("hi") >= F.col("at")) & earlier & (F.col("item_id") != F.col("qid")))
    return found.select(F.least("item_id", "qid").alias("id_a"), F.greatest("item_id", "qid").alias("id_b"))


def theta(iv: DataFrame, queries: DataFrame) -> DataFrame:
    """Every query against every interval; the baseline that the joins above avoid."""
    return queries.join(iv, (F.col("lo") <= F.col("b")) & (F.col("hi") >= F.col("a"))).select("qid", *HITS)


__all__ = ["intersect", "located", "overlap_pairs", "stab", "theta"]
