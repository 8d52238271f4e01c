"""Tree tier: slots and ranks of endpoints, node tables, and the canonical cover of every interval.

Two layouts.  In the power-of-two layout ('heap') a node's key is (1 << depth) + (slot >> height-of-node): keys of paths, covers and levels are
Column arithmetic and no node table is needed.  The balanced layout ('balanced') halves slot ranges, the left half taking the odd
slot; its nodes are built slice by slice below a crown computed up front.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import layout


def boundary(iv: DataFrame) -> DataFrame:
    """side, key, item_id, other: a row at either end of each interval; 'R' rows stand at the left end and hold the right one."""
    at_left = F.struct(F.lit("R").alias("side"), F.col("lo").alias("key"), "item_id", F.col("hi").alias("other"))
    at_right = F.struct(F.lit("L").alias("side"), F.col("hi").alias("key"), "item_id", F.col("lo").alias("other"))
    return iv.select(F.explode(F.array(at_left, at_right)).alias("r")).select("r.*")


def boundary_lists(b: DataFrame) -> DataFrame:
    """Key-value form: one row for each endpoint with its sorted cells."""
    cell = F.concat_ws(":", "side", F.col("item_id").cast("string"), F.col("other").cast("string"))
    return b.groupBy("key").agg(F.concat_ws(",", F.array_sort(F.collect_list(cell))).alias("cells"))


def endpoints(b: DataFrame, extra: list | None = None) -> DataFrame:
    keys = b.select("key").distinct()
    if extra:
        keys = keys.union(b.sparkSession.createDataFrame([(x,) for x in extra], b.select("key").schema)).distinct()
    return keys


#: Endpoints that one task sorts.
SLICE = 1 << 18


def slices(n_keys: int) -> int:
    """Slices for so many endpoints, a power of two, at least 16."""
    return max(16, 1 << (-(-n_keys // SLICE) - 1).bit_length())


def splitters(keys: DataFrame, m: int) -> list:
    """At most m - 1 values that cut the keys in parts of about one size."""
    found = keys.agg(F.percentile_approx("key", [i / m for i in range(1, m)], max(10000, 16 * m))).first()[0] if m > 1 else []
    return sorted(set(found or []))


def bucket_of(key: Column, cuts: list) -> Column:
    """How many cuts are at most the key: few are counted, many searched by halving."""
    if not cuts:
        return F.lit(0)
    if len(cuts) <= 32:
        return F.size(F.filter(F.array(*[F.lit(c) for c in cuts]), lambda c: c <= key))

    def search(a: int, b: int) -> Column:
        if b - a <= 8:
            return F.lit(a) + F.size(F.filter(F.array(*[F.lit(c) for c in cuts[a:b]]), lambda c: c <= key)) if a < b else F.lit(a)
        mid = (a + b) // 2
        return F.when(key < cuts[mid], search(a, mid)).otherwise(search(mid + 1, b))

    return search(0, len(cuts))


def rank(keys: DataFrame, cuts: list) -> DataFrame:
    """key, rank from 0: row numbers within buckets plus the sizes of the buckets before; no global window."""
    placed = keys.withColumn("_b", bucket_of(F.col("key"), cuts))
    before = Window.orderBy("_b").rowsBetween(Window.unboundedPreceding, -1)
    starts = placed.groupBy("_b").count().select("_b", F.coalesce(F.sum("count").over(before), F.lit(0)).alias("_start"))
    own = F.row_number().over(Window.partitionBy("_b").orderBy("key")) - 1
    return placed.withColumn("_own", own).join(F.broadcast(starts), "_b").select("key", (F.col("_start") + F.col("_own")).cast("bigint").alias("rank"))


def slots(ranks: DataFrame) -> DataFrame:
    """rank, s_lo, s_hi: each two neighbouring endpoints."""
    following = ranks.select((F.col("rank") - 1).alias("rank"), F.col("key").alias("s_hi"))
    return ranks.withColumnRenamed("key", "s_lo").join(following, "rank").select("rank", "s_lo", "s_hi")


def grid(spark: SparkSession, lo: int, hi: int, granule: int) -> DataFrame:
    """Slots of one width that are known beforehand."""
    first, last = lo // granule, -(-hi // granule)
    starts = spark.range(first, last).withColumn("s_lo", F.col("id") * granule)
    return starts.select((F.col("id") - first).alias("rank"), "s_lo", (F.col("s_lo") + granule).alias("s_hi"))


def ranked(iv: DataFrame, ranks: DataFrame) -> DataFrame:
    """item_id, lo, hi, p, q: the interval covers the slots p .. q - 1."""
    p, q = ranks.toDF("lo", "p"), ranks.toDF("hi", "q")
    return iv.join(p, "lo").join(q, "hi").select("item_id", "lo", "hi", "p", "q")


def heap_cover(p: Column, q: Column, h: int) -> Column:
    """Array of node keys of the canonical cover; a point interval gets the negative key of its spike list."""
    return F.transform(marked_cover(p, q, h), lambda c: c["node_key"])


def marked_cover(p: Column, q: Column, h: int, lowest: int = 0, highest: int | None = None) -> Column:
    """The same as structs of node_key and head: whether the node is the one that begins where the interval does.

    Of nodes with a height from ``lowest`` to ``highest`` (by default all); spike lists stand at height 0.
    """
    one = F.lit(1).cast("bigint")

    def node(key: Column, head: Column) -> Column:
        return F.struct(key.alias("node_key"), head.alias("head"))

    def at(j: Column) -> Column:
        size = F.call_function("shiftleft", one, j)
        pj, qj = F.call_function("shiftright", p + size - 1, j), F.call_function("shiftright", q, j)
        base = F.call_function("shiftleft", one, F.lit(h) - j)
        some = pj < qj
        begins = lambda x: F.call_function("shiftleft", x, j) == p
        return F.array(F.when(some & (pj % 2 == 1), node(base + pj, begins(pj))), F.when(some & (qj % 2 == 1), node(base + qj - 1, begins(qj - 1))))

    nodes = F.flatten(F.transform(F.sequence(F.lit(lowest), F.lit(h if highest is None else highest)), at))
    held = F.filter(nodes, lambda c: c.isNotNull())
    return held if lowest else F.when(p == q, F.array(node(-(p + 1), F.lit(True)))).otherwise(held)


def postings(iv_ranked: DataFrame, h: int, lowest: int = 0, highest: int | None = None) -> DataFrame:
    """node_key, item_id, lo, hi, head: a row for each node of an interval's cover, head at the first of them; heights as in ``marked_cover``."""
    return iv_ranked.select(F.explode(marked_cover(F.col("p"), F.col("q"), h, lowest, highest)).alias("c"), "item_id", "lo", "hi").select("c.node_key", "item_id", "lo", "hi", "c.head")


#: Postings that are sorted at once.
BAND = 1 << 24


def bands(iv_ranked: DataFrame, n_rows: int, h: int) -> list[tuple[int, int]]:
    """(lowest, highest) heights, from the top down, of bands of nodes with at most ``BAND`` postings or a single height; node keys of a band precede the next one's."""
    if n_rows * 2 * (h + 1) <= BAND:
        return [(0, h)]

    def held(j: int) -> Column:
        pj, qj = F.shiftright(F.col("p") + ((1 << j) - 1), j), F.shiftright("q", j)
        own = F.when(pj < qj, pj % 2 + qj % 2).otherwise(0)
        return F.sum(F.when(F.col("p") == F.col("q"), 1).otherwise(own) if j == 0 else own)

    sizes = iv_ranked.agg(*[held(j) for j in range(h + 1)]).first()
    found, size, top = [], 0, h
    for j in range(h, -1, -1):
        if top > j and size + sizes[j] > BAND:
            found.append((j + 1, top))
            size, top = 0, j
        size += sizes[j]
    return [*found, (0, top)]


def postings_by_part(b: DataFrame, ranks: DataFrame, h: int, depth: int) -> DataFrame:
    """The same from boundary rows, slice by slice: slices are the 1 << depth subtrees at that depth.

    The slice in which an interval begins puts out all nodes of the crown (down to the slices' roots) and its own nodes
    below; the slice in which it ends, if another, only its own nodes below its root.
    """
    depth = min(depth, h)
    r = b.where("side = 'R'").select("item_id", F.col("key").alias("lo"), F.col("other").alias("hi"), "side")
    l = b.where("side = 'L'").select("item_id", F.col("other").alias("lo"), F.col("key").alias("hi"), "side")
    both = r.union(l).join(ranks.toDF("lo", "p"), "lo").join(ranks.toDF("hi", "q"), "hi")
    shift = h - depth
    begins, ends = F.shiftright(F.col("p"), shift), F.shiftright(F.greatest(F.col("q") - 1, F.col("p")), shift)
    out = both.withColumns({"_b": begins, "_e": ends}).select("*", F.explode(heap_cover(F.col("p"), F.col("q"), h)).alias("node_key"))
    level = F.when(F.col("node_key") > 0, F.length(F.bin("node_key")) - 1).otherwise(-1)
    part = F.expr(f"shiftright(node_key, greatest(length(bin(greatest(node_key, 1L))) - 1 - {depth}, 0)) - {1 << depth}L")
    crown = level <= depth
    mine = (F.col("side") == "R") & (crown | (part == F.col("_b"))) | (F.col("side") == "L") & ~crown & (F.col("_b") != F.col("_e")) & (part == F.col("_e"))
    return out.where(mine).select("node_key", "item_id", "lo", "hi")


def heap_nodes(ranks: DataFrame, n_slots: int, h: int) -> DataFrame:
    """node_key, depth, p, q of the power-of-two layout's nodes that hold a slot."""
    # a node stands at its first slot, so nothing has to be made distinct: two rows a slot
    leaf = ranks.where(F.col("rank") < n_slots)
    own = F.filter(F.sequence(F.lit(0), F.lit(h)), lambda j: F.call_function("shiftleft", F.call_function("shiftright", F.col("rank"), j), j) == F.col("rank"))
    nodes = leaf.select("rank", F.explode(own).alias("j")).select((F.lit(h) - F.col("j")).alias("depth"), F.call_function("shiftright", F.col("rank"), F.col("j")).alias("x"), "j")
    one = F.lit(1).cast("bigint")
    p = F.call_function("shiftleft", F.col("x"), F.col("j"))
    q = F.least(F.call_function("shiftleft", F.col("x") + 1, F.col("j")), F.lit(n_slots))
    return nodes.select((F.call_function("shiftleft", one, F.col("depth")) + F.col("x")).alias("node_key"), "depth", p.alias("p"), q.alias("q"))


def _subtree(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        key, depth, p, q = (batch[c].to_numpy().astype(np.int64) for c in ("node_key", "depth", "p", "q"))
        while len(key):
            yield pa.record_batch([pa.array(c) for c in (key, depth, p, q)], names=["node_key", "depth", "p", "q"])
            wide = q - p > 1
            key, depth, p, q = key[wide], depth[wide], p[wide], q[wide]
            mid = p + (q - p) - (q - p) // 2
            key, depth, p, q = np.r_[2 * key, 2 * key + 1], np.r_[depth, depth] + 1, np.r_[p, mid], np.r_[mid, q]


def ranked_boundary(iv_ranked: DataFrame) -> DataFrame:
    """The boundary tier's rows with the rank of their key."""
    at_left = F.struct(F.lit("R").alias("side"), F.col("lo").alias("key"), "item_id", F.col("hi").alias("other"), F.col("p").alias("rank"))
    at_right = F.struct(F.lit("L").alias("side"), F.col("hi").alias("key"), "item_id", F.col("lo").alias("other"), F.col("q").alias("rank"))
    return iv_ranked.select(F.explode(F.array(at_left, at_right)).alias("r")).select("r.*")


def balanced_nodes(spark: SparkSession, n_slots: int, m: int = 16) -> DataFrame:
    """node_key, depth, p, q of the balanced tree: a crown over m slices, and each slice's subtree built in a task of its own."""
    top = layout.crown(n_slots, m)
    levels = m.bit_length() - 1
    schema = "node_key bigint, depth bigint, p bigint, q bigint"
    roots = [r for r in top if r[1] == levels]
    above = [r for r in top if r[1] < levels]
    below = spark.createDataFrame(roots, schema).repartition(max(1, min(m, 64)), "node_key").mapInArrow(_subtree, schema) if roots else spark.createDataFrame([], schema)
    return below.union(spark.createDataFrame(above, schema))


def balanced_postings(iv_ranked: DataFrame, n_slots: int) -> DataFrame:
    """Canonical covers in the balanced layout, descending one level at a time over whole Arrow batches."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            p, q = batch["p"].to_numpy().astype(np.int64), batch["q"].to_numpy().astype(np.int64)
            rows, keys = [np.flatnonzero(p == q)], [-(p[p == q] + 1)]
            row = np.flatnonzero(p < q)
            key, lo, hi = np.ones(len(row), np.int64), np.zeros(len(row), np.int64), np.full(len(row), n_slots, np.int64)
            while len(row):
                inside = (p[row] <= lo) & (hi <= q[row])
                rows.append(row[inside])
                keys.append(key[inside])
                row, key, lo, hi = row[~inside], key[~inside], lo[~inside], hi[~inside]
                mid = lo + (hi - lo) - (hi - lo) // 2
                row, key, lo, hi = np.r_[row, row], np.r_[2 * key, 2 * key + 1], np.r_[lo, mid], np.r_[mid, hi]
                meets = (p[row] < hi) & (q[row] > lo)
                row, key, lo, hi = row[meets], key[meets], lo[meets], hi[meets]
            at = pa.array(np.concatenate(rows))
            yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(keys)), *(batch[c].take(at) for c in ("item_id", "lo", "hi"))], names=["node_key", "item_id", "lo", "hi"])

    from pyspark.sql.types import LongType, StructField, StructType

    schema = StructType([StructField("node_key", LongType()), *(iv_ranked.schema[c] for c in ("item_id", "lo", "hi"))])
    return iv_ranked.select("item_id", "lo", "hi", "p", "q").mapInArrow(run, schema)


def spans(nodes: DataFrame, ranks: DataFrame) -> DataFrame:
    """Nodes with the endpoints of their span."""
    return nodes.join(ranks.toDF("s_lo", "p"), "p").join(ranks.toDF("s_hi", "q"), "q").select("node_key", "depth", "p", "q", "s_lo", "s_hi")


def violations(nodes: DataFrame, posts: DataFrame, height: int | None = None) -> DataFrame:
    """Rows that break a property of the tree; empty when all is well.

    ``height`` is that of a power-of-two tree: its nodes at the right edge stand for a whole power of two of slots, some of them
    beyond the last endpoint, so no interval contains them.
    """
    n = nodes.select("node_key", "p", "q", "s_lo", "s_hi")
    parent = n.toDF("parent", "pp", "pq", "p_lo", "p_hi")
    whole = parent if height is None else parent.where(F.expr(f"pq - pp = shiftleft(1L, cast({height + 1} - length(bin(parent)) as int))"))
    child = n.withColumn("parent", F.shiftright("node_key", 1))
    outside = child.where("node_key > 1").join(parent, "parent").where("p < pp OR q > pq").select("node_key", F.lit("child outside parent").alias("what"))
    held = posts.where("node_key > 0").join(n, "node_key", "left")
    loose = held.where("s_lo IS NULL OR lo > s_lo OR hi < s_hi").select("node_key", F.lit("interval does not contain span").alias("what"))
    high = held.withColumn("parent", F.shiftright("node_key", 1)).join(whole, "parent").where("lo <= p_lo AND hi >= p_hi").select("node_key", F.lit("interval contains parent span").alias("what"))
    tiled = held.groupBy("item_id", "lo", "hi").agg(F.sum(F.col("s_hi") - F.col("s_lo")).alias("w"), F.count("*").alias("n"))
    gaps = tiled.where("w != hi - lo").select(F.lit(0).cast("bigint").alias("node_key"), F.lit("cover is not a tiling").alias("what"))
    return outside.union(loose).union(high).union(gaps)


def kv_rows(nodes: DataFrame, posts: DataFrame, root: int = 1) -> DataFrame:
    """Key-value form for integer endpoints: label, l, r, children's labels, intervals; leaves are labelled by their middle and a mark.

    The root is named in a row of its own.
    """
    by = nodes.select("node_key", "s_lo", "s_hi", "p", "q")
    left = by.select(F.shiftright("node_key", 1).alias("node_key"), F.col("node_key").alias("child"), F.col("s_hi").alias("mid")).where("child % 2 = 0")
    named = by.join(left.select("node_key", "mid"), "node_key", "left").withColumn("label", F.when(F.col("mid").isNotNull(), F.col("mid").cast("string")).otherwise(F.concat(F.floor((F.col("s_lo") + F.col("s_hi")) / 2).cast("string"), F.lit("L"))))
    label = named.select(F.col("node_key").alias("k"), F.col("label").alias("child_label"))
    with_left = named.join(label.toDF("lk", "L"), F.col("lk") == F.col("node_key") * 2, "left")
    with_both = with_left.join(label.toDF("rk", "R"), F.col("rk") == F.col("node_key") * 2 + 1, "left")
    cells = posts.groupBy("node_key").agg(F.concat_ws(",", F.array_sort(F.collect_list(F.concat(F.col("item_id").cast("string"), F.lit("@"), F.col("lo").cast("string"), F.lit("="), F.col("hi").cast("string"))))).alias("cells"))
    rows = with_both.join(cells, "node_key", "left").select("label", F.col("s_lo").cast("string").alias("l"), F.col("s_hi").cast("string").alias("r"), "L", "R", F.coalesce("cells", F.lit("")).alias("cells"))
    pointer = named.where(F.col("node_key") == root).select(F.lit("root").alias("label"), F.lit(None).cast("string").alias("l"), F.lit(None).cast("string").alias("r"), F.col("label").alias("L"), F.lit(None).cast("string").alias("R"), F.lit("").alias("cells"))
    return rows.union(pointer)
