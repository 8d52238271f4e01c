"""The two-tier index: stabbing and intersection queries on either tier or both, with updates and rebuilds.

Single queries return hits(item_id, lo, hi) without repeats.  ``via`` picks the plan: 'scan', 'boundary', 'tree',
'tree_descent', 'split' or 'auto'.  Only single values reach the driver: slot lookups, splitters, histograms, and in the level-by-level
descent the keys of one level.
"""

from __future__ import annotations

import time
from dataclasses import dataclass, field, replace
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import relations
from . import layout, store, tree

HITS = ["item_id", "lo", "hi"]
LO, HI = F.col, F.col


def _hits(side_rows: DataFrame) -> DataFrame:
    """Boundary rows as intervals."""
    right = F.col("side") == "R"
    return side_rows.select("item_id", F.when(right, F.col("key")).otherwise(F.col("other")).alias("lo"), F.when(right, F.col("other")).otherwise(F.col("key")).alias("hi"))


def effective(journal: DataFrame) -> DataFrame:
    """item_id, lo, hi, op: the last operation on each triple; of several under one number an insert stands."""
    return journal.groupBy(*HITS).agg(F.max_by("op", F.struct("seq", F.col("op") == "+")).alias("op"))


def checked(iv: DataFrame, on_bad: str = "raise") -> DataFrame:
    """Rows fit for an index: with id and both ends, the first not after the second.  Others raise, or go (on_bad = 'drop')."""
    good = F.coalesce(F.col("item_id").isNotNull() & (F.col("lo") <= F.col("hi")), F.lit(False))
    if on_bad == "drop":
        return iv.select(*HITS).where(good)
    if on_bad != "raise":
        raise ValueError(f"on_bad must be raise or drop: {on_bad!r}")
    hi = F.when(good, F.col("hi")).otherwise(F.raise_error(F.lit("an interval without id or end, or that ends before it begins")))
    return iv.select("item_id", "lo", hi.alias("hi"))


@dataclass
class Index:
    spark: SparkSession
    boundary: DataFrame
    ranks: DataFrame
    postings: DataFrame
    n_endpoints: int
    cuts: list
    low: object
    high: object
    histogram: dict = field(default_factory=dict)
    kind: str = "heap"
    nodes: DataFrame | None = None
    journal: DataFrame | None = None  # seq, op, item_id, lo, hi since the tree was built
    pending: DataFrame | None = None  # the same, arrived while the index is frozen
    refine: bool = False  # the tree's endpoints are those of a grid, so hits are compared by their own ends
    options: dict = field(default_factory=dict)  # what the index was built with
    ranked_boundary: DataFrame | None = None  # boundary rows with the rank of their key
    key_ranks: DataFrame | None = None  # ranks of the boundary tier's keys; for a grid other than the tree's
    key_cuts: list = field(default_factory=list)
    marked: DataFrame | None = None  # postings with head, see tree.postings; None in the balanced layout and in folders of before

    @property
    def n_slots(self) -> int:
        return max(0, self.n_endpoints - 1)

    @property
    def height(self) -> int:
        return layout.height(self.n_slots)

    # -- point location

    def locate_all(self, values: list) -> list[tuple[int, bool]]:
        """For each value (rank of the last endpoint <= it or -1, whether it is that endpoint): one job, a splitter range read for each."""
        where, found = F.lit(False), []
        for v in values:
            floor = max((c for c in self.cuts if c <= v), default=None)
            own = F.col("key") <= v if floor is None else F.col("key").between(floor, v)
            where = where | own
            found.append(F.max(F.when(own, F.struct("rank", "key"))))
        rows = self.ranks.where(where).agg(*found).first()
        return [(r["rank"], r["key"] == v) if r else (-1, False) for r, v in zip(rows, values, strict=True)]

    def locate(self, v) -> tuple[int, bool]:
        return self.locate_all([v])[0]

    def leaves(self, a) -> tuple[list[int], int | None]:
        """Slots whose closed span holds a (two at an inner endpoint), and the rank of a's spike list if a is an endpoint."""
        r, exact = self.locate(a)
        found = [r - 1, r] if exact else [r]
        if not exact and r == self.n_endpoints - 1:
            found = []
        return [s for s in found if 0 <= s < self.n_slots], r if exact else None

    def path_keys(self, a) -> list[int]:
        slots, spike = self.leaves(a)
        if self.kind == "heap":
            keys = {k for s in slots for k in layout.path_keys(s, self.height)}
        else:
            keys = {k for s in slots for k in self._balanced_path(s)}
        return sorted(keys | ({-(spike + 1)} if spike is not None else set()))

    def _balanced_path(self, slot: int) -> list[int]:
        key, p, q, keys = 1, 0, self.n_slots, [1]
        while q - p > 1:
            mid = p + (q - p) - (q - p) // 2
            key, p, q = (2 * key, p, mid) if slot < mid else (2 * key + 1, mid, q)
            keys.append(key)
        return keys

    # -- one tier

    def _exact(self, hits: DataFrame, lo, hi) -> DataFrame:
        """Tree hits as they are, or from a grid those that meet [lo, hi] themselves; each once."""
        if self.refine:
            hits = hits.where(relations.intersects(F.col("lo"), F.col("hi"), lo, hi))
        return hits.select(*HITS).distinct()

    def _stab_boundary(self, b: DataFrame, a) -> DataFrame:
        # each interval has one right-pointing row, so there is nothing to make distinct
        return _hits(store.scan(b, None, a, side="R", other_at_least=a))

    def _isect_boundary(self, b: DataFrame, lo, hi) -> DataFrame:
        """Ends inside, one row an interval, and right-pointing rows from before that reach beyond: disjoint, so no shuffle."""
        inside = store.scan(b, lo, hi).where((F.col("side") == "R") | (F.col("other") < lo))
        over = store.scan(b, None, lo, side="R", other_at_least=hi).where((F.col("key") < lo) & (F.col("other") > hi))
        return _hits(inside).union(_hits(over))

    def _stab_tree(self, a) -> DataFrame:
        return self._exact(store.multi_get(self.postings, "node_key", self.path_keys(a)), a, a)

    def visited_ranges(self, lo, hi) -> list[tuple[int, int]]:
        """Node key ranges, a level each, of the nodes whose closed span meets [lo, hi]; then that of the spike lists."""
        (left, l_exact), (right, _) = self.locate_all([lo, hi])
        if right < 0 or (left == self.n_endpoints - 1 and not l_exact):
            return []
        first = max(0, left - 1 if l_exact else left)
        last = min(self.n_slots - 1, right)
        out = []
        if self.n_slots and first <= last:
            out = self._level_ranges(first, last)
        spike_first = left if l_exact else left + 1
        if spike_first <= right:
            out.append((-(right + 1), -(spike_first + 1)))
        return out

    def _level_ranges(self, first: int, last: int) -> list[tuple[int, int]]:
        if self.kind == "heap":
            return [((1 << (self.height - j)) + (first >> j), (1 << (self.height - j)) + (last >> j)) for j in range(self.height + 1)]
        # the paths to both ends bound each level; below a path's end its leaf's place does
        left, right = self._balanced_path(first), self._balanced_path(last)
        out = []
        for d in range(self.height + 1):
            x = left[d] if d < len(left) else (left[-1] + 1) << (d - len(left) + 1)
            y = right[d] if d < len(right) else (right[-1] << (d - len(right) + 1)) - 1
            if x <= y:
                out.append((x, y))
        return out

    def _isect_tree(self, lo, hi) -> DataFrame:
        ranges = self.visited_ranges(lo, hi)
        if not ranges:
            return self.postings.limit(0).select(*HITS)
        return self._exact(self.postings.where(store.any_of("node_key", ranges)), lo, hi)

    def node_table(self) -> DataFrame:
        """The nodes with their spans: those of the build, or for the power-of-two layout ones written at the first use."""
        if self.nodes is None:
            made = tree.spans(tree.heap_nodes(self.ranks, self.n_slots, self.height), self.ranks)
            self.nodes = store.write_sorted(made, store.fresh_path(self.spark, "nodes"), ["node_key"])
        return self.nodes

    def descend(self, lo, hi) -> tuple[list[tuple[int, int]], int]:
        """Ranges of the nodes met level by level, one read a level, and the number of reads.

        The nodes of a level that meet an interval are neighbours, so only the two outer ones reach the driver.
        """
        nodes, frontier, met, rounds = self.node_table(), (1, 1), [], 0
        while frontier and rounds <= self.height:
            row = nodes.where(F.col("node_key").between(*frontier) & (F.col("s_lo") <= hi) & (F.col("s_hi") >= lo)).agg(F.min("node_key"), F.max("node_key")).first()
            rounds += 1
            frontier = (2 * row[0], 2 * row[1] + 1) if row[0] is not None else None
            if row[0] is not None:
                met.append((row[0], row[1]))
        return met, rounds

    def _descend(self, lo, hi) -> DataFrame:
        met, _ = self.descend(lo, hi)
        ranges = met + [r for r in self.visited_ranges(lo, hi) if r[0] < 0]
        return self._exact(self.postings.where(store.any_of("node_key", ranges)), lo, hi)

    # -- both tiers

    def _isect_split(self, lo, hi, stab_at="left") -> DataFrame:
        """Range part on the boundary tier and stab part on the tree, put together without a shuffle: the parts are disjoint."""
        if stab_at not in ("left", "mid", "right"):
            p = stab_at
        elif isinstance(lo, float) or isinstance(hi, float):
            p = {"left": lo, "right": hi, "mid": (lo + hi) / 2}[stab_at]
        else:
            p = {"left": lo, "right": hi, "mid": lo + (hi - lo) // 2}[stab_at]
        # from the range part one row an interval; from the stab part only intervals with no end inside
        inside = store.scan(self.boundary, lo, hi).where((F.col("side") == "R") | (F.col("other") < lo))
        over = store.multi_get(self.postings, "node_key", self.path_keys(p)).where((F.col("lo") < lo) & (F.col("hi") > hi))
        return _hits(inside).union(over.select(*HITS).distinct())

    def _isect_scan(self, lo, hi) -> DataFrame:
        return _hits(self.boundary.where("side = 'R'")).where(relations.intersects(F.col("lo"), F.col("hi"), lo, hi))

    # -- updates

    def changes(self) -> DataFrame | None:
        parts = [j for j in (self.journal, self.pending) if j is not None]
        return reduce(DataFrame.unionByName, parts) if parts else None

    def current(self) -> DataFrame:
        """The intervals as of now: base rows and changes, the last operation on a triple wins."""
        base = _hits(self.boundary.where("side = 'R'"))
        changes = self.changes()
        if changes is None:
            return base
        # operations carry numbers from 1; base rows count as operation 0
        ops = base.select(F.lit(0).cast("bigint").alias("seq"), F.lit("+").alias("op"), *HITS).unionByName(changes)
        return effective(ops).where("op = '+'").select(*HITS)

    def _fresh(self, found: DataFrame, journal_part: DataFrame) -> DataFrame:
        """Hits of a tier as of the last build, less deleted ones, with the inserted ones that the journal part holds."""
        deleted = effective(self.changes()).where("op = '-'").select(*HITS)
        return found.join(deleted, HITS, "left_anti").unionByName(journal_part).distinct()

    def _inserted(self, condition) -> DataFrame:
        return effective(self.changes()).where("op = '+'").where(condition).select(*HITS)

    def _stab_fresh(self, a) -> DataFrame:
        return self._fresh(self._stab_tree(a), self._inserted(relations.alive(F.col("lo"), F.col("hi"), a)))

    def _isect_fresh(self, lo, hi) -> DataFrame:
        """Range part over the boundary tier with its changes; stab part, always at the left end, over tree and journal."""
        inside = relations.intersects(F.col("lo"), F.col("hi"), lo, hi) & (F.col("lo").between(lo, hi) | F.col("hi").between(lo, hi))
        ranged = self._fresh(_hits(store.scan(self.boundary, lo, hi)).distinct(), self._inserted(inside))
        return ranged.unionByName(self._stab_fresh(lo)).distinct()

    def _isect_boundary_fresh(self, lo, hi) -> DataFrame:
        return self._fresh(self._isect_boundary(self.boundary, lo, hi), self._inserted(relations.intersects(F.col("lo"), F.col("hi"), lo, hi)))

    def _scan_fresh(self, lo, hi) -> DataFrame:
        return self.current().where(relations.intersects(F.col("lo"), F.col("hi"), lo, hi))

    # -- routing

    def estimate(self, lo, hi) -> float:
        """Estimated share of intervals that meet [lo, hi], from equi-depth histograms of both ends."""
        def below(values: list, v, inclusive: bool) -> float:
            return sum((x <= v) if inclusive else (x < v) for x in values) / max(1, len(values))

        return max(0.0, below(self.histogram.get("lo", []), hi, True) - below(self.histogram.get("hi", []), lo, False))

    def route(self, lo, hi, cut: float = 0.6) -> str:
        """The plan that 'auto' takes."""
        if self.changes() is not None:
            return "fresh"
        if self.low is None:  # nothing is there to be found
            return "scan"
        if lo == hi:
            return "tree"
        if (lo <= self.low and hi >= self.high) or self.estimate(lo, hi) > cut:
            return "scan"
        return "split"

    def explain_route(self, lo, hi) -> dict:
        """The plan that 'auto' takes, and what it is chosen by."""
        return {"plan": self.route(lo, hi), "estimated_share": self.estimate(lo, hi), "low": self.low, "high": self.high, "changed": self.changes() is not None}

    # -- queries

    #: What answers for a plan of one or both tiers once there are changes.
    FRESH = {"scan": "scan_fresh", "boundary": "boundary_fresh", "tree": "fresh", "tree_descent": "fresh", "split": "fresh"}

    def stab(self, a, via: str = "auto") -> DataFrame:
        """Intervals alive at a.  With changes every plan answers as of now; ``with_changes(None)`` is the index as of its build."""
        if via == "auto":
            via = "scan" if self.low is None else "tree"
        if self.changes() is not None:
            via = self.FRESH.get(via, via)
        plans = {"scan": lambda: self._isect_scan(a, a), "boundary": lambda: self._stab_boundary(self.boundary, a), "tree": lambda: self._stab_tree(a), "split": lambda: self._stab_tree(a), "tree_descent": lambda: self._descend(a, a), "fresh": lambda: self._stab_fresh(a), "boundary_fresh": lambda: self._isect_boundary_fresh(a, a), "scan_fresh": lambda: self._scan_fresh(a, a)}
        return plans[via]()

    def intersect(self, a, b, via: str = "auto", stab_at="left") -> DataFrame:
        """Intervals that meet [a, b]; changes count as in ``stab``."""
        if a > b:
            raise ValueError("a query must not end before it begins")
        if via == "auto":
            via = self.route(a, b)
        if self.changes() is not None:
            via = self.FRESH.get(via, via)
        plans = {
            "scan": lambda: self._isect_scan(a, b),
            "boundary": lambda: self._isect_boundary(self.boundary, a, b),
            "tree": lambda: self._isect_tree(a, b),
            "tree_descent": lambda: self._descend(a, b),
            "split": lambda: self._isect_split(a, b, stab_at),
            "fresh": lambda: self._isect_fresh(a, b),
            "boundary_fresh": lambda: self._isect_boundary_fresh(a, b),
            "scan_fresh": lambda: self._scan_fresh(a, b),
        }
        return plans[via]()

    def contained(self, a, b) -> DataFrame:
        found = _hits(store.scan(self.boundary, a, b, side="R").where(F.col("other") <= b))
        return found if self.changes() is None else self._fresh(found, self._inserted(relations.contained(F.col("lo"), F.col("hi"), a, b)))

    def covering(self, a, b) -> DataFrame:
        return self.stab(a).where(F.col("hi") >= b)

    def exists(self, a, b) -> bool:
        return not self.intersect(a, b, via="split").limit(1).isEmpty()

    def count(self, a, b, via: str = "auto") -> int:
        return self.intersect(a, b, via).count()

    def batch_stab(self, queries: DataFrame, via: str = "tree") -> DataFrame:
        from . import batch

        return batch.stab(self, queries, via)

    def batch_intersect(self, queries: DataFrame, via: str = "split") -> DataFrame:
        from . import batch

        return batch.intersect(self, queries, via)

    def stats(self) -> dict:
        """Sizes of the index: endpoints, slots, tree height, rows of each tier."""
        rows = {name: df.count() for name, df in (("boundary", self.boundary), ("postings", self.postings))}
        return {"endpoints": self.n_endpoints, "slots": self.n_slots, "height": self.height, **rows, "changes": 0 if self.changes() is None else self.changes().count()}

    def costs(self, a, b) -> dict:
        """Rows that each plan would read for [a, b]: nodes of the tree plan, keys of a stab, boundary rows of range and prefix part."""
        ranges = self.visited_ranges(a, b)
        part = self.boundary.agg(F.count_if(F.col("key").between(a, b)), F.count_if((F.col("key") <= a) & (F.col("side") == "R"))).first()
        return {"tree_nodes": sum(y - x + 1 for x, y in ranges if x > 0), "stab_keys": len(self.path_keys(a)), "range_rows": part[0], "prefix_rows": part[1]}

    def with_changes(self, journal: DataFrame | None, pending: DataFrame | None = None) -> Index:
        return replace(self, journal=journal, pending=pending)


def build(iv: DataFrame, path: str | None = None, kind: str = "heap", m: int | None = None, extra: list | None = None, granule: int | None = None, on_bad: str = "raise", timings: dict | None = None) -> Index:
    """Builds both tiers below ``path`` (by default a fresh folder of the shared one), every tier written before the next reads it.

    Postings, some twenty to an interval where there are millions, are shuffled and written by bands of heights, so that one band's shuffle is on
    the disks at a time.

    ``m``: slices of the endpoints, by default from their number.  ``granule``: build the tree over a grid that coarse, with exact answers by comparing
    the hits' own ends.  ``on_bad``: see ``checked``.  ``timings`` gets the seconds of each part.
    """
    spark = iv.sparkSession
    path = (path or store.fresh_path(spark, "index")).rstrip("/")
    files = store.Files(spark, path)
    clock = [time.perf_counter()]

    def lap(name: str) -> None:
        if n_rows > tree.SLICE:  # smaller ones leave little behind
            store.release(spark)
        clock.append(time.perf_counter())
        if timings is not None:
            timings[name] = round(timings.get(name, 0) + clock[-1] - clock[-2], 3)

    # an interval is its whole triple: repeated rows are one, so the shuffle-free plans need no distinct
    rows = store.write(checked(iv, on_bad).distinct(), f"{path}/_rows")
    n_rows = rows.count()
    slices = m or tree.slices(2 * n_rows)
    ends = lambda lo, hi: rows.select(F.explode(F.array(lo, hi)).alias("key")).distinct()
    lap("rows")
    key_cuts = tree.splitters(rows.select(F.explode(F.array("lo", "hi")).alias("key")), slices)
    keys = ends(F.col("lo"), F.col("hi"))
    if extra:
        keys = keys.union(spark.createDataFrame([(x,) for x in extra], keys.schema)).distinct()
    key_ranks = store.write_sorted(tree.rank(keys, key_cuts), f"{path}/ranks", ["key"])
    lap("ranks")
    ranked = store.write(tree.ranked(rows, key_ranks), f"{path}/_ranked")
    lap("boundary")
    store.write_sorted(tree.ranked_boundary(ranked), f"{path}/boundary", ["key", "other"], partition_by="side")
    lap("boundary")
    steps = [i / 200 for i in range(1, 200)]
    hist = rows.agg(F.percentile_approx("lo", steps, 10000), F.percentile_approx("hi", steps, 10000)).first()
    lap("histogram")
    ranks, cuts = key_ranks, key_cuts
    if granule:
        down, up = F.floor(F.col("lo") / granule) * granule, F.ceil(F.col("hi") / granule) * granule
        cuts = tree.splitters(rows.select(F.explode(F.array(down, up)).alias("key")), slices)
        ranks = store.write_sorted(tree.rank(ends(down, up), cuts), f"{path}/grid_ranks", ["key"])
        rounded = rows.withColumns({"_lo": down, "_hi": up})
        placed = rounded.join(ranks.toDF("_lo", "p"), "_lo").join(ranks.toDF("_hi", "q"), "_hi").select("item_id", "lo", "hi", "p", "q")
        ranked = store.write(placed, f"{path}/_placed")
        files.delete("_ranked")
    files.delete("_rows")
    n = ranks.count()
    low, high = key_ranks.agg(F.min("key"), F.max("key")).first()
    if kind == "heap":
        h, mode = layout.height(max(0, n - 1)), "overwrite"
        for lowest, highest in tree.bands(ranked, n_rows, h):
            store.write_sorted(tree.postings(ranked, h, lowest, highest), f"{path}/postings", ["node_key", "item_id"], mode=mode)
            mode = "append"
            lap("tree")
    else:
        posts = tree.balanced_postings(ranked, max(0, n - 1))
        store.write_sorted(tree.spans(tree.balanced_nodes(spark, max(0, n - 1), slices), ranks), f"{path}/nodes", ["node_key"])
        store.write_sorted(posts, f"{path}/postings", ["node_key", "item_id"])
        lap("tree")
    options = {"kind": kind, "m": m, "extra": extra, "granule": granule}
    files.put_json("manifest.json", {"n_endpoints": n, "cuts": cuts, "key_cuts": key_cuts, "low": low, "high": high, "histogram": {"lo": hist[0] or [], "hi": hist[1] or []}, "root": 1, "heads": kind == "heap", "options": options, "types": [f.dataType.simpleString() for f in rows.select("item_id", "lo").schema]})
    for name in ("_ranked", "_placed"):
        files.delete(name)
    return open_index(spark, path)


def open_index(spark: SparkSession, path: str) -> Index:
    """An index that ``build`` has written."""
    path = path.rstrip("/")
    m = store.Files(spark, path).get_json("manifest.json")
    item, key = m["types"]
    schemas = {
        "ranks": f"key {key}, rank bigint",
        "grid_ranks": "key bigint, rank bigint",
        "boundary": f"side string, key {key}, item_id {item}, other {key}, rank bigint",
        "postings": f"node_key bigint, item_id {item}, lo {key}, hi {key}" + (", head boolean" if m.get("heads") else ""),
        "nodes": f"node_key bigint, depth bigint, p bigint, q bigint, s_lo {'bigint' if m['options']['granule'] else key}, s_hi {'bigint' if m['options']['granule'] else key}",
    }
    read = lambda name: spark.read.schema(schemas[name]).parquet(f"{path}/{name}")
    options = m["options"]
    key_ranks, ranked, postings = read("ranks"), read("boundary"), read("postings")
    return Index(
        spark,
        ranked.select("side", "key", "item_id", "other"),
        read("grid_ranks") if options["granule"] else key_ranks,
        postings.select("node_key", *HITS),
        m["n_endpoints"],
        m["cuts"],
        m["low"],
        m["high"],
        m["histogram"],
        options["kind"],
        read("nodes") if options["kind"] != "heap" else None,
        refine=bool(options["granule"]),
        options=options,
        ranked_boundary=ranked,
        key_ranks=key_ranks,
        key_cuts=m["key_cuts"],
        marked=postings if m.get("heads") else None,
    )
