"""Batches put each hit out once without a distinct over all of them."""

import random
import time
from pathlib import Path

import pytest

from spanindex.operators import batch, layout, store, tree
from spanindex.operators import index as ix
from spanindex.plans import catalog

SMALL = "/root/testdata/sf0.001"
SCHEMA = "item_id bigint, lo bigint, hi bigint"


def plan(df):
    return df._jdf.queryExecution().executedPlan().toString()


def of_hits(df):
    """Aggregates over single hits in a plan."""
    return [line for line in plan(df).splitlines() if "Aggregate" in line and "item_id" in line]


def drawn(seed, n=300, most=90):
    """Points, short and long intervals with many ends in common."""
    r = random.Random(seed)
    lows = [r.randrange(most) for _ in range(n)]
    return sorted({(i % (n - 9), lo, lo + r.choice((0, 0, 1, 2, 5, r.randrange(most)))) for i, lo in enumerate(lows)})


@pytest.fixture(scope="module", params=[None, 7])
def drawn_index(request, spark):
    return ix.build(spark.createDataFrame(drawn("tree"), SCHEMA), m=4, granule=request.param)


def asked():
    r = random.Random("asked")
    ends = [(a, a + r.choice((0, 1, 3, 20, 200))) for a in (r.randrange(-5, 190) for _ in range(120))]
    return [(n, a, b) for n, (a, b) in enumerate([*ends, (-9, -2), (0, 0), (-9, 999), (500, 501)])]


def test_tree_gives_each_hit_once(spark, drawn_index):
    queries = asked()
    got = batch.intersect(drawn_index, spark.createDataFrame(queries + queries[:40], "qid bigint, a bigint, b bigint"), "tree")
    assert not of_hits(got)
    assert sorted(map(tuple, got.collect())) == sorted((n, *r) for n, a, b in queries for r in drawn("tree") if r[1] <= b and r[2] >= a)


def test_tree_with_shuffled_paths_and_folders_of_before(spark, drawn_index, monkeypatch):
    queries = spark.createDataFrame(asked(), "qid bigint, a bigint, b bigint")
    want = sorted(map(tuple, batch.intersect(drawn_index, queries, "tree").collect()))
    monkeypatch.setattr(batch, "PATH_QUERIES", 5)
    assert sorted(map(tuple, batch.intersect(drawn_index, queries, "tree").collect())) == want
    monkeypatch.setattr(drawn_index, "marked", None)
    assert sorted(map(tuple, batch.intersect(drawn_index, queries, "tree").collect())) == want


@pytest.mark.parametrize("query", ["batch_isect_skew25_tree", "batch_isect_skew75_tree", "batch_isect_wide_tree"])
def test_counts_without_stored_hits(spark, query):
    assert not of_hits(catalog.queries()[query](spark, SMALL))


def pairs_of(rows):
    return sorted((x[0], y[0]) for x in rows for y in rows if x[0] < y[0] and x[1] <= y[2] and y[1] <= x[2])


@pytest.mark.parametrize("options", [{}, {"granule": 7}, {"kind": "balanced"}])
@pytest.mark.parametrize("task_pairs", [1 << 23, 1 << 8])
def test_pairs_are_found_once(spark, monkeypatch, options, task_pairs):
    """Ids that recur, points, ends in common; no distinct over pairs, and begins dealt out to tasks."""
    monkeypatch.setattr(batch, "TASK_PAIRS", task_pairs)
    rows = drawn("pairs", 200)
    iv = spark.createDataFrame(rows, SCHEMA)
    got = batch.overlap_pairs(ix.build(iv, m=4, **options), spark.createDataFrame(rows + rows[:20], SCHEMA))
    assert len({r[0] for r in rows}) < len(rows) and not of_pairs(got)
    assert sorted(map(tuple, got.collect())) == pairs_of(rows)


def of_pairs(df):
    return [line for line in plan(df).splitlines() if "Aggregate" in line and "qid" in line]


def test_pairs_of_a_changed_index(spark):
    rows = drawn("changed", 60)
    iv = spark.createDataFrame(rows, SCHEMA)
    index = ix.build(iv.where("item_id % 3 != 0")).with_changes(iv.where("item_id % 3 = 0").selectExpr("1L AS seq", "'+' AS op", "*"))
    assert sorted(map(tuple, batch.overlap_pairs(index, iv).collect())) == pairs_of(rows)


def test_pairs_of_nothing(spark):
    none = spark.createDataFrame([], SCHEMA)
    assert batch.overlap_pairs(ix.build(none), none).count() == 0


def cover(p, q, h):
    """Node keys of the canonical cover, from the root down."""
    if p == q:
        return [-(p + 1)]

    def below(key, a, b):
        if p <= a and b <= q:
            return [key]
        mid = (a + b) // 2
        return [] if q <= a or b <= p else below(2 * key, a, mid) + below(2 * key + 1, mid, b)

    return below(1, 0, 1 << h)


def written(monkeypatch):
    """Rows and node keys of each write to postings."""
    found, plain = [], store.write_sorted

    def spied(df, path, *args, **options):
        if path.endswith("/postings"):
            found.append([r["node_key"] for r in df.collect()])
        return plain(df, path, *args, **options)

    monkeypatch.setattr(store, "write_sorted", spied)
    return found


@pytest.mark.parametrize("granule", [None, 7])
def test_postings_are_shuffled_by_bands(spark, monkeypatch, granule):
    """Disk of batch_isect_skew75_tree and batch_isect_wide_tree: no more than a band of postings is shuffled at once, and all are there."""
    monkeypatch.setattr(tree, "BAND", 300)
    found, rows = written(monkeypatch), drawn("bands")
    index = ix.build(spark.createDataFrame(rows, SCHEMA), m=4, granule=granule)
    rank = {r["key"]: r["rank"] for r in index.ranks.collect()}
    down, up = (lambda x: x // (granule or 1) * (granule or 1)), (lambda x: -(-x // (granule or 1)) * (granule or 1))
    want = [(k, *r) for r in rows for k in cover(rank[down(r[1])], rank[up(r[2])], index.height)]
    assert sorted(map(tuple, index.postings.collect())) == sorted(want)
    assert len(found) > 1
    for keys in found:
        assert len(keys) <= 300 or len({k.bit_length() for k in keys if k > 0}) == 1
    positive = [[k for k in keys if k > 0] for keys in found]
    assert all(max(a) < min(b) for a, b in zip(positive[:-1], positive[1:], strict=True) if a and b)
    heads = index.marked.where("head").select("item_id", "lo", "hi").collect()
    assert sorted(map(tuple, heads)) == rows


def test_bands_of_heights(spark, monkeypatch):
    ranked = spark.createDataFrame([(i, 0, 0, 0, i % 64) for i in range(500)], "item_id bigint, lo bigint, hi bigint, p bigint, q bigint")
    h = layout.height(64)
    assert tree.bands(ranked, 500, h) == [(0, h)]
    whole = tree.postings(ranked, h).count()
    monkeypatch.setattr(tree, "BAND", 200)
    found = tree.bands(ranked, 500, h)
    assert len(found) > 1 and [j for a, b in found for j in range(b, a - 1, -1)] == list(range(h, -1, -1))
    sizes = [tree.postings(ranked, h, *band).count() for band in found]
    assert sum(sizes) == whole and all(n <= 200 or a == b for n, (a, b) in zip(sizes, found, strict=True))


def test_shuffles_of_a_build_are_deleted(spark, monkeypatch):
    """All but those of the last job, which may still be referred to when the build ends."""
    monkeypatch.setattr(tree, "SLICE", 100)
    folders = [Path(p) for p in spark._jvm.org.apache.spark.SparkEnv.get().blockManager().diskBlockManager().localDirsString()]
    shuffles = lambda: {p.name.split("_")[1] for f in folders for p in f.rglob("shuffle_*.data")}
    before = shuffles()
    index = ix.build(spark.createDataFrame(drawn("left"), SCHEMA))
    until = time.time() + 20
    while len(shuffles() - before) > 2 and time.time() < until:
        time.sleep(0.2)
    assert len(shuffles() - before) <= 2, shuffles() - before
    assert index.postings.count()


def test_tiers_are_small_files(spark, tmp_path):
    """Disk of batch_isect_wide_tree: postings take less than half their bytes as they are."""
    r = random.Random("small")
    rows = [(i, lo, lo + r.randrange(1, 10**10)) for i, lo in enumerate(sorted(r.randrange(10**12) for _ in range(5000)))]
    index = ix.build(spark.createDataFrame(rows, SCHEMA), str(tmp_path / "ix"))
    size = sum(p.stat().st_size for p in (tmp_path / "ix/postings").glob("*.parquet"))
    assert size < index.postings.count() * 32 * 0.35
    assert all(p.name.endswith(".zstd.parquet") for p in (tmp_path / "ix").rglob("*.parquet"))
