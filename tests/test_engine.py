"""Worked example, layouts, plans, random intervals, maintenance."""

import random
from functools import reduce

import pytest
from pyspark.sql import functions as F

from spanindex.functions import sqlapi
from spanindex.operators import batch, layout, maintenance, store, tree
from spanindex.operators import index as ix
from spanindex.plans import workload
from spanindex.sources import derive, fixtures
from spanindex.streaming import versions


def ids(df):
    return sorted(r["item_id"] for r in df.collect())


def brute(rows, a, b):
    return sorted({r for r in rows if r[1] <= b and r[2] >= a})


@pytest.fixture(scope="module")
def example(spark):
    return ix.build(fixtures.example(spark), kind="balanced", m=2, extra=fixtures.EXAMPLE_EXTRA)


def test_worked_example(example):
    assert ids(example.stab(17)) == ["w", "x", "y"]
    assert ids(example.stab(9)) == ["w"]
    assert ids(example.stab(20)) == ["w", "x", "y", "z"]
    held = {(r["node_key"], r["item_id"]) for r in example.postings.collect()}
    spans = {r["node_key"]: (r["s_lo"], r["s_hi"]) for r in example.nodes.collect()}
    assert sorted((i, spans[k]) for k, i in held) == sorted([("w", (5, 20)), ("w", (20, 22)), ("x", (10, 15)), ("x", (15, 20)), ("y", (15, 20)), ("y", (20, 25)), ("z", (18, 20)), ("z", (20, 22))])
    assert len(spans) == 13


def test_worked_example_update(spark, example):
    ops = spark.createDataFrame([(1, "+", "x", 9, 18), (2, "-", "x", 10, 20)], "seq bigint, op string, item_id string, lo bigint, hi bigint")
    now = example.with_changes(ops)
    assert ids(now.stab(9)) == ["w", "x"]
    assert ids(now.stab(19)) == ["w", "y", "z"]
    assert ids(now.intersect(9, 9 + 5)) == ["w", "x"]
    frozen = example.with_changes(ops.where("seq = 1"), ops.where("seq = 2"))
    assert ids(frozen.stab(19)) == ["w", "y", "z"]


def test_slices():
    assert layout.partition_sizes(7, 2) == [4, 3]
    assert layout.floor_bounds(3, 2) == [1, 2]
    for n in range(0, 60):
        for m in (1, 2, 4, 8, 16):
            sizes = layout.partition_sizes(n, m)
            assert sum(sizes) == n and max(sizes) - min(sizes) <= 1
    with pytest.raises(ValueError):
        layout.partition_sizes(5, 3)


@pytest.mark.parametrize("m", [1, 2, 4, 8])
def test_slices_do_not_change_the_tree(spark, m):
    one = {tuple(r) for r in tree.balanced_nodes(spark, 37, 1).collect()}
    assert {tuple(r) for r in tree.balanced_nodes(spark, 37, m).collect()} == one and len(one) == 73


QUERIES = [(-5, -1), (-5, 0), (0, 0), (3, 3), (12, 13), (7, 12), (24, 24), (24, 30), (40, 50), (-5, 60)]


def random_rows(seed):
    rng = random.Random(seed)
    rows = [(i, lo, lo + rng.choice([0, 0, 1, 3, 10])) for i in range(60) for lo in [rng.randrange(25)]]
    return [*rows, rows[0]]  # a repeated row


@pytest.mark.parametrize("kind, granule", [("heap", None), ("balanced", None), ("heap", 7), ("balanced", 4)])
def test_random_intervals(spark, kind, granule):
    rows = random_rows(f"{kind}{granule}")
    index = ix.build(spark.createDataFrame(rows, "item_id bigint, lo bigint, hi bigint"), kind=kind, m=4, granule=granule)
    plans = ("scan", "boundary", "tree", "split", "tree_descent", "auto")
    # all answers in one job: a row is (query, plan, item, lo, hi)
    parts = [index.intersect(a, b, via=via).select(F.lit(n).alias("n"), F.lit(via).alias("via"), "*") for n, (a, b) in enumerate(QUERIES) for via in plans]
    parts += [index.intersect(a, b, via="split", stab_at=at).select(F.lit(n), F.lit(at), "*") for n, (a, b) in enumerate(QUERIES) for at in ("mid", "right")]
    parts += [index.stab(a, via).select(F.lit(n), F.lit(f"stab {via}"), "*") for n, (a, b) in enumerate(QUERIES) if a == b for via in ("scan", "boundary", "tree", "tree_descent")]
    found = {}
    for r in reduce(lambda x, y: x.union(y), parts).collect():
        found.setdefault((r[0], r[1]), []).append(tuple(r)[2:])
    for n, (a, b) in enumerate(QUERIES):
        for via in (*plans, "mid", "right", *(f"stab {v}" for v in ("scan", "boundary", "tree", "tree_descent") if a == b)):
            assert sorted(found.get((n, via), [])) == brute(rows, a, b), (via, a, b)
    with pytest.raises(ValueError):
        index.intersect(2, 1)


@pytest.mark.parametrize("granule", [None, 7])
def test_random_batches(spark, granule):
    rows = random_rows(f"batch{granule}")
    index = ix.build(spark.createDataFrame(rows, "item_id bigint, lo bigint, hi bigint"), m=4, granule=granule)
    queries = spark.createDataFrame([(n, a, b) for n, (a, b) in enumerate(QUERIES)], "qid bigint, a bigint, b bigint")
    want = sorted((n, *r) for n, (a, b) in enumerate(QUERIES) for r in brute(rows, a, b))
    for via in ("boundary", "tree", "split"):
        assert sorted(map(tuple, batch.intersect(index, queries, via).collect())) == want, via
    at = sorted((n, *r) for n, (a, _) in enumerate(QUERIES) for r in brute(rows, a, a))
    for via in ("boundary", "tree"):
        assert sorted(map(tuple, batch.stab(index, queries.select("qid", "a"), via).collect())) == at, via


def test_empty_index(spark):
    index = ix.build(spark.createDataFrame([], "item_id bigint, lo bigint, hi bigint"))
    for via in ("scan", "boundary", "tree", "split", "auto"):
        assert index.intersect(1, 5, via=via).count() == 0 and index.stab(3, "auto").count() == 0
    assert index.contained(1, 5).count() == 0 and not index.exists(1, 5) and index.route(1, 5) == "scan"
    assert batch.intersect(index, spark.createDataFrame([(1, 2, 3)], "qid bigint, a bigint, b bigint")).count() == 0
    m = maintenance.Maintained.create(spark.createDataFrame([], "item_id bigint, lo bigint, hi bigint"))
    m.insert(spark.createDataFrame([(1, 2, 5)], "item_id bigint, lo bigint, hi bigint"), 1, "first")
    assert ids(m.index().stab(3)) == [1]
    m.rebuild()
    assert ids(m.index().stab(3)) == [1]


def test_build_checks_its_rows(spark):
    bad = [(1, 3, 1), (2, 2, None), (3, None, 4), (None, 1, 2), (4, 1, 9)]
    df = spark.createDataFrame(bad, "item_id bigint, lo bigint, hi bigint")
    with pytest.raises(Exception, match="ends before it begins"):
        ix.build(df)
    assert ids(ix.build(df, on_bad="drop").stab(2)) == [4]


def test_single_point_domain(spark):
    index = ix.build(spark.createDataFrame([(1, 5, 5)], "item_id bigint, lo bigint, hi bigint"))
    assert ids(index.stab(5)) == [1] and ids(index.stab(4)) == [] and ids(index.intersect(0, 9, via="tree")) == [1]


def test_validate(spark):
    bad = spark.createDataFrame([(1, 3, 1), (2, 2, None), (3, None, 4), (4, 1, 9)], "item_id bigint, lo bigint, hi bigint")
    assert sorted(tuple(r) for r in derive.validate(bad, "swap").collect()) == [(1, 1, 3), (2, 2, 9), (4, 1, 9)]
    assert sorted(tuple(r) for r in derive.validate(bad, "drop").collect()) == [(2, 2, 9), (4, 1, 9)]
    with pytest.raises(Exception, match="ends before"):
        derive.validate(bad).collect()


def test_rebuild_equals_fresh_build(spark):
    iv = fixtures.event_versions(spark, "/root/testdata/sf0.001")
    base, ops = workload.operations(iv, 50)
    m = maintenance.Maintained.create(base)
    assert m.apply(ops, "all") and not m.apply(ops, "all")
    want = sorted(tuple(r) for r in m.index().current().collect())
    m.rebuild()
    assert m.state["generation"] == 1 and m.state["state"] == "live"
    assert [n for n in m.files.names(".") if not n.startswith("state-")] == ["generation-1", "ledger"]
    assert sorted(tuple(r) for r in m.index().current().collect()) == want
    fresh = ix.build(spark.createDataFrame(want, iv.schema))
    assert sorted(map(tuple, fresh.postings.collect())) == sorted(map(tuple, m.index().postings.collect()))


def small(spark, *rows):
    return spark.createDataFrame(list(rows), "item_id bigint, lo bigint, hi bigint")


def test_batches_count_once_for_ever(spark):
    m = maintenance.Maintained.create(small(spark, (1, 0, 9)), granule=4, m=2)
    assert m.insert(small(spark, (2, 3, 5)), 1, "b1") and m.delete(small(spark, (2, 3, 5)), 2, "b2")
    m.rebuild()
    assert m.index().refine and m.index().options["granule"] == 4 and m.index().options["m"] == 2
    assert not m.insert(small(spark, (2, 3, 5)), 1, "b1") and ids(m.index().stab(4)) == [1]
    m.rebuild()
    assert not m.insert(small(spark, (2, 3, 5)), 1, "b1") and ids(m.index().stab(4)) == [1]


def test_every_answer_is_of_now(spark):
    rows = [(1, 0, 9), (2, 3, 5), (3, 4, 4)]
    m = maintenance.Maintained.create(small(spark, *rows))
    m.delete(small(spark, (2, 3, 5)), 1, "gone")
    m.insert(small(spark, (4, 2, 6), (5, 5, 5)), 2, "new")
    now = [(1, 0, 9), (3, 4, 4), (4, 2, 6), (5, 5, 5)]
    i = m.index()
    for via in ("scan", "boundary", "tree", "split", "tree_descent", "auto"):
        assert sorted(map(tuple, i.intersect(3, 5, via=via).collect())) == brute(now, 3, 5), via
        assert sorted(map(tuple, i.stab(4, via).collect())) == brute(now, 4, 4), via
    assert ids(i.contained(4, 6)) == [3, 5] and ids(i.covering(3, 6)) == [1, 4] and i.exists(6, 6) and i.count(3, 5) == 4
    both = ops = small(spark, (7, 1, 1)).withColumn("seq", F.lit(9).cast("bigint"))  # under one number an insert stands
    ops = both.withColumn("op", F.lit("+")).unionByName(both.withColumn("op", F.lit("-")))
    assert m.apply(ops, "tie") and ids(m.index().stab(1)) == [1, 7]
    assert ids(m.index().with_changes(None).stab(4)) == [1, 2, 3]


@pytest.mark.parametrize("step", ["freeze", "build_next", "swap", "purge"])
def test_a_stop_at_any_step_loses_nothing(spark, monkeypatch, step):
    m = maintenance.Maintained.create(small(spark, (1, 0, 9), (2, 3, 5)))
    m.delete(small(spark, (2, 3, 5)), 1, "gone")

    def stop(*_, **__):
        raise RuntimeError("stopped")

    with monkeypatch.context() as patch:
        patch.setattr(maintenance.Maintained, step, stop)
        with pytest.raises(RuntimeError):
            m.rebuild()
    m.insert(small(spark, (3, 4, 4)), 2, "late")
    assert ids(m.index().stab(4)) == [1, 3]
    m.rebuild()
    assert ids(m.index().stab(4)) == [1, 3] and not m.insert(small(spark, (3, 4, 4)), 2, "late") and not m.delete(small(spark), 1, "gone")
    m.rebuild()
    assert ids(m.index().stab(4)) == [1, 3]


def test_the_state_survives_a_stopped_write(spark, monkeypatch):
    m = maintenance.Maintained.create(small(spark, (1, 0, 9)))
    m.files._fs.create(m.files._path(f"{m.path}/_state.half"), True).close()
    assert m.state["generation"] == 0 and ids(m.index().stab(4)) == [1]
    m.freeze()
    assert m.state["state"] == "frozen" and m.files._versions("state.json") == [0, 1]


def test_stream_sink(spark):
    m = maintenance.Maintained.create(small(spark, (1, 0, 9)))
    write = versions.sink(m)
    rows = spark.createDataFrame([("-", 1, 0, 9), ("+", 1, 0, 4), ("+", 2, 4, 9), ("late", 3, 1, None)], "op string, item_id bigint, lo bigint, hi bigint")
    for _ in range(2):  # a micro-batch may be written again
        write(rows, 0)
    assert sorted(map(tuple, m.index().current().collect())) == [(1, 0, 4), (2, 4, 9)]
    write(spark.createDataFrame([("-", 1, 0, 4), ("+", 1, 0, 4)], "op string, item_id bigint, lo bigint, hi bigint").withColumn("item_id", F.col("item_id")), 1)
    assert ids(m.index().stab(2)) == [1]


def test_late_events_split_the_right_version(spark):
    """An event before all held ones but within the watermark; and one beyond it, which is counted and changes nothing."""
    hour = 3_600_000_000
    base = store.fresh_path(spark, "late")
    files = [[(1, 7, 100 * hour), (2, 7, 110 * hour)], [(3, 7, 90 * hour)], [(4, 7, 120 * hour)], [(5, 7, 1 * hour)], [(6, 7, 105 * hour)]]
    schema = "event_id bigint, user_id bigint, t bigint"
    out = {}
    for n, rows in enumerate(files):
        spark.createDataFrame(rows, schema).coalesce(1).write.mode("append").parquet(f"{base}/in")
        q = versions.versions(spark.readStream.schema(schema).parquet(f"{base}/in"), delay="48 hours").writeStream.option("checkpointLocation", f"{base}/check").trigger(availableNow=True).foreachBatch(lambda df, k: out.setdefault(k, [tuple(r) for r in df.collect()])).start()
        q.awaitTermination()
    live, late = set(), []
    for k in sorted(out):
        for op, *v in sorted(out[k]):  # '+' sorts before '-': deletes first
            late += [v[0]] if op == "late" else []
        live -= {tuple(v) for op, *v in out[k] if op == "-"}
        live |= {tuple(v) for op, *v in out[k] if op == "+"}
    times = sorted((t, i) for rows in files for i, _, t in rows if i != 5)
    assert late == [5] and live == {(i, t, u) for (t, i), (u, _) in zip(times, times[1:], strict=False)}


@pytest.mark.parametrize("fmt", ["csv", "json", "orc", "parquet"])
def test_sources(spark, tmp_path, fmt):
    path = str(tmp_path / fmt)
    spark.createDataFrame([(1, 2, 5), (2, 3, 3)], "id bigint, since bigint, until bigint").write.format(fmt).save(path)
    got = derive.read(spark, path, fmt, "id", "since", "until", schema="id bigint, since bigint, until bigint")
    assert sorted(map(tuple, got.collect())) == [(1, 2, 5), (2, 3, 3)]


def test_sql_functions(spark):
    sqlapi.register(spark)
    rows = spark.createDataFrame([(1, 0, 4), (1, 4, 6), (1, 5, 9), (2, 1, 1)], "k bigint, lo bigint, hi bigint")
    rows.createOrReplaceTempView("span_rows")
    assert [tuple(r) for r in spark.sql("SELECT k, max_alive(lo, hi) AS n FROM span_rows GROUP BY k ORDER BY k").collect()] == [(1, 2), (2, 1)]
    for p, q in ((0, 7), (2, 6), (3, 3)):
        want = {k for k in range(1, 16) for d in [k.bit_length() - 1] for a, b in [((k - (1 << d)) << (3 - d), ((k - (1 << d)) + 1) << (3 - d))] if p <= a and b <= q and (k == 1 or not (p <= ((k >> 1) - (1 << (d - 1))) << (4 - d) and (((k >> 1) - (1 << (d - 1))) + 1) << (4 - d) <= q))}
        assert {r[0] for r in spark.sql(f"SELECT node_key FROM interval_cover({p}, {q}, 3)").collect()} == want


def plan(df):
    return df._jdf.queryExecution().executedPlan().toString()


def scanned(df):
    """Rows that the plan's file scans put out; runs the query."""
    df.write.format("noop").mode("overwrite").save()
    total = 0
    stack = [df._jdf.queryExecution().executedPlan()]
    df.collect()
    while stack:
        node = stack.pop()
        node = node.executedPlan() if node.getClass().getSimpleName() == "AdaptiveSparkPlanExec" else node.plan() if node.getClass().getSimpleName().endswith("QueryStageExec") else node
        if "FileSourceScan" in node.getClass().getSimpleName():
            total += node.metrics().apply("numOutputRows").value()
        children = node.children()
        stack += [children.apply(i) for i in range(children.size())]
    return total


def test_plans(spark):
    index = ix.build(fixtures.event_versions(spark, "/root/testdata/sf0.001"))
    a, b = workload.SETS["narrow"].bounds(index)
    prefix = plan(store.scan(index.boundary, None, a, side="R", other_at_least=b))
    assert "PartitionFilters: [isnotnull(side" in prefix and f"LessThanOrEqual(key,{a})" in prefix and f"GreaterThanOrEqual(other,{b})" in prefix
    split = plan(index.intersect(a, b, via="split"))
    assert "CartesianProduct" not in split and "NestedLoop" not in split and f"LessThanOrEqual(key,{b})" in split and f"GreaterThanOrEqual(key,{a})" in split
    pushed = plan(index.stab(a, "tree")).split("PushedFilters: ")[1].split("]")[0]
    keys = index.path_keys(a)
    assert len(keys) > 10 and all(f"EqualTo(node_key,{k})" in pushed for k in keys) and "In(node_key" not in pushed
    assert [store.gathered([5, 1, 2, 9, 2], n) for n in (1, 2, 9)] == [[(1, 9)], [(1, 5), (9, 9)], [(1, 1), (2, 2), (5, 5), (9, 9)]]


def test_stabs_read_few_rows(spark):
    """Of a tier in many row groups a stab reads those with the path's keys, not the range from root to leaf."""
    rows = spark.range(60_000).select(F.col("id").alias("item_id"), (F.col("id") * 7).alias("lo"), (F.col("id") * 7 + F.xxhash64("id") % 50 + 51).alias("hi"))
    index = ix.build(rows)
    path = index.postings.inputFiles()[0].rsplit("/", 1)[0]
    fine = store.fresh_path(spark, "fine")
    spark.read.parquet(path).repartitionByRange(24, "node_key").sortWithinPartitions("node_key").write.option("parquet.block.size", 16 << 10).option("parquet.page.size", 4 << 10).parquet(fine)
    index.postings = spark.read.parquet(fine)
    n = index.postings.count()
    keys = index.path_keys(210_000)
    one = index.postings.where(store.any_of("node_key", [(k, k) for k in keys]))
    whole = index.postings.where(F.col("node_key").between(min(k for k in keys if k > 0), max(keys)))
    assert scanned(whole) > n // 3 and scanned(one) < n // 4 and index.stab(210_000).count() > 0


def test_slices_follow_the_endpoints():
    assert [tree.slices(n) for n in (0, 1000, 1 << 22, (1 << 22) + 1, 1 << 30)] == [16, 16, 16, 32, 4096]


def test_many_cuts_are_searched(spark):
    cuts = list(range(0, 1000, 7))
    rows = spark.range(-20, 1100).select("id", tree.bucket_of(F.col("id"), cuts).alias("b")).collect()
    assert all(r["b"] == sum(c <= r["id"] for c in cuts) for r in rows)


def test_costs_order_as_reported(spark):
    """Stabs: the tree reads few rows where the boundary prefix reads half; wide queries: the range part dominates."""
    from spanindex.plans import metrics

    index = ix.build(fixtures.event_versions(spark, "/root/testdata/sf0.001"))
    iv = fixtures.event_versions(spark, "/root/testdata/sf0.001")
    cost = {}
    for name, width in workload.WIDTHS.items():
        q = workload.trace(iv, width)
        gets = metrics.tree_visits(index, q).agg(F.avg("gets")).first()[0]
        rows = metrics.boundary_rows_read(index, q).agg(F.avg("range_rows"), F.avg("prefix_rows")).first()
        cost[name] = (gets, *rows)
    assert cost["instant"][0] < cost["instant"][2] / 10
    assert cost["narrow"][1] < cost["narrow"][2]
    assert cost["wide"][1] > cost["wide"][2] and cost["wide"][0] > cost["narrow"][0] > cost["instant"][0]
