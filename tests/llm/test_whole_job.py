"""What the review of round 1 found cut short: short lines, toxic labels, near copies, full lists, rows without their own id."""

import os

import corpus_pipeline
from spanindex.llm import decontaminate, linededup, quality
from spanindex.llm.store import Workspace, close_since, opened, table

from .test_operators import SMALL, brute_repeats


def test_pipeline_drops_short_repeated_lines(spark):
    docs = spark.createDataFrame([(1, "Wh the.\nA\nWh the.\n\nA\nThe anhely eran."), (2, "By.\nGe.\nThe, anhely eran.\n\n A ")], "doc_id bigint, text string")
    got = {r["doc_id"]: r["text"] for r in corpus_pipeline.line_dedup(spark, docs, SMALL).collect()}
    assert got == {1: "Wh the.\nA\n\nThe anhely eran.", 2: "By.\nGe.\n"}


def test_short_lines_are_brute_force(spark):
    docs = table(spark, SMALL, "documents").select("doc_id", "text")
    n = corpus_pipeline.MIN_NEAR
    got = {(r["doc_id"], r["line_no"]): r["reason"] for r in linededup.repeats(docs, min_exact=1, min_near=n).collect()}
    assert got == brute_repeats([tuple(r) for r in docs.where("text is not null").collect()], min_exact=1, min_near=n)


def test_toxic_documents_are_not_trusted(spark):
    rows = [(1, 1, 0), (2, 1, 1), (3, 1, None), (4, 1, 0), (4, 1, 1), (5, 0, 0), (6, None, 0), (None, 1, 0)]
    labels = spark.createDataFrame(rows, "doc_id bigint, quality int, toxic int")
    assert sorted(r[0] for r in quality.trusted_ids(labels).collect()) == [1, 3]


def test_pipeline_finds_edited_copies(spark):
    words = [f"w{i}" for i in range(60)]
    edited = [f"x{i}" if i % 12 == 5 else w for i, w in enumerate(words)]  # Jaccard of 3-grams 43 / 73
    docs = spark.createDataFrame([(1, " ".join(words)), (2, " ".join(edited)), (3, " ".join(words[:20] + [f"y{i}" for i in range(40)]))], "doc_id bigint, text string")
    assert sorted(r[0] for r in corpus_pipeline.near_duplicates(spark, docs, SMALL).select("doc_id").collect()) == [1, 3]


def test_large_benchmarks_judge_each_row(spark):
    passage = "one two three four five six seven eight"
    bench = spark.createDataFrame([(1, passage)], "item_id bigint, text string")
    rows = [(None, f"x {passage} y", 1), (None, "clean", 5), (1, f"É {passage.upper()} z", 2), (1, "clean too", 9), (2, passage, 3), (3, None, None)]
    docs = spark.createDataFrame(rows, "doc_id bigint, text string, n_chars int")
    for mode in ("document", "spans"):
        want, got = (sorted(map(repr, decontaminate.clean(docs, bench, mode=mode, max_broadcast_ids=limit).collect())) for limit in (4_000_000, 0))
        assert got == want and len(got) == (3 if mode == "document" else 5)


def test_workspaces_go_when_asked(spark):
    kept = Workspace(spark, "kept")
    kept.save(spark.range(3), "t")
    mark = opened()
    gone = Workspace(spark, "gone")
    gone.save(spark.range(3), "t")
    close_since(mark)
    there = lambda ws: os.path.exists(ws.base.removeprefix("file://"))
    assert there(kept) and not there(gone) and opened() == mark
    kept.close()
    assert not there(kept)
