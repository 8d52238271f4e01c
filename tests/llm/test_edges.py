"""Nulls in any column, empty and very long texts, ties, repeated rows, empty tables, clashing extra columns."""

import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from spanindex.llm import decontaminate, licenses, linededup, nearjoin, packing, pii, quality, repeats, tokencounts, topk
from spanindex.llm.store import Workspace

CLASH = ["hits", "votes", "payload", "home", "tile", "shard", "tokens", "region", "fold", "gram", "_keep2", "id", "a", "b", "kind", "count", "bucket", "batch_id", "score", "digest", "span", "line_no"]
SCHEMA = "doc_id bigint, text string, lang string, source string, n_chars bigint, " + ", ".join(f"{c} string" for c in CLASH)
WORDS = "the quick brown fox jumps over the lazy dog and runs into wood "
LONG = WORDS * 20_000


def frame(spark, rows):
    return spark.createDataFrame([(*r, *(["x"] * len(CLASH))) for r in rows], SCHEMA)


@pytest.fixture(scope="module")
def docs(spark):
    rows = [
        (None, "a text without an id, which says the same twice", "en", "s", 5),
        (1, None, "en", "s", None),
        (2, "", "en", "s", 0),
        (3, "   \n\n \t", None, None, None),
        (4, LONG, "en", "s", len(LONG)),
        (5, WORDS * 9, "en", "s", 9),
        (5, WORDS * 9, "en", "s", 9),
        (6, WORDS * 9, None, "s", 9),
        (7, "Ünïcödé tëxt — “quotes” 漢字 😀\nReleased under the MIT Licence.", "de", None, 3),
        (8, "one", "en", "s", 3),
        (9, "one", "en", "s", 3),
        (10, "write to me@mail.example.com\r\nor 10.20.30.40", "en", "s", 3),
    ]
    return frame(spark, rows)


@pytest.fixture(scope="module")
def nothing(spark):
    return frame(spark, [])


@pytest.fixture(scope="module")
def bench(spark):
    return spark.createDataFrame([(1, WORDS), (None, "no id here at all"), (2, None), (3, ""), (1, WORDS)], "item_id bigint, text string")


@pytest.fixture(scope="module")
def labels(spark):
    return spark.createDataFrame([(5, 1, 0), (5, 1, 0), (4, 1, None), (7, None, 0), (8, 1, 0), (8, 0, 0), (None, 1, 0)], "doc_id bigint, quality int, toxic int")


def test_line_dedup(docs, nothing):
    gone = {(r["doc_id"], r["line_no"], r["reason"], r["kept_doc"]) for r in linededup.repeats(docs).collect()}
    assert gone == {(6, 1, "exact", 5), (9, 1, "exact", 8)}
    kept = linededup.drop_lines(docs)
    assert kept.columns == docs.columns and kept.count() == docs.count() - 2
    assert linededup.repeats(nothing).count() == 0 and linededup.drop_lines(nothing).count() == 0


def test_repeats(docs, nothing):
    found = repeats.maximal_repeats(docs, 50).collect()
    assert {r["doc_id"] for r in found} == {4, 5, 6}
    assert repeats.maximal_repeats(nothing).count() == 0


def test_decontaminate(docs, nothing, bench):
    assert sorted(r["doc_id"] for r in decontaminate.report(docs, bench).collect()) == [4, 5, 5, 6]
    assert decontaminate.clean(docs, bench).count() == docs.count() - 4
    assert decontaminate.clean(docs, bench, mode="spans").columns == docs.columns
    assert decontaminate.report(nothing, bench).count() == 0 and decontaminate.clean(nothing, bench).count() == 0
    assert decontaminate.report(docs, bench.limit(0)).count() == 0 and decontaminate.clean(docs, bench.limit(0)).count() == docs.count()


def test_token_rollup(spark, docs, nothing):
    rollup = tokencounts.Rollup(spark, Workspace(spark, "edges").base)
    tokencounts.maintain(docs, rollup)
    # the null text isn't counted; of the texts of 5, 5 and 6 the copy 6 goes, of 8 and 9 the copy 9
    assert rollup.totals().groupBy("tokenizer").agg(F.sum("n_docs").alias("n")).select("n").distinct().collect()[0][0] == docs.count() - 3
    empty = tokencounts.Rollup(spark, Workspace(spark, "edges").base)
    tokencounts.maintain(nothing, empty)
    assert empty.totals().count() == 0


def test_near_join(docs, nothing):
    # the gram sets of 4, 5 and 6 are equal: a repeated text has the grams of one repetition
    assert sorted((r["doc_a"], r["doc_b"]) for r in nearjoin.join(docs).collect()) == [(4, 5), (4, 6), (8, 9)]
    assert sorted(r["doc_id"] or 0 for r in nearjoin.keep_one(docs).select("doc_id").collect()) == [0, 1, 2, 3, 4, 7, 8, 10]
    assert nearjoin.join(nothing).count() == 0 and nearjoin.keep_one(nothing).columns == nothing.columns


def test_quality(docs, nothing, labels):
    judged = quality.judge(docs, labels)
    assert judged.count() == docs.count() and judged.where("_keep AND (text IS NULL OR text = '')").count() == 0
    assert quality.keep(docs, labels).columns == docs.columns
    assert quality.keep(nothing, labels).count() == 0
    assert quality.keep(docs, labels.limit(0)).count() == docs.where("text != ''").count()


def test_private_data(docs, nothing):
    assert {(r["doc_id"], r["kind"]) for r in pii.find(docs).collect()} >= {(10, "email"), (10, "ip")}
    assert pii.find(nothing).count() == 0


def test_licenses(docs, nothing):
    assert [(r["doc_id"], r["unit"], r["line_no"], r["licence"]) for r in licenses.scan(docs).collect()] == [(7, "line", 2, "MIT")]
    assert licenses.scan(nothing).count() == 0


def test_licence_forms():
    assert licenses.canonical("Copyright (c) 2020 X\n  RELEASED under the “MIT” Licence!") != licenses.canonical("Released under the MIT License.")
    assert licenses.canonical("Copyright (c) 2020 X\n  RELEASED  under the MIT Licence!") == licenses.canonical("Released under the MIT License.")


def test_search(docs, nothing, bench):
    hits = topk.search(docs, bench, k=2).collect()
    assert [(r["query_id"], r["rank"]) for r in sorted(hits, key=lambda r: r["rank"])] == [(1, 1), (1, 2)]
    assert topk.search(nothing, bench).count() == 0 and topk.search(docs, bench.limit(0)).count() == 0


def test_packing(docs, nothing):
    rows = packing.pack(docs, buckets=3).collect()
    assert len(rows) == docs.count()
    assert {r["doc_id"] for r in rows if r["bucket"] == -1} == {1, 2, 3} and all((r["batch_id"] is None) == (r["bucket"] == -1) for r in rows)
    assert packing.pack(nothing).count() == 0


def test_pipeline_stages(spark, docs, nothing, labels, bench, tmp_path):
    labels.write.parquet(str(tmp_path / "labels.parquet"))
    bench.write.parquet(str(tmp_path / "benchmark.parquet"))
    for start in (docs, nothing):
        now = start
        for i, (_, stage) in enumerate(corpus_pipeline.STAGES):
            alone = stage(spark, start, str(tmp_path))  # each stage on its own takes any documents
            alone.count()
            now = stage(spark, now, str(tmp_path))
            if i < len(corpus_pipeline.STAGES) - 1:
                assert now.columns == start.columns == alone.columns
