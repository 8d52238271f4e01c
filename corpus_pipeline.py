"""From raw documents to token-budget batches: five stages, each one operator over all that the stage before it kept.

A stage is (name, function); the function takes (spark, docs, sf_dir) and returns a DataFrame that is written as Parquet and read
again as the docs of the next stage.  All stages but the last return the columns of documents.  Each stage's docstring says what it does with
nulls, empty and repeated rows; an empty table stays empty throughout.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from spanindex.llm import decontaminate, linededup, nearjoin, packing, quality
from spanindex.llm.store import Workspace, close_since, opened, ship, table

#: Bytes from which lines within two edits are repeats; shorter ones that are so close are mostly different words (figures in the README).
MIN_NEAR = 16
#: Jaccard of 3-grams, in per cent, from which documents are near copies: in the gap between those and unrelated texts (figures in the README).
NEAR_PERCENT = 50


def quality_filter(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose perplexity is within the trusted range of their language.

    Null and empty texts go; null ids are judged like any other; a null language is one of its own; repeated rows are judged alike.
    """
    ship(spark)
    return quality.keep(docs, table(spark, sf_dir, "labels"))


def line_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without repeated lines: every line that isn't blank is compared, from MIN_NEAR bytes on also for near repeats.

    Null ids, and null, empty or blank texts, stay as they are; of rows with one id each keeps the lines that first stand there; a document
    that loses its last line goes; n_chars is set anew where a text changes.
    """
    ship(spark)
    return linededup.drop_lines(docs, min_exact=1, min_near=MIN_NEAR)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document, the one with the least id, of each group of similar ones.

    Null ids, and null, empty or tokenless texts, are in no group and stay; repeated rows of a kept id all stay.
    """
    ship(spark)
    return nearjoin.keep_one(docs, percent=NEAR_PERCENT)


def decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without a verified benchmark n-gram: each row is judged by its own text, null ids and repeated rows included; null texts stay."""
    ship(spark)
    return decontaminate.clean(docs, table(spark, sf_dir, "benchmark"), mode="document")


def packed_batches(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Bucket, batch and slot of every document that is left; texts without tokens have bucket -1 and no batch; repeated rows count each."""
    ship(spark)
    return packing.pack(docs)


STAGES: list[tuple[str, Callable[[SparkSession, DataFrame, str], DataFrame]]] = [
    ("quality_filter", quality_filter),
    ("line_dedup", line_dedup),
    ("near_duplicates", near_duplicates),
    ("decontamination", decontamination),
    ("packing", packed_batches),
]

#: The language model and the dynamic program have no practical SQL; tests/llm compares run() with a brute-force version.
ORACLE_SQL: str | None = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The last stage's rows for the documents of sf_dir."""
    ws = Workspace(spark, "pipeline")
    docs = table(spark, sf_dir, "documents")
    last = None
    for name, stage in STAGES:
        mark = opened()
        docs = ws.save(stage(spark, docs, sf_dir), name)
        close_since(mark)  # the stage's own tables have been used
        if last:
            ws.drop(last)
        last = name
    return docs


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {"pipeline": run}


def oracle_sql() -> dict[str, str]:
    return {"pipeline": ORACLE_SQL} if ORACLE_SQL else {}
