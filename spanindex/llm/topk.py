"""Exact top-k search, a block of documents at a time.

Documents are scored by BM25 with integer impacts.  A forward index holds, for blocks of consecutive documents, each document's
impacts of the query terms, and the largest impact of every term in the block.  For every query a task orders its blocks by an upper bound - the
sum of the stored maxima over the query's terms - and scores blocks through the index until the next bound falls below the k-th best score;
blocks that no query asks for are not decoded.  A first
round that scores each task's most promising block of every query sets the thresholds at which the second round starts.

    idf = floor(1000 * ln(1 + (N - df + 0.5) / (df + 0.5)))
    impact = floor(idf * tf * 2.2 / (tf + 1.2 * (0.25 + 0.75 * length / average length)))
    score = sum over the query's distinct terms of impact * occurrences in the query

Defined results
  * ties: the lower doc_id first; scores of 0: not a hit, so a query may have fewer than k hits;
  * null, empty or tokenless documents: a length of 0 in the statistics, never a hit; null doc_id: left out entirely;
  * repeated rows: counted in the statistics, one hit with the best score;
  * queries that are null or tokenless, or without id: no rows; rows with one id: the text that sorts first;
  * empty tables: no rows; other columns are ignored.

Queries are broadcast in groups of at most ``group_terms`` distinct terms, one pass a group, so what is broadcast stays bounded.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .store import Workspace, table, tidy
from .textcore import Tokens, signed, steps

BLOCK_DOCS = 32
K1, B = 1.2, 0.75
COUNTS = "docs binary, lengths binary, cuts binary, terms binary, counts binary"
INDEX = {"docs": "i8", "cuts": "i4", "terms": "i4", "impacts": "i4", "top_terms": "i4", "top_impacts": "i4"}


def _query_terms(queries: DataFrame, id_column: str) -> list[tuple[int, dict[int, int]]]:
    rows = queries.where(f"{id_column} is not null and text is not null").groupBy(id_column).agg(F.min("text").alias("text")).orderBy(id_column)
    found = []
    for r in rows.toLocalIterator():
        h = signed(Tokens(pa.array([r["text"]], pa.large_string())).hashes)
        if len(h):
            terms, n = np.unique(h, return_counts=True)
            found.append((r[id_column], dict(zip(terms.tolist(), n.tolist(), strict=True))))
    return found


def _groups(queries: list, limit: int) -> Iterator[list]:
    group, terms = [], set()
    for q in queries:
        if group and len(terms | set(q[1])) > limit:
            yield group
            group, terms = [], set()
        group.append(q)
        terms |= set(q[1])
    if group:
        yield group


def counted_blocks(docs: DataFrame, vocabulary) -> DataFrame:
    """One row a block: doc ids, lengths, and each document's (term, count) entries between cuts."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        terms = vocabulary.value
        for batch in batches:
            for part in steps(batch, "text"):
                tk = Tokens(part["text"])
                h = signed(tk.hashes)
                spot = np.minimum(np.searchsorted(terms, h), len(terms) - 1)
                known = np.flatnonzero(terms[spot] == h)
                key = tk.rows()[known] * len(terms) + spot[known]
                key, count = np.unique(key, return_counts=True)
                row, term = key // len(terms), key % len(terms)
                ids = part["doc_id"].to_numpy(zero_copy_only=False).astype("i8")
                lengths = tk.counts.astype("i4")
                out = []
                for a in range(0, part.num_rows, BLOCK_DOCS):
                    b = min(a + BLOCK_DOCS, part.num_rows)
                    cuts = np.searchsorted(row, np.arange(a, b + 1))
                    s, e = cuts[0], cuts[-1]
                    out.append((ids[a:b].tobytes(), lengths[a:b].tobytes(), (cuts - s).astype("i4").tobytes(), term[s:e].astype("i4").tobytes(), count[s:e].astype("i4").tobytes()))
                yield pa.record_batch([pa.array(c, pa.binary()) for c in zip(*out, strict=True)], names=["docs", "lengths", "cuts", "terms", "counts"])

    return docs.mapInArrow(tidy(run), COUNTS)


def _statistics(index: DataFrame, n_terms: int) -> tuple[int, int, np.ndarray]:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        df, n, total = np.zeros(n_terms, dtype=np.int64), 0, 0
        for batch in batches:
            for terms, lengths in zip(batch["terms"], batch["lengths"], strict=True):
                df += np.bincount(np.frombuffer(terms.as_buffer(), "i4"), minlength=n_terms)
                x = np.frombuffer(lengths.as_buffer(), "i4")
                n, total = n + len(x), total + int(x.sum(dtype=np.int64))
        at = np.flatnonzero(df)
        yield pa.record_batch([pa.array(np.r_[at, -1, -2]), pa.array(np.r_[df[at], n, total])], names=["term", "n"])

    df = np.zeros(n_terms, dtype=np.int64)
    n = total = 0
    for r in index.mapInArrow(tidy(run), "term bigint, n bigint").groupBy("term").agg(F.sum("n").alias("n")).collect():
        if r["term"] == -1:
            n = r["n"]
        elif r["term"] == -2:
            total = r["n"]
        else:
            df[r["term"]] = r["n"]
    return n, total, df


def forward_index(blocks: DataFrame, idf: np.ndarray, average: float) -> DataFrame:
    """Counted blocks with impacts in the place of counts and lengths, and the largest impact of each term."""
    shared = blocks.sparkSession.sparkContext.broadcast(idf)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        idf = shared.value
        for batch in batches:
            out = []
            for row in zip(*batch.columns, strict=True):
                docs, lengths, cuts, terms, counts = (np.frombuffer(v.as_buffer(), t) for v, t in zip(row, ("i8", "i4", "i4", "i4", "i4"), strict=True))
                tf = counts.astype(np.float64)
                norm = K1 * ((1 - B) + B * np.repeat(lengths, np.diff(cuts)) / average)
                impact = np.floor(idf[terms] * tf * (K1 + 1) / (tf + norm)).astype("i4")
                order = np.argsort(terms, kind="stable")
                starts = np.flatnonzero(np.diff(terms[order], prepend=-1))
                top = np.maximum.reduceat(impact[order], starts).astype("i4") if len(starts) else impact[:0]
                out.append((docs.tobytes(), cuts.tobytes(), terms.tobytes(), impact.tobytes(), terms[order][starts].tobytes(), top.tobytes()))
            yield pa.record_batch([pa.array(c, pa.binary()) for c in zip(*out, strict=True)] if out else [pa.array([], pa.binary())] * len(INDEX), names=list(INDEX))

    return blocks.mapInArrow(tidy(run), ", ".join(f"{c} binary" for c in INDEX))


def sparse_weights(group: list, terms: np.ndarray) -> dict[str, np.ndarray]:
    """The queries' terms and occurrences, a slice of the arrays each, and the queries of each term, likewise."""
    at = [np.searchsorted(terms, np.array(list(t), dtype=np.int64)) for _, t in group]
    occurs = np.concatenate([np.array(list(t.values()), dtype=np.int64) for _, t in group])
    query = np.repeat(np.arange(len(group)), [len(x) for x in at])
    term = np.concatenate(at)
    by = np.argsort(term, kind="stable")
    return {"query_cuts": np.r_[0, np.cumsum([len(x) for x in at])], "query_terms": term, "query_occurs": occurs, "term_cuts": np.searchsorted(term[by], np.arange(len(terms) + 1)), "term_queries": query[by], "term_occurs": occurs[by]}


class _Task:
    """Scores blocks of one task; keeps the k best documents of every query.  ``scored`` of ``offered`` (block, query) pairs were scored."""

    def __init__(self, shared: dict, k: int) -> None:
        self.k, self.s = k, shared
        self.n_queries = len(shared["query_cuts"]) - 1
        self.occurs = np.zeros(len(shared["term_cuts"]) - 1, dtype=np.int64)  # of the query at hand
        self.best: list[dict[int, int]] = [{} for _ in range(self.n_queries)]
        self.floor = shared["floors"].copy()
        self.scored = self.offered = 0

    def _score(self, block: tuple, q: int) -> None:
        ids, owner, terms, impact = block
        own = slice(*self.s["query_cuts"][q : q + 2])
        self.occurs[self.s["query_terms"][own]] = self.s["query_occurs"][own]
        score = np.bincount(owner, weights=impact * self.occurs[terms], minlength=len(ids)).astype(np.int64)
        self.occurs[self.s["query_terms"][own]] = 0
        self.scored += 1
        best = self.best[q]
        for i in np.flatnonzero((score >= self.floor[q]) & (score > 0)).tolist():
            d, s = int(ids[i]), int(score[i])
            if best.get(d, -1) < s:
                best[d] = s
        if len(best) > self.k:
            ranked = sorted(best.items(), key=lambda x: (-x[1], x[0]))[: self.k]
            self.best[q] = dict(ranked)
            self.floor[q] = max(self.floor[q], ranked[-1][1])
        elif len(best) == self.k:
            self.floor[q] = max(self.floor[q], min(best.values()))

    def _bounds(self, rows: list[dict]) -> np.ndarray:
        """Upper bound of each block's scores (rows) for each query (columns)."""
        terms = [np.frombuffer(r["top_terms"].as_buffer(), "i4") for r in rows]
        tops = np.concatenate([np.frombuffer(r["top_impacts"].as_buffer(), "i4") for r in rows]).astype(np.float64)
        block = np.repeat(np.arange(len(rows)), [len(t) for t in terms])
        term = np.concatenate(terms)
        begin, n = self.s["term_cuts"][term], np.diff(self.s["term_cuts"])[term]
        entry = np.repeat(np.arange(len(term)), n)
        use = np.arange(len(entry)) - np.repeat(np.cumsum(n) - n, n) + np.repeat(begin, n)
        cell = block[entry] * self.n_queries + self.s["term_queries"][use]
        return np.bincount(cell, weights=tops[entry] * self.s["term_occurs"][use], minlength=len(rows) * self.n_queries).reshape(len(rows), -1)

    def take(self, rows: list[dict], first_only: bool) -> None:
        decoded: dict[int, tuple] = {}

        def block(i: int) -> tuple:
            if i not in decoded:
                ids, cuts, terms, impacts = (np.frombuffer(rows[i][c].as_buffer(), INDEX[c]) for c in ("docs", "cuts", "terms", "impacts"))
                decoded[i] = ids, np.repeat(np.arange(len(ids)), np.diff(cuts)), terms, impacts.astype(np.float64)
            return decoded[i]

        bounds = self._bounds(rows)
        self.offered += bounds.size
        for q in range(self.n_queries):
            for i in np.argsort(-bounds[:, q], kind="stable").tolist():
                if bounds[i, q] < max(self.floor[q], 1):
                    break
                self._score(block(i), q)
                if first_only:
                    break


def _search(index: DataFrame, shared, k: int, first_only: bool) -> DataFrame:
    names = ["query", "doc_id", "score"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        task, rows = _Task(shared.value, k), []
        for batch in batches:
            for row in zip(*(batch[c] for c in INDEX), strict=True):
                rows.append(dict(zip(INDEX, row, strict=True)))
                if len(rows) == 128:
                    task.take(rows, first_only)
                    rows = []
        if rows:
            task.take(rows, first_only)
        out = [(q, d, s) for q, best in enumerate(task.best) for d, s in best.items()]
        if out:
            cols = np.array(out, dtype=np.int64)
            yield pa.record_batch([pa.array(cols[:, i]) for i in range(3)], names=names)

    return index.mapInArrow(tidy(run), ", ".join(f"{c} bigint" for c in names))


def _ranked(hits: DataFrame, k: int) -> DataFrame:
    best = hits.groupBy("query", "doc_id").agg(F.max("score").alias("score"))
    order = Window.partitionBy("query").orderBy(F.desc("score"), "doc_id")
    return best.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k)


def search(docs: DataFrame, queries: DataFrame, k: int = 10, id_column: str = "item_id", group_terms: int = 20_000, workspace: Workspace | None = None) -> DataFrame:
    """query_id, rank, doc_id, score: the k best documents of every query."""
    spark = docs.sparkSession
    ws = workspace or Workspace(spark, "topk")
    texts = docs.select("doc_id", "text").where("doc_id is not null")
    result = spark.createDataFrame([], "query_id bigint, rank int, doc_id bigint, score bigint")
    for g, group in enumerate(_groups(_query_terms(queries, id_column), group_terms)):
        terms = np.unique(np.concatenate([np.array(list(t), dtype=np.int64) for _, t in group]))
        counted = ws.save(counted_blocks(texts, spark.sparkContext.broadcast(terms)), f"counted{g}")
        n, total, df = _statistics(counted, len(terms))
        idf = np.floor(1000 * np.log(1 + (n - df + 0.5) / (df + 0.5)))
        index = ws.save(forward_index(counted, idf, max(total / max(n, 1), 1e-9)), f"index{g}")
        ws.drop(f"counted{g}")
        shared = sparse_weights(group, terms) | {"floors": np.zeros(len(group))}
        seeds = _ranked(_search(index, spark.sparkContext.broadcast(shared), k, True), k).groupBy("query").agg(F.min("score").alias("least"), F.count("*").alias("n")).where(F.col("n") == k)
        floors = np.zeros(len(group))
        for r in seeds.collect():
            floors[r["query"]] = r["least"]
        hits = _ranked(_search(index, spark.sparkContext.broadcast(shared | {"floors": floors}), k, False), k)
        names = spark.createDataFrame([(q, i) for q, (i, _) in enumerate(group)], "query bigint, query_id bigint")
        result = result.union(hits.join(F.broadcast(names), "query").select("query_id", F.col("rank").cast("int"), "doc_id", "score"))
    return result


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return search(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def oracle(k: int = 10) -> str:
    words = r"regexp_extract_all(lower(text), '[0-9a-z\x{80}-\x{10FFFF}]+')"
    return rf"""
with q as (select item_id, term, count(*) as qtf from (select item_id, unnest({words}) as term from (select item_id, min(text) as text from benchmark where item_id is not null group by item_id)) group by all),
d as materialized (select doc_id, coalesce({words}, []) as w from documents where doc_id is not null),
s as (select cast(count(*) as double) as n, sum(len(w)) / cast(count(*) as double) as average from d),
t as materialized (select rowid, doc_id, size, term, cast(count(*) as double) as tf from (select row_number() over () as rowid, doc_id, len(w) as size, unnest(w) as term from (select * from d)) group by all),
t2 as (select doc_id, size, term, sum(tf) as tf from t where term in (select term from q) group by all),
f as (select term, cast(count(*) as double) as df from t2 group by term),
i as (select doc_id, t2.term, floor(floor(1000 * ln(1 + (n - df + 0.5) / (df + 0.5))) * tf * 2.2 / (tf + 1.2 * (0.25 + 0.75 * size / average))) as impact from t2 join f using (term), s),
r as (select item_id, doc_id, cast(sum(impact * qtf) as bigint) as score from i join q using (term) group by all)
select item_id as query_id, cast(rank as integer) as rank, doc_id, score
from (select *, row_number() over (partition by item_id order by score desc, doc_id) as rank from r where score > 0) where rank <= {k}"""
