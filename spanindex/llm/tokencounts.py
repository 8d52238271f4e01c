"""Delta-maintained token totals by source, language and tokenizer version.

A batch holds signed rows: an insert adds a document's count, a delete takes it away, a revision does both.
Batches are summed by group and committed under their id: a staged folder is renamed to its final name, which succeeds once, so
applying a batch again changes nothing.  Totals are the sums of all committed deltas; folding merges committed batches into a base, which a
manifest names together with the ids in it.

Token counts are those of byte-level BPE vocabularies (their folder is a parameter).  A vocabulary's pre-tokenizer never joins text
across a blank that follows a non-blank, so text is cut there, and each distinct piece of a batch is encoded once.

Defined results
  * null text: not counted at all (neither documents nor tokens); empty text: one document of 0 tokens;
  * null source or lang: groups of their own;  null doc_id: counted like any other;
  * repeated rows: counted as often as they occur;  groups whose sums are all 0 after deletes: left out;
  * empty table: no rows;  other columns are ignored.
"""

from __future__ import annotations

import base64
import json
import os
import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .store import Workspace, table, tidy
from .textcore import _BASE, _BASE_INV, BYTE_CODE, flat_bytes, mix, powers, steps

VOCABULARIES = ("byte_bpe_50k", "byte_bpe_multi_50k")
FOLDER = "/opt/tokenizers"
PATTERN = r"'(?:[sdmt]|ll|ve|re)| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"
GROUP = ["source", "lang", "tokenizer"]
_BLANK = np.zeros(256, dtype=bool)
_BLANK[[9, 10, 11, 12, 13, 32]] = True
#: Bytes after which a blank may open a new piece: visible ASCII, and the last byte of a two-byte letter.
_PLAIN = np.zeros(256, dtype=bool)
_PLAIN[33:127] = True
_encoders: dict[str, object] = {}


def encoder(name: str, folder: str = FOLDER):
    import tiktoken

    key = f"{folder}/{name}"
    if key not in _encoders:
        with open(os.path.join(folder, name + ".tiktoken"), "rb") as f:
            ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
        _encoders[key] = tiktoken.Encoding(name, pat_str=PATTERN, mergeable_ranks=ranks, special_tokens={})
    return _encoders[key]


def lengths(name: str, folder: str = FOLDER) -> np.ndarray:
    """Bytes of each token."""
    key = f"{folder}/{name}#"
    if key not in _encoders:
        e = encoder(name, folder)
        _encoders[key] = np.array([len(e.decode_single_token_bytes(i)) for i in range(e.n_vocab)], dtype=np.int64)
    return _encoders[key]


def opens_blank(data: np.ndarray, starts: np.ndarray) -> np.ndarray:
    return _BLANK[data[starts]]


def _piece_counts(data: np.ndarray, starts: np.ndarray, ends: np.ndarray, alone: np.ndarray, e, sizes: np.ndarray) -> list[int]:
    """Token counts of pieces: all that can't join each other are encoded as one text, and tokens assigned to pieces by their bytes."""
    out = np.zeros(len(starts), dtype=np.int64)
    for i in np.flatnonzero(alone).tolist():
        out[i] = len(e.encode_ordinary(data[starts[i] : ends[i]].tobytes().decode("utf-8", "replace")))
    rest = np.flatnonzero(~alone)
    if len(rest):
        n = ends[rest] - starts[rest]
        begin = np.cumsum(n) - n
        at = np.repeat(starts[rest] - begin, n) + np.arange(n.sum())
        tokens = np.asarray(e.encode_ordinary(data[at].tobytes().decode("utf-8")), dtype=np.int64)
        token_starts = np.cumsum(sizes[tokens]) - sizes[tokens]
        out[rest] = np.bincount(np.searchsorted(begin, token_starts, side="right") - 1, minlength=len(rest))
    return out.tolist()


def count_batch(texts: pa.Array, names: tuple[str, ...], folder: str, known: dict[int, tuple[int, ...]]) -> np.ndarray:
    """Token counts, a column for each vocabulary; ``known`` keeps counts of pieces between calls."""
    data, offsets = flat_bytes(texts)
    n = len(data)
    out = np.zeros((len(offsets) - 1, len(names)), dtype=np.int64)
    if not n:
        return out
    opens = np.zeros(n, dtype=bool)
    two = np.zeros(n, dtype=bool)
    two[1:] = (data[:-1] >= 0xC3) & (data[:-1] <= 0xDF)
    opens[1:] = _BLANK[data[1:]] & (_PLAIN[data[:-1]] | two[:-1])
    row_starts = offsets[:-1][np.diff(offsets) > 0]
    opens[row_starts] = True
    starts = np.flatnonzero(opens)
    ends = np.r_[starts[1:], n]
    row = np.searchsorted(offsets, starts, side="right") - 1
    sums = np.zeros(n + 1, dtype=np.uint64)
    np.cumsum(BYTE_CODE[data] * powers(_BASE, n), out=sums[1:])
    h = mix((sums[ends] - sums[starts]) * powers(_BASE_INV, n + 1)[starts] + (ends - starts).astype(np.uint64))
    kinds, first, inverse = np.unique(h, return_index=True, return_inverse=True)
    fresh = np.array([i for i, k in enumerate(kinds.tolist()) if k not in known], dtype=np.int64)
    if len(fresh):
        s, e = starts[first[fresh]], ends[first[fresh]]
        # a piece that opens a row, or that ends in what might be blank, could join its neighbour: it is encoded alone
        alone = ~(opens_blank(data, s) & (_PLAIN[data[e - 1]] | two[e - 1]))
        columns = [_piece_counts(data, s, e, alone, encoder(v, folder), lengths(v, folder)) for v in names]
        for k, counts in zip(kinds[fresh].tolist(), zip(*columns, strict=True), strict=True):
            known[k] = counts
    table_ = np.array([known[k] for k in kinds.tolist()], dtype=np.int64)
    for j in range(len(names)):
        out[:, j] = np.bincount(row, weights=table_[inverse, j], minlength=len(out)).astype(np.int64)
    return out


def token_counts(docs: DataFrame, names: tuple[str, ...] = VOCABULARIES, folder: str = FOLDER, remember: int = 400_000) -> DataFrame:
    """doc_id, source, lang, digest, then a count column for each vocabulary; ``remember`` bounds a task's memory of pieces."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known: dict[int, tuple[int, ...]] = {}
        for batch in batches:
            for part in steps(batch, "text"):
                if len(known) > remember:
                    known.clear()
                counts = count_batch(part["text"], names, folder, known)
                yield pa.record_batch([part[c] for c in ("doc_id", "source", "lang", "digest")] + [pa.array(counts[:, j].copy()) for j in range(len(names))], names=["doc_id", "source", "lang", "digest", *names])

    slim = docs.where("text is not null").select("doc_id", "source", "lang", F.xxhash64("text").alias("digest"), "text")
    columns = ", ".join(f"`{v}` bigint" for v in names)
    return slim.mapInArrow(tidy(run), f"doc_id bigint, source string, lang string, digest bigint, {columns}")


def signed_rows(counts: DataFrame, sign: int, names: tuple[str, ...] = VOCABULARIES) -> DataFrame:
    """source, lang, tokenizer, d_docs, d_tokens: the rows of an insert (sign 1) or a delete (sign -1)."""
    pairs = F.explode(F.array(*[F.struct(F.lit(v).alias("tokenizer"), F.col(v).alias("n")) for v in names]))
    return counts.select("source", "lang", pairs.alias("p")).select("source", "lang", "p.tokenizer", F.lit(sign).cast("bigint").alias("d_docs"), (F.col("p.n") * sign).alias("d_tokens"))


class Rollup:
    """Committed deltas below one folder, and their totals."""

    SCHEMA = "source string, lang string, tokenizer string, d_docs bigint, d_tokens bigint"

    def __init__(self, spark: SparkSession, path: str) -> None:
        self.spark, self.path = spark, path.rstrip("/")
        jvm = spark._jvm
        self._at = jvm.org.apache.hadoop.fs.Path
        self._fs = self._at(self.path).getFileSystem(spark._jsc.hadoopConfiguration())

    def _names(self, folder: str) -> list[str]:
        at = self._at(f"{self.path}/{folder}")
        return sorted(s.getPath().getName() for s in self._fs.listStatus(at)) if self._fs.exists(at) else []

    def _manifest(self) -> dict:
        """number, base (a folder of folded rows, or None) and the ids of the batches in it: the newest manifest that is whole."""
        numbers = [int(n[:-5]) for n in self._names("manifests") if n.endswith(".json") and n[:-5].isdigit()]
        if not numbers:
            return {"number": 0, "base": None, "folded": []}
        text = self.spark.read.text(f"{self.path}/manifests/{max(numbers):012d}.json", wholetext=True).first()[0]
        return {"number": max(numbers), **json.loads(text)}

    def committed(self) -> list[str]:
        """Ids of all batches applied so far, those already folded among them."""
        return sorted({*self._names("batches"), *self._manifest()["folded"]})

    def apply(self, batch_id: str, rows: DataFrame) -> bool:
        """Commits a batch; False if it had been committed before, which then changes nothing."""
        if not batch_id or "/" in batch_id or batch_id[0] in "._" or len(batch_id.encode()) > 200:
            raise ValueError(f"not usable as a batch id: {batch_id!r}")
        if batch_id in self.committed():
            return False
        staged, final = self._at(f"{self.path}/staged/{uuid.uuid4().hex}"), self._at(f"{self.path}/batches/{batch_id}")
        rows.groupBy(*GROUP).agg(F.sum("d_docs").alias("d_docs"), F.sum("d_tokens").alias("d_tokens")).write.mode("overwrite").parquet(staged.toString())
        self._fs.mkdirs(self._at(f"{self.path}/batches"))
        if self._fs.exists(final) or not self._fs.rename(staged, final):
            self._fs.delete(staged, True)
            return False
        return True

    def _deltas(self, manifest: dict) -> DataFrame:
        """The base and all batches that it doesn't hold."""
        folded = set(manifest["folded"])
        found = [f"{self.path}/batches/{i}" for i in self._names("batches") if i not in folded]
        found += [f"{self.path}/{manifest['base']}"] if manifest["base"] else []
        if not found:
            return self.spark.createDataFrame([], self.SCHEMA)
        return self.spark.read.schema(self.SCHEMA).parquet(*found)

    def totals(self) -> DataFrame:
        sums = self._deltas(self._manifest()).groupBy(*GROUP).agg(F.sum("d_docs").alias("n_docs"), F.sum("d_tokens").alias("n_tokens"))
        return sums.where("n_docs != 0 or n_tokens != 0")

    def fold(self) -> None:
        """Merges all committed batches into a new base.

        One rename publishes a manifest that names the base and the batches in it.  A crash before it leaves the old state, one after it the new
        one: batches that a manifest lists are never read again, whether they are deleted yet or not.  One fold runs at a time; a reader that began
        before a fold must have read its files before the next.
        """
        now = self._manifest()
        ids = [i for i in self._names("batches") if i not in set(now["folded"])]
        if ids:
            base = f"bases/{uuid.uuid4().hex}"
            self._deltas(now).groupBy(*GROUP).agg(F.sum("d_docs").alias("d_docs"), F.sum("d_tokens").alias("d_tokens")).coalesce(1).write.parquet(f"{self.path}/{base}")
            self._publish({"base": base, "folded": sorted({*now["folded"], *ids})}, now["number"] + 1)
        self._sweep()

    def _publish(self, manifest: dict, number: int) -> None:
        aside, final = self._at(f"{self.path}/staged/{uuid.uuid4().hex}.json"), self._at(f"{self.path}/manifests/{number:012d}.json")
        out = self._fs.create(aside, True)
        out.write(bytearray(json.dumps(manifest).encode()))
        out.close()
        self._fs.mkdirs(self._at(f"{self.path}/manifests"))
        if self._fs.exists(final) or not self._fs.rename(aside, final):
            raise OSError(f"another fold has published manifest {number}")

    def _sweep(self) -> None:
        """Deletes what the newest manifest has made useless, but for the base before it, which a reader may still hold."""
        now = self._manifest()
        for i in set(self._names("batches")) & set(now["folded"]):
            self._fs.delete(self._at(f"{self.path}/batches/{i}"), True)
        kept = {now["base"], *(json.loads(self.spark.read.text(f"{self.path}/manifests/{n:012d}.json", wholetext=True).first()[0])["base"] for n in [now["number"] - 1] if n > 0)}
        for i in self._names("bases"):
            if f"bases/{i}" not in kept:
                self._fs.delete(self._at(f"{self.path}/bases/{i}"), True)
        for n in self._names("manifests"):
            if n[:-5].isdigit() and int(n[:-5]) < now["number"] - 1:
                self._fs.delete(self._at(f"{self.path}/manifests/{n}"), True)


def maintain(docs: DataFrame, rollup: Rollup, names: tuple[str, ...] = VOCABULARIES, folder: str = FOLDER) -> None:
    """Three batches over all documents: insert all, delete all but the first of equal texts, revise counts to trimmed text."""
    spark = docs.sparkSession
    ws = Workspace(spark, "tokencounts")
    counts = ws.save(token_counts(docs, names, folder), "counts")
    rollup.apply("insert", signed_rows(counts, 1, names))
    # of equal texts the least doc_id stays; rows that repeat one doc_id stay together
    first = counts.groupBy("digest").agg(F.min("doc_id").alias("first"))
    extra = counts.join(first, "digest").where("doc_id != first").select("doc_id", "source", "lang", "digest", *names)
    extra = ws.save(extra, "extra")
    rollup.apply("delete", signed_rows(extra, -1, names))
    blank = " \t\r\n\f\x0b"
    ragged = docs.where("text is not null").withColumn("_trimmed", F.trim(F.col("text"), F.lit(blank))).where("_trimmed != text")
    kept = ragged.join(F.broadcast(extra.select("doc_id").distinct()), "doc_id", "left_anti") if extra.count() <= 4_000_000 else ragged.join(extra.select("doc_id").distinct(), "doc_id", "left_anti")
    before, after = token_counts(kept, names, folder), token_counts(kept.withColumn("text", F.col("_trimmed")), names, folder)
    rollup.apply("revise", signed_rows(before, -1, names).union(signed_rows(after, 1, names)))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    rollup = Rollup(spark, Workspace(spark, "rollup").base)
    maintain(docs, rollup)
    return rollup.totals()
