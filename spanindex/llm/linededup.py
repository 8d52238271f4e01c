"""Line deduplication: exact repeats by hash, near repeats by a segment-partition edit join.

A line is what stands between line feeds, without blanks at its ends; lengths and edit distance count UTF-8 bytes.
Lines of ``min_exact`` bytes or more are compared for equality; lines of ``min_near`` or more also for an edit
distance of at most ``threshold``.  For the latter each distinct line is cut into threshold + 1 even segments, of which two
similar lines must share one at nearly the same place: segments are indexed under (length, segment number, content),
every line probes the indexes of its own and the next shorter lengths with the substrings that can still match, and pairs that
meet are verified by banded bit-parallel edit distance.

Lines are ordered by their first occurrence (doc_id, line number).  A line within the threshold of an earlier one is a near
repeat: all its occurrences go.  Of any other line the first occurrence stays and the rest are exact repeats.

Defined results
  * null, empty or blank text, null doc_id: no lines, rows untouched;
  * lines below ``min_exact`` bytes: never removed;
  * rows with one doc_id are one document: the same line at the same place in them is one occurrence;
  * ``drop_lines`` drops a document that loses its last line that isn't blank, keeps all other rows and columns and, where
    there is a column n_chars, sets it anew for the texts it changes;
  * empty table: no rows; other columns are ignored by ``repeats``.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .shards import Packer, exchange, runs, unpack
from .store import Workspace, partitions, table, tidy
from .textcore import _BASE, _BASE_INV, BYTE_CODE, U64, flat_bytes, mix, powers, signed, steps

THRESHOLD = 2
MIN_EXACT = 1
MIN_NEAR = 16
LINE = {"h1": "u8", "h2": "u8", "doc": "i8", "line": "i4"}
SEGMENT = {"key": "u8", "id": "u8", "probe": "u1"}
SHARD_ENTRIES = 2_000_000
MAX_BROADCAST = 4_000_000
_BLANK = np.zeros(256, dtype=bool)
_BLANK[[9, 11, 12, 13, 32]] = True
_CODE2 = mix(BYTE_CODE)


class Lines:
    """Trimmed lines of a batch: byte spans, row, line number from 1, and hashes of any span."""

    def __init__(self, texts: pa.Array) -> None:
        data, offsets = flat_bytes(texts)
        n = len(data)
        self.data = data
        feeds = np.flatnonzero(data == 10)
        starts = np.sort(np.r_[offsets[:-1], feeds + 1], kind="stable")
        # a line feed at the very end of a row opens an empty last line of that row
        rows_of_feed = np.searchsorted(offsets, feeds, side="right") - 1
        self.rows = np.sort(np.r_[np.arange(len(offsets) - 1), rows_of_feed], kind="stable")
        first = np.searchsorted(self.rows, np.arange(len(offsets) - 1))
        self.numbers = np.arange(len(self.rows)) - first[self.rows] + 1
        per_row = np.bincount(self.rows, minlength=len(offsets) - 1)
        begin = np.zeros(len(self.rows), dtype=np.int64)
        begin[first[per_row > 0]] = offsets[:-1][per_row > 0]
        rest = np.ones(len(self.rows), dtype=bool)
        rest[first[per_row > 0]] = False
        begin[rest] = feeds + 1
        end = np.empty_like(begin)
        end[:-1] = np.where(self.rows[1:] == self.rows[:-1], begin[1:] - 1, 0)
        last = np.ones(len(self.rows), dtype=bool)
        last[:-1] = self.rows[1:] != self.rows[:-1]
        end[last] = offsets[self.rows[last] + 1]
        del starts
        while n:
            more = (begin < end) & _BLANK[data[np.minimum(begin, n - 1)]]
            if not more.any():
                break
            begin[more] += 1
        while n:
            more = (begin < end) & _BLANK[data[np.maximum(end - 1, 0)]]
            if not more.any():
                break
            end[more] -= 1
        self.begin, self.end = begin, end
        self.sums = np.zeros(n + 1, dtype=np.uint64)
        if n:
            np.cumsum(BYTE_CODE[data] * powers(_BASE, n), out=self.sums[1:])
        self.inverse = powers(_BASE_INV, n + 1)

    def select(self, keep: np.ndarray) -> None:
        self.begin, self.end, self.rows, self.numbers = (c[keep] for c in (self.begin, self.end, self.rows, self.numbers))

    def hash(self, start: np.ndarray, size: np.ndarray) -> np.ndarray:
        return mix((self.sums[start + size] - self.sums[start]) * self.inverse[start] + size.astype(np.uint64))

    def ids(self) -> np.ndarray:
        return self.hash(self.begin, self.end - self.begin)

    def second(self) -> np.ndarray:
        """Hashes that are independent of ``ids``; both together tell lines apart."""
        n = len(self.data)
        sums = np.zeros(n + 1, dtype=np.uint64)
        if n:
            np.cumsum(_CODE2[self.data] * powers(_BASE, n), out=sums[1:])
        return mix((sums[self.end] - sums[self.begin]) * self.inverse[self.begin])


def _occurrences(docs: DataFrame, n_shards: int, min_exact: int) -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        packer = Packer(n_shards, LINE)
        for batch in batches:
            for part in steps(batch, "text"):
                ln = Lines(part["text"])
                ln.select(ln.end - ln.begin >= min_exact)
                h = ln.ids()
                doc = part["doc_id"].to_numpy(zero_copy_only=False).astype(np.int64)
                yield from packer.add(h, h, ln.second(), doc[ln.rows], ln.numbers)
        yield from packer.flush()

    return docs.mapInArrow(tidy(run), Packer.schema(LINE))


def _first_of_each(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    e = unpack(batches, LINE)
    if e is None:
        return
    order = np.lexsort((e["line"], e["doc"], e["h2"], e["h1"]))
    h1, h2, doc, line = (e[k][order] for k in LINE)
    fresh = np.r_[True, (h1[1:] != h1[:-1]) | (h2[1:] != h2[:-1]) | (doc[1:] != doc[:-1]) | (line[1:] != line[:-1])]
    h1, h2, doc, line = h1[fresh], h2[fresh], doc[fresh], line[fresh]
    group = np.cumsum(np.r_[True, (h1[1:] != h1[:-1]) | (h2[1:] != h2[:-1])]) - 1
    starts, _ = runs(group)
    yield pa.record_batch(
        [pa.array(signed(h1)), pa.array(signed(h2)), pa.array(doc), pa.array(line), pa.array(doc[starts][group]), pa.array(line[starts][group])],
        names=["id", "id2", "doc_id", "line_no", "first_doc", "first_line"],
    )


def _cuts(length: np.ndarray, threshold: int) -> tuple[list[np.ndarray], list[np.ndarray]]:
    """Start and size of each of the threshold + 1 even segments of lines of the given lengths."""
    k = threshold + 1
    base, longer = length // k, length % k
    sizes = [base + (i >= k - longer) for i in range(k)]
    starts, at = [], np.zeros_like(length)
    for s in sizes:
        starts.append(at)
        at = at + s
    return starts, sizes


def _segment_key(content: np.ndarray, length: np.ndarray, i: int) -> np.ndarray:
    return mix(content ^ mix(length.astype(np.uint64) * U64(64) + U64(i)))


def _segments(docs: DataFrame, n_shards: int, threshold: int, min_near: int) -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        packer = Packer(n_shards, SEGMENT)
        for batch in batches:
            for part in steps(batch, "text"):
                ln = Lines(part["text"])
                ln.select(ln.end - ln.begin >= min_near)
                ids = ln.ids()
                ids, at = np.unique(ids, return_index=True)
                ln.select(at)
                length = ln.end - ln.begin
                starts, sizes = _cuts(length, threshold)
                for i in range(threshold + 1):
                    key = _segment_key(ln.hash(ln.begin + starts[i], sizes[i]), length, i)
                    yield from packer.add(key, key, ids, np.zeros(len(ids), np.uint8))
                for shorter in range(threshold + 1):
                    target = length - shorter
                    starts, sizes = _cuts(target, threshold)
                    for i in range(threshold + 1):
                        left = np.maximum(np.maximum(0, starts[i] - i), starts[i] + shorter - (threshold - i))
                        right = np.minimum(np.minimum(length - sizes[i], starts[i] + i), starts[i] + shorter + (threshold - i))
                        for step in range(2 * threshold + 1):
                            ok = (left + step <= right) & (target >= min_near)
                            if ok.any():
                                key = _segment_key(ln.hash((ln.begin + left + step)[ok], sizes[i][ok]), target[ok], i)
                                yield from packer.add(key, key, ids[ok], np.ones(int(ok.sum()), np.uint8))
        yield from packer.flush()

    return docs.mapInArrow(tidy(run), Packer.schema(SEGMENT))


def _candidates(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Pairs of line ids of which one's segment is the other's substring; each pair once a shard."""
    e = unpack(batches, SEGMENT)
    if e is None:
        return
    probe = e["probe"] == 1

    def distinct(mask: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        key, ids = e["key"][mask], e["id"][mask]
        order = np.lexsort((ids, key))
        key, ids = key[order], ids[order]
        fresh = np.ones(len(key), dtype=bool)
        fresh[1:] = (key[1:] != key[:-1]) | (ids[1:] != ids[:-1])
        return key[fresh], ids[fresh]

    key, ids = distinct(~probe)
    asked, asker = distinct(probe)
    lo, hi = np.searchsorted(key, asked, side="left"), np.searchsorted(key, asked, side="right")
    hits = hi - lo
    some = np.flatnonzero(hits)
    # chunks bound the memory of dense keys; every match is made
    ends = np.cumsum(hits[some])
    at = 0
    while at < len(some):
        before = ends[at - 1] if at else 0
        to = max(at + 1, int(np.searchsorted(ends, before + 2_000_000, side="right")))
        own = some[at:to]
        n = hits[own]
        where = np.repeat(lo[own] - np.r_[0, np.cumsum(n)[:-1]], n) + np.arange(n.sum())
        a, b = np.repeat(asker[own], n), ids[where]
        differ = a != b
        a, b = np.minimum(a[differ], b[differ]), np.maximum(a[differ], b[differ])
        order = np.lexsort((b, a))
        a, b = a[order], b[order]
        if len(a):
            fresh = np.r_[True, (a[1:] != a[:-1]) | (b[1:] != b[:-1])]
            yield pa.record_batch([pa.array(signed(a[fresh])), pa.array(signed(b[fresh]))], names=["a", "b"])
        at = to


def banded_distance(left: list[bytes], right: list[bytes], threshold: int) -> np.ndarray:
    """Edit distances of pairs, threshold + 1 where greater; bit-parallel within the band, side by side over pairs.

    One machine word a pair holds the vertical differences of the 2 * threshold + 1 diagonals about the main one.
    """
    n = len(left)
    m1 = np.array([len(x) for x in left], dtype=np.int64)
    m2 = np.array([len(x) for x in right], dtype=np.int64)
    result = np.full(n, threshold + 1, dtype=np.int64)
    tiny = (m1 <= threshold) | (m2 <= threshold)
    for i in np.flatnonzero(tiny):
        result[i] = min(threshold + 1, _plain_distance(left[i], right[i]))
    fit = np.flatnonzero((np.abs(m1 - m2) <= threshold) & ~tiny)
    fit = fit[np.argsort(m1[fit], kind="stable")]
    for at in range(0, len(fit), 4096):
        own = fit[at : at + 4096]
        result[own] = _banded([left[i] for i in own], [right[i] for i in own], m1[own], m2[own], threshold)
    return result


def _plain_distance(a: bytes, b: bytes) -> int:
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        last, row[0] = row[0], i
        for j, y in enumerate(b, 1):
            last, row[j] = row[j], min(row[j] + 1, row[j - 1] + 1, last + (x != y))
    return row[-1]


def _matrix(texts: list[bytes], sizes: np.ndarray, before: int, width: int) -> np.ndarray:
    """One column for each text, one row for each place, zeros around."""
    out = np.zeros((len(texts), width), dtype=np.int16)
    flat = np.frombuffer(b"".join(texts), dtype=np.uint8)
    row = np.repeat(np.arange(len(texts)), sizes)
    place = np.arange(len(flat)) - np.repeat(np.cumsum(sizes) - sizes, sizes)
    out[row, before + place] = flat.astype(np.int16) + 1
    return np.ascontiguousarray(out.T)


def _banded(left: list[bytes], right: list[bytes], m1: np.ndarray, m2: np.ndarray, c: int) -> np.ndarray:
    band = 2 * c + 1
    width = int(max(m1.max(), m2.max()))
    a = _matrix(left, m1, c, width + band + c)
    b = _matrix(right, m2, 0, width)
    top, one = U64(63), U64(1)
    ahead = np.full(len(left), (0xFFFFFFFFFFFFFFFF << (63 - c)) & 0xFFFFFFFFFFFFFFFF, dtype=np.uint64)
    behind = np.zeros(len(left), dtype=np.uint64)
    distance = np.full(len(left), c, dtype=np.int64)
    row_bit = np.full(len(left), 62, dtype=np.uint64)
    for j in range(width):
        y = b[j]
        match = np.zeros(len(left), dtype=np.uint64)
        for k in range(band):  # the band's lowest diagonal first; the topmost is bit 63
            match |= (a[j + k] == y).astype(np.uint64) << U64(63 - (band - 1) + k)
        zero = (((match & ahead) + ahead) ^ ahead) | match | behind
        plus = behind | ~(zero | ahead)
        minus = zero & ahead
        slanting = j < m1 - c
        level = ~slanting & (j < m2)
        distance += slanting & ((zero >> top) == 0)
        distance += level & (((plus >> row_bit) & one) == one)
        distance -= level & (((minus >> row_bit) & one) == one)
        row_bit -= (level & (row_bit > 0)).astype(np.uint64)
        shifted = zero >> one
        ahead = minus | ~(shifted | plus)
        behind = shifted & plus
    return np.minimum(distance, c + 1)


def _verify(threshold: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            x, y = batch["x"].to_pylist(), batch["y"].to_pylist()
            good = banded_distance(x, y, threshold) <= threshold
            if good.any():
                yield batch.select(["a", "a2", "b", "b2"]).filter(pa.array(good))

    return run


def _texts(docs: DataFrame, ids: DataFrame, min_near: int) -> DataFrame:
    """id, id2, line: the bytes of the lines with the ids asked for, of all of them where several share one; the ids are broadcast while few."""
    known = ids.limit(MAX_BROADCAST + 1)
    few = known.count() <= MAX_BROADCAST
    shared = docs.sparkSession.sparkContext.broadcast(np.sort(np.array([r[0] for r in known.toLocalIterator()], dtype=np.int64)) if few else None)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        asked = shared.value
        for batch in batches:
            for part in steps(batch, "text"):
                ln = Lines(part["text"])
                ln.select(ln.end - ln.begin >= min_near)
                h, second = signed(ln.ids()), signed(ln.second())
                at = np.lexsort((second, h))
                if len(at):
                    fresh = np.r_[True, (h[at][1:] != h[at][:-1]) | (second[at][1:] != second[at][:-1])]
                    at = at[fresh]
                h, second = h[at], second[at]
                if asked is not None:
                    if not len(asked):
                        continue
                    spot = np.minimum(np.searchsorted(asked, h), len(asked) - 1)
                    met = asked[spot] == h
                    h, second, at = h[met], second[met], at[met]
                if len(h):
                    yield pa.record_batch([pa.array(h), pa.array(second), pa.array([ln.data[ln.begin[i] : ln.end[i]].tobytes() for i in at], pa.binary())], names=["id", "id2", "line"])

    found = docs.mapInArrow(tidy(run), "id bigint, id2 bigint, line binary")
    return (found if few else found.join(ids, "id", "left_semi")).groupBy("id", "id2").agg(F.min("line").alias("line"))


def repeats(docs: DataFrame, threshold: int = THRESHOLD, min_exact: int = MIN_EXACT, min_near: int = MIN_NEAR, workspace: Workspace | None = None) -> DataFrame:
    """doc_id, line_no (from 1), reason ('exact' or 'near'), kept_doc, kept_line: every line occurrence to remove."""
    spark = docs.sparkSession
    ws = workspace or Workspace(spark, "linededup")
    texts = docs.select("doc_id", "text").where("doc_id is not null and text is not null")
    n_bytes = texts.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    n_lines = n_bytes // 64
    n_shards = partitions(spark, n_lines, SHARD_ENTRIES)
    lines = ws.save(exchange(_occurrences(texts, n_shards, min_exact), n_shards).mapInArrow(tidy(_first_of_each), "id bigint, id2 bigint, doc_id bigint, line_no int, first_doc bigint, first_line int"), "lines")
    n_shards = partitions(spark, n_lines * 15, SHARD_ENTRIES * 2)
    pairs = ws.save(exchange(_segments(texts, n_shards, threshold, min_near), n_shards).mapInArrow(tidy(_candidates), "a bigint, b bigint").distinct(), "pairs")
    asked = ws.save(pairs.select(F.explode(F.array("a", "b")).alias("id")).distinct(), "asked")
    words = ws.save(_texts(texts, asked, min_near), "words")
    loaded = pairs.join(words.toDF("a", "a2", "x"), "a").join(words.toDF("b", "b2", "y"), "b").select("a", "a2", "b", "b2", "x", "y")
    similar = ws.save(loaded.mapInArrow(tidy(_verify(threshold)), "a bigint, a2 bigint, b bigint, b2 bigint"), "similar")
    ws.drop("words", "pairs", "asked")
    n_similar = similar.count()
    small = F.broadcast if n_similar <= MAX_BROADCAST else (lambda df: df)
    key = ["id", "id2"]
    involved = small(similar.select(F.explode(F.array(F.struct(F.col("a").alias("id"), F.col("a2").alias("id2")), F.struct(F.col("b").alias("id"), F.col("b2").alias("id2")))).alias("i")).select("i.*").distinct())
    place = F.struct("first_doc", "first_line")
    firsts = ws.save(lines.where("doc_id = first_doc and line_no = first_line").join(involved, key, "left_semi").groupBy(*key).agg(F.min(place).alias("place")), "firsts")
    both = similar.join(firsts.toDF("a", "a2", "pa"), ["a", "a2"]).join(firsts.toDF("b", "b2", "pb"), ["b", "b2"])
    earlier = F.when(F.col("pa") < F.col("pb"), F.struct(F.col("b").alias("id"), F.col("b2").alias("id2"), F.col("pa").alias("kept"))).otherwise(F.struct(F.col("a").alias("id"), F.col("a2").alias("id2"), F.col("pb").alias("kept")))
    near = ws.save(both.select(earlier.alias("e")).groupBy("e.id", "e.id2").agg(F.min("e.kept").alias("kept")), "near")
    joined = lines.join(small(near), key, "left")
    gone = joined.where("kept is not null or doc_id != first_doc or line_no != first_line")
    return gone.select(
        "doc_id",
        "line_no",
        F.when(F.col("kept").isNotNull(), "near").otherwise("exact").alias("reason"),
        F.coalesce(F.col("kept.first_doc"), F.col("first_doc")).alias("kept_doc"),
        F.coalesce(F.col("kept.first_line"), F.col("first_line")).alias("kept_line"),
    )


def drop_lines(docs: DataFrame, threshold: int = THRESHOLD, min_exact: int = MIN_EXACT, min_near: int = MIN_NEAR) -> DataFrame:
    """The documents without their repeated lines."""
    ws = Workspace(docs.sparkSession, "droplines")
    gone = repeats(docs, threshold, min_exact, min_near, ws).groupBy("doc_id").agg(F.collect_set("line_no").alias("_gone_lines"))
    gone = ws.save(gone.withColumnRenamed("doc_id", "_gone_doc"), "gone")
    if gone.count() <= MAX_BROADCAST // 4:
        gone = F.broadcast(gone)
    joined = docs.join(gone, F.col("doc_id") == F.col("_gone_doc"), "left")
    kept = F.filter(F.split("text", "\n"), lambda x, i: ~F.array_contains("_gone_lines", i + 1))
    changed = F.col("_gone_lines").isNotNull() & F.col("text").isNotNull()
    out = joined.withColumn("text", F.when(changed, F.array_join(kept, "\n")).otherwise(F.col("text")))
    out = out.where(~changed | F.col("text").rlike("[^ \\t\\n\\x0B\\f\\r]"))
    if "n_chars" in docs.columns:
        out = out.withColumn("n_chars", F.when(changed, F.length("text")).otherwise(F.col("n_chars")).cast(docs.schema["n_chars"].dataType))
    return out.select(*docs.columns)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return repeats(table(spark, sf_dir, "documents"))


def oracle(threshold: int = THRESHOLD, min_exact: int = MIN_EXACT, min_near: int = MIN_NEAR) -> str:
    return rf"""
with raw as (select doc_id, string_split(text, chr(10)) as p from documents where doc_id is not null and text is not null),
l as (select doc_id, unnest(range(1, len(p) + 1)) as line_no, trim(unnest(p), chr(9) || chr(11) || chr(12) || chr(13) || ' ') as line from raw),
o as materialized (select distinct doc_id, line_no, line from l where strlen(line) >= {min_exact}),
f as materialized (select line, min((doc_id, line_no)) as place, strlen(line) as n from o group by line),
near as (
  select y.line, min(x.place) as kept
  from f x join f y on y.n between x.n - {threshold} and x.n + {threshold} and x.place < y.place
  where x.n >= {min_near} and y.n >= {min_near} and levenshtein(x.line, y.line) <= {threshold}
  group by y.line)
select o.doc_id, cast(o.line_no as integer) as line_no, case when near.kept is not null then 'near' else 'exact' end as reason,
  coalesce(near.kept, f.place)[1] as kept_doc, cast(coalesce(near.kept, f.place)[2] as integer) as kept_line
from o join f on o.line = f.line left join near on o.line = near.line
where near.kept is not null or f.place != (o.doc_id, o.line_no)"""
