"""Exact n-gram Jaccard self-join by rare-first prefix filtering.

Every document is the set of its token n-grams (a text of fewer than n tokens is one gram).  Grams are ordered rare
first: by the document frequency of the hash class that a gram falls in, then by hash.  Two sets whose Jaccard is at
least t must share a gram in their prefixes of |x| - ceil(t|x|) + 1 grams, so prefix grams are what the join is on:
they meet in hash shards, pairs pass the length filter and the positional filter there; the parity sketches of both sets, brought
together once for each tile of pairs, rule out most of the rest, and what is left is verified once, on whole sets.

Defined results
  * a link is a pair of documents that reach the threshold, copies included; ``links`` gives one row for each document: its class (all that links
    lead to, named by the least doc_id) and the number of its links, so no link is left out and rows grow as the documents do;
  * pairs (``join``): documents with equal gram sets ("exact copies") pair with the least doc_id of their set, their keeper, which alone pairs
    with other sets: a copy has its keeper's links, and m copies give m - 1 rows, not m * m / 2;
  * null, empty or tokenless text: in no pair, a class of its own without links; null doc_id: in no pair, no row;
  * repeated rows: one document (a doc_id is never paired with itself); rows of one doc_id with several texts: one document that has
    the grams of all of them;
  * empty table: no rows; other columns are ignored by ``similar_pairs`` and ``links``, and kept by ``keep_one``.

The order's frequency classes are counted over all documents.  Any total order gives the same pairs, so collisions of classes cost time only, and the
class table has one fixed size whatever the input.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .components import components
from .shards import Packer, exchange, runs, unpack
from .store import Workspace, partitions, table, tidy
from .textcore import U64, Tokens, mix, row_of, signed, steps, window_hashes

GRAM = 3
PERCENT = 50
CLASS_BITS = 20
SLICES = 16
#: Within its shard (the upper half of the hash) a gram is told by the lower half; the rare clash is a candidate that verification drops.
ENTRY = {"h": "u4", "doc": "i8", "size": "i4", "pos": "i4"}
PAIR = {"a": "i8", "b": "i8"}
#: Prefix entries of one shard, and documents of one verification block.
SHARD_ENTRIES = 2_000_000
BLOCK_DOCS = 2_000
#: Pairs whose sketches, and set elements that are compared in one vectorised step.
PAIRS_AT_ONCE = 200_000
ELEMENTS_AT_ONCE = 1_000_000
#: Ids that may be broadcast; beyond it the same filter is a shuffle join.
MAX_BROADCAST_IDS = 8_000_000


def _unique_pairs(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    order = np.lexsort((b, a))
    a, b = a[order], b[order]
    if len(a):
        fresh = np.r_[True, (a[1:] != a[:-1]) | (b[1:] != b[:-1])]
        a, b = a[fresh], b[fresh]
    return a, b


def gram_sets(texts: pa.Array, n: int) -> tuple[np.ndarray, np.ndarray]:
    """Sorted distinct gram hashes of each row, a text or a list of texts, concatenated, and the row of each."""
    owner = None
    if pa.types.is_list(texts.type):
        owner, texts = pc.list_parent_indices(texts).to_numpy(), pc.list_flatten(texts)
    tk = Tokens(texts)
    h, at = window_hashes(tk.hashes, tk.offsets, n)
    rows = row_of(at, tk.offsets)
    short = np.flatnonzero((tk.counts > 0) & (tk.counts < n))
    for size in range(1, n):
        own = short[tk.counts[short] == size]
        if len(own):
            base = tk.offsets[own]
            toks = tk.hashes[(base[:, None] + np.arange(size)).ravel()]
            hs, _ = window_hashes(toks, np.arange(len(own) + 1) * size, size)
            h, rows = np.r_[h, hs + U64(size)], np.r_[rows, own]
    return _unique_pairs(rows if owner is None else owner[rows], h)[::-1]


def _steps(batch: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
    """Slices of a batch of bounded text, lists of texts one by one."""
    if pa.types.is_list(batch["text"].type):
        return (batch.slice(i, 1) for i in range(batch.num_rows))
    return steps(batch, "text")


def sketches(h: np.ndarray, sizes: np.ndarray) -> list[bytes]:
    """A parity sketch of each set with twice as many bits as elements, rounded up to a power of two from 512 on."""
    bits = np.maximum(512, 2 << np.ceil(np.log2(sizes)).astype(np.int64))
    out: list[bytes] = [b""] * len(sizes)
    hashed = mix(h)
    owner = np.repeat(np.arange(len(sizes)), sizes)
    for m in np.unique(bits).tolist():
        sets = np.flatnonzero(bits == m)
        place = np.full(len(sizes), -1)
        place[sets] = np.arange(len(sets))
        own = place[owner] >= 0
        where = place[owner[own]] * m + (hashed[own] & U64(m - 1)).astype(np.int64)
        odd = (np.bincount(where, minlength=len(sets) * m) & 1).astype(np.uint8)
        packed = np.packbits(odd.reshape(len(sets), m), axis=1, bitorder="little")
        for i, row in zip(sets.tolist(), packed, strict=True):
            out[i] = row.tobytes()
    return out


def folded(sketch: np.ndarray, words: int) -> np.ndarray:
    """The sketch that fewer bits would have given."""
    while len(sketch) > words:
        half = len(sketch) // 2
        sketch = sketch[:half] ^ sketch[half:]
    return sketch


def prefix_length(size: np.ndarray, percent: int) -> np.ndarray:
    return size - -(-size * percent // 100) + 1


def least_overlap(total: np.ndarray, percent: int) -> np.ndarray:
    """Least overlap of two sets of ``total`` elements together that reaches the Jaccard threshold."""
    return -(-total * percent // (100 + percent))


def _profile(docs: DataFrame, n: int) -> DataFrame:
    """Rows of two kinds from one scan: signature and parity of each document's set, frequency classes of each task."""
    names = ["doc_id", "size", "sig1", "sig2", "sketch", "slice", "counts"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts = np.zeros(1 << CLASS_BITS, dtype=np.int64)
        for batch in batches:
            for part in _steps(batch):
                h, rows = gram_sets(part["text"], n)
                if not len(h):
                    continue
                counts += np.bincount((h & U64((1 << CLASS_BITS) - 1)).astype(np.int64), minlength=1 << CLASS_BITS)
                starts, sizes = runs(rows)
                own = part["doc_id"].take(pa.array(rows[starts])).cast(pa.int64())
                one, two = np.add.reduceat(h, starts), np.add.reduceat(mix(h ^ U64(0x5BD1E995)), starts)
                k = len(starts)
                yield pa.record_batch([own, pa.array(sizes, pa.int64()), pa.array(signed(one)), pa.array(signed(two)), pa.array(sketches(h, sizes), pa.binary()), pa.nulls(k, pa.int32()), pa.nulls(k, pa.binary())], names=names)
        width = (1 << CLASS_BITS) // SLICES
        if counts.any():
            blobs = [counts[i * width : (i + 1) * width].astype("i8").tobytes() for i in range(SLICES)]
            nulls = [pa.nulls(SLICES, pa.int64()) for _ in range(4)]
            yield pa.record_batch([*nulls, pa.nulls(SLICES, pa.binary()), pa.array(range(SLICES), pa.int32()), pa.array(blobs, pa.binary())], names=names)

    schema = ", ".join(f"{c} bigint" for c in names[:-3]) + ", sketch binary, slice int, counts binary"
    return docs.select("doc_id", "text").mapInArrow(tidy(run), schema)


def _classes(profile: DataFrame) -> np.ndarray:
    """Frequency of each class over all documents, added up by slice in two levels."""
    parts = profile.where("slice is not null").select("slice", "counts", (F.spark_partition_id() % 64).alias("salt"))

    def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums: dict[tuple[int, int], np.ndarray] = {}
        for batch in batches:
            for s, salt, blob in zip(batch["slice"].to_pylist(), batch["salt"].to_pylist(), batch["counts"], strict=True):
                a = np.frombuffer(blob.as_buffer(), dtype="i8")
                sums[s, salt] = sums[s, salt] + a if (s, salt) in sums else a.copy()
        for (s, salt), a in sums.items():
            yield pa.record_batch([pa.array([s], pa.int32()), pa.array([a.tobytes()], pa.binary()), pa.array([0], pa.int32())], names=["slice", "counts", "salt"])

    schema = "slice int, counts binary, salt int"
    first = parts.repartition("slice", "salt").mapInArrow(tidy(add), schema)
    total = np.zeros(1 << CLASS_BITS, dtype=np.int64)
    width = (1 << CLASS_BITS) // SLICES
    for r in first.repartition(SLICES, "slice").mapInArrow(tidy(add), schema).collect():
        total[r["slice"] * width : (r["slice"] + 1) * width] = np.frombuffer(r["counts"], dtype="i8")
    return total


def _prefix_entries(docs: DataFrame, shared_classes, n: int, percent: int, n_shards: int) -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        classes = shared_classes.value
        packer = Packer(n_shards, ENTRY)
        for batch in batches:
            for part in _steps(batch):
                h, rows = gram_sets(part["text"], n)
                if not len(h):
                    continue
                order = np.lexsort((h, classes[(h & U64((1 << CLASS_BITS) - 1)).astype(np.int64)], rows))
                h = h[order]  # rows stay in place: they are the first sort key
                starts, sizes = runs(rows)
                pos = np.arange(len(h)) - np.repeat(starts, sizes)
                size = np.repeat(sizes, sizes)
                keep = pos < prefix_length(size, percent)
                doc = part["doc_id"].to_numpy(zero_copy_only=False).astype(np.int64)[rows]
                yield from packer.add(h[keep], h[keep], doc[keep], size[keep], pos[keep])
        yield from packer.flush()

    return docs.select("doc_id", "text").mapInArrow(tidy(run), Packer.schema(ENTRY))


def _meet(percent: int, n_shards: int):
    """Pairs of documents that share a prefix gram and pass the length and positional filters, packed by the lesser document."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        e = unpack(batches, ENTRY)
        if e is None:
            return
        order = np.argsort(e["h"])
        h = e["h"][order]
        starts, sizes = runs(h)
        several = np.repeat(sizes > 1, sizes)
        order, h = order[several], h[several]
        size, pos, doc = e["size"][order].astype(np.int64), e["pos"][order].astype(np.int64), e["doc"][order]
        del e
        order = np.lexsort((size, h))
        h, size, pos, doc = h[order], size[order], pos[order], doc[order]
        starts, counts = runs(h)
        ends = np.repeat(starts + counts, counts)
        active, d = np.arange(len(h)), 0
        packer = Packer(n_shards, PAIR)
        held: list[tuple[np.ndarray, np.ndarray]] = []
        n_held = 0

        def sent() -> Iterator[pa.RecordBatch]:
            a, b = _unique_pairs(*map(np.concatenate, zip(*held, strict=True)))
            yield from packer.add(mix(a.view(np.uint64)), a, b)

        while len(active):
            d += 1
            active = active[active + d < ends[active]]
            other = active + d
            near = size[active] * 100 >= percent * size[other]
            active, other = active[near], other[near]  # sizes ascend in a run, so a partner too long ends the row
            bound = np.minimum(size[active] - pos[active], size[other] - pos[other])
            good = (bound >= least_overlap(size[active] + size[other], percent)) & (doc[active] != doc[other])
            x, y = doc[active[good]], doc[other[good]]
            if len(x):
                held.append((np.minimum(x, y), np.maximum(x, y)))
                n_held += len(x)
            if n_held > 500_000:
                yield from sent()
                held, n_held = [], 0
        if held:
            yield from sent()
        yield from packer.flush()

    return run


def _distinct(packed: DataFrame, n_shards: int) -> DataFrame:
    """a, b: each pair once."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        e = unpack(batches, PAIR)
        if e is None:
            return
        a, b = _unique_pairs(e["a"], e["b"])
        del e
        for at in range(0, len(a), 200_000):
            yield pa.record_batch([pa.array(a[at : at + 200_000]), pa.array(b[at : at + 200_000])], names=["a", "b"])

    return exchange(packed, n_shards).mapInArrow(tidy(run), "a bigint, b bigint")


def _only(docs: DataFrame, ids: DataFrame, how: str) -> DataFrame:
    """docs whose doc_id is (left_semi) or isn't (left_anti) among ids: broadcast while ids are few, shuffled beyond."""
    if ids.count() <= MAX_BROADCAST_IDS:
        ids = F.broadcast(ids)
    return docs.join(ids, "doc_id", how)


def _sketch_check(percent: int):
    """Pairs that the sketches of both sets don't rule out; payloads are an 8-byte size and the sketch."""

    def check(ids: list[int], payloads: list[bytes], a: np.ndarray, b: np.ndarray) -> Iterator[pa.RecordBatch]:
        by_id = np.argsort(ids)
        sorted_ids = np.array(ids, dtype=np.int64)[by_id]
        size = np.array([int.from_bytes(p[:8], "big") for p in payloads])
        words = np.array([len(p) // 8 - 1 for p in payloads])
        at: dict[int, np.ndarray] = {}  # sketches by number of words, zeros for sets that have fewer
        for w in np.unique(words).tolist():
            at[w] = np.zeros((len(ids), w), dtype=np.uint64)
            for i in np.flatnonzero(words >= w).tolist():
                at[w][i] = folded(np.frombuffer(payloads[i], dtype="u8", offset=8), w)
        for from_ in range(0, len(a), PAIRS_AT_ONCE):
            own_a, own_b = a[from_ : from_ + PAIRS_AT_ONCE], b[from_ : from_ + PAIRS_AT_ONCE]
            x, y = by_id[np.searchsorted(sorted_ids, own_a)], by_id[np.searchsorted(sorted_ids, own_b)]
            both = np.minimum(words[x], words[y])
            total = size[x] + size[y]
            differ = np.zeros(len(x), dtype=np.int64)
            for w in np.unique(both).tolist():
                some = np.flatnonzero(both == w)
                step = max(1, (4 << 20) // w)
                for k in range(0, len(some), step):
                    part = some[k : k + step]
                    differ[part] = np.bitwise_count(at[w][x[part]] ^ at[w][y[part]]).sum(axis=1)
            keep = differ <= total - 2 * least_overlap(total, percent)
            if keep.any():
                yield pa.record_batch([pa.array(own_a[keep]), pa.array(own_b[keep])], names=["a", "b"])

    return check


def _set_check(n: int, percent: int):
    """Verified pairs; payloads are texts, those of one id one after another."""

    def check(ids: list[int], texts: list[bytes], a: np.ndarray, b: np.ndarray) -> Iterator[pa.RecordBatch]:
        rows = pa.record_batch([pa.array(texts, pa.large_binary()).cast(pa.large_string())], names=["text"])
        sets, done = [], 0
        for part in steps(rows, "text"):
            hs, rs = gram_sets(part["text"], n)
            sets.append((hs, rs + done))
            done += part.num_rows
        h, row = (np.concatenate(c) for c in zip(*sets, strict=True))
        owner = np.array(ids, dtype=np.int64)
        fresh = np.r_[True, owner[1:] != owner[:-1]]
        if not fresh.all():
            row, h = _unique_pairs((np.cumsum(fresh) - 1)[row], h)
            ids = owner[fresh]
        element = np.unique(h, return_inverse=True)[1].astype(np.int32)
        starts = np.searchsorted(row, np.arange(len(ids)))
        sizes = np.bincount(row, minlength=len(ids))
        by_id = np.argsort(ids)
        sorted_ids = np.array(ids, dtype=np.int64)[by_id]
        x, y = by_id[np.searchsorted(sorted_ids, a)], by_id[np.searchsorted(sorted_ids, b)]
        order = np.lexsort((y, x))
        a, b, x, y = a[order], b[order], x[order], y[order]
        flags = np.zeros(int(element.max()) + 1, dtype=np.int32)
        out: list[np.ndarray] = []
        for s, k in zip(*(c.tolist() for c in runs(x)), strict=True):
            own = element[starts[x[s]] : starts[x[s]] + sizes[x[s]]]
            flags[own] = 1
            ends = np.cumsum(sizes[y[s : s + k]])
            done = 0
            while done < k:
                to = max(done + 1, int(np.searchsorted(ends, (ends[done - 1] if done else 0) + ELEMENTS_AT_ONCE, side="right")))
                at, other = s + done, y[s + done : s + to]
                done = to
                lens = sizes[other]
                begins = np.cumsum(lens) - lens
                where = np.repeat(starts[other] - begins, lens) + np.arange(lens.sum())
                shared = np.add.reduceat(flags[element[where]], begins)
                total = lens + len(own)
                g = np.flatnonzero(shared >= least_overlap(total, percent))
                if len(g):
                    out.append(np.stack([a[at + g], b[at + g], shared[g], total[g] - shared[g]]))
            flags[own] = 0
        if out:
            yield pa.record_batch([pa.array(c, pa.int64()) for c in np.concatenate(out, axis=1)], names=["a", "b", "n_shared", "n_union"])

    return check


def _trees(x: np.ndarray, y: np.ndarray, k: int) -> np.ndarray:
    """For nodes 0 .. k - 1, the least node of the component that edges x - y put each in."""
    root = np.arange(k)
    while True:
        low = np.minimum(root[x], root[y])
        following = root.copy()
        for ends in (root[x], root[y]):
            np.minimum.at(following, ends, low)
        while (following[following] != following).any():
            following = following[following]
        if (following == root).all():
            return root
        root = following


def _summed(check):
    """In place of the verified pairs of a step: for each document the least one it hangs together with, and its number of links there.

    A document counts for as many links as its set has copies; that number comes with its payload, where there are any.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        copies: dict[int, int] = {}

        def noted() -> Iterator[pa.RecordBatch]:
            for batch in batches:
                some = batch.filter(pc.and_(pc.is_valid(batch["payload"]), pc.is_valid(batch["b"])))
                copies.update(zip(some["a"].to_pylist(), some["b"].to_pylist(), strict=True))
                yield batch

        for found in _by_tile(check)(noted()):
            ids, at = np.unique(np.concatenate([found["a"].to_numpy(), found["b"].to_numpy()]), return_inverse=True)
            x, y = at[: found.num_rows], at[found.num_rows :]
            counts = np.array([copies.get(d, 1) for d in ids.tolist()], dtype=np.int64)
            n_links = np.zeros(len(ids), dtype=np.int64)
            np.add.at(n_links, x, counts[y])
            np.add.at(n_links, y, counts[x])
            yield pa.record_batch([pa.array(ids), pa.array(ids[_trees(x, y, len(ids))]), pa.array(n_links)], names=["a", "b", "n_links"])

    return run


def _by_tile(check):
    """Runs ``check(ids, payloads, a, b)`` over the rows of tiles; small tiles go together."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        last, rows, pairs, size, n_pairs = None, {}, [], 0, 0

        def checked() -> Iterator[pa.RecordBatch]:
            ids = [d for d, loads in rows.items() for _ in loads]
            return check(ids, [load for loads in rows.values() for load in loads], *map(np.concatenate, zip(*pairs, strict=True)))

        for batch in batches:
            tile = np.stack([batch[c].to_numpy() for c in ("home", "block_a", "block_b")])
            cuts = np.r_[0, np.flatnonzero((tile[:, 1:] != tile[:, :-1]).any(axis=0)) + 1, batch.num_rows]
            for s, e in zip(cuts[:-1].tolist(), cuts[1:].tolist(), strict=True):
                now = tuple(tile[:, s].tolist())
                if now != last and (size > 4 << 20 or n_pairs > 1_000_000):
                    if pairs:
                        yield from checked()
                    rows, pairs, size, n_pairs = {}, [], 0, 0
                last, part = now, batch.slice(s, e - s)
                is_pair = part["payload"].is_null()
                loads = part.filter(pc.invert(is_pair))
                for d, load in zip(loads["a"].to_pylist(), loads["payload"].to_pylist(), strict=True):
                    have = rows.setdefault(d, [])
                    if load not in have:
                        have.append(load)
                        size += len(load)
                some = part.filter(is_pair)
                if some.num_rows:
                    pairs.append((some["a"].to_numpy(), some["b"].to_numpy()))
                    n_pairs += some.num_rows
        if pairs:
            yield from checked()

    return run


def _tiles(pairs: DataFrame, payloads, counts: DataFrame | None = None) -> DataFrame:
    """Rows that bring each pair together with its documents' payloads, sorted by tile, payloads (payload not null) before pairs.

    Beside a payload, b is the document's n_copies in ``counts``, null for those that aren't there.
    A pair is checked at the home of its first document, that is at the least partner of that document: copies of one text share a home, so
    a document goes to few places.  A home of many documents is cut in blocks; each two of its blocks make a tile.
    """
    both = pairs.union(pairs.select("b", "a")).toDF("u", "v")
    home = both.groupBy("u").agg(F.least(F.col("u"), F.min("v")).alias("home")).withColumnRenamed("u", "a")
    blocks = home.groupBy("home").agg(F.ceil(F.count("*") / BLOCK_DOCS).alias("n_blocks"))
    block = lambda c: F.pmod(F.xxhash64(c), F.col("n_blocks"))
    placed = pairs.join(home.join(blocks, "home"), "a").select("home", block("a").alias("block_a"), block("b").alias("block_b"), "a", "b")
    tile = ["home", "block_a", "block_b"]
    needs = placed.select(*tile, F.explode(F.array("a", "b")).alias("doc_id")).distinct()
    ids = needs.select("doc_id").distinct()
    needs = needs.withColumn("n_copies", F.lit(None).cast("bigint")) if counts is None else needs.join(counts, "doc_id", "left")
    loads = payloads(ids).join(needs, "doc_id").select(*tile, F.col("doc_id").alias("a"), F.col("n_copies").alias("b"), "payload")
    rows = loads.unionByName(placed.withColumn("payload", F.lit(None).cast("binary")))
    return rows.repartition(*tile).sortWithinPartitions(*tile, F.col("payload").isNull())


def _counted(copies: DataFrame) -> DataFrame:
    """doc_id, n_copies of each keeper, itself included."""
    return copies.groupBy(F.col("keeper").alias("doc_id")).agg((F.count("*") + 1).alias("n_copies"))


def similar_pairs(docs: DataFrame, n: int = GRAM, percent: int = PERCENT, workspace: Workspace | None = None, summed: bool = False) -> tuple[DataFrame, DataFrame]:
    """(verified pairs between representatives: a, b, n_shared, n_union; copies: doc_id, keeper, size).

    With ``summed``, in place of the pairs rows of ``_summed``, as many as documents in tiles: a, b, n_links.
    """
    spark = docs.sparkSession
    ws = workspace or Workspace(spark, "nearjoin")
    base = docs.select("doc_id", "text").where("doc_id is not null and text is not null")
    profile = ws.save(_profile(base, n), "profile")
    sets, units = profile.where("slice is null").drop("slice", "counts"), [base]
    differs = " or ".join(f"min({c}) != max({c})" for c in ("size", "sig1", "sig2"))
    several = ws.save(sets.groupBy("doc_id").agg(F.expr(differs).alias("differs")).where("differs").select("doc_id"), "several")
    if several.count():  # ids whose rows have different sets: these are united
        united = _only(base, several, "left_semi").groupBy("doc_id").agg(F.collect_set("text").alias("text"))
        units = [_only(base, several, "left_anti"), united]
        sets = ws.save(_only(sets, several, "left_anti").unionByName(_profile(united, n).where("slice is null").drop("slice", "counts")), "sets")
    meta = sets.drop("sketch")
    keepers = meta.groupBy("size", "sig1", "sig2").agg(F.min("doc_id").alias("keeper"))
    copies = ws.save(meta.distinct().join(keepers, ["size", "sig1", "sig2"]).where("doc_id != keeper").select("doc_id", "keeper", "size").distinct(), "copies")
    total = meta.agg(F.sum(F.col("size") - F.ceil(F.col("size") * percent / 100) + 1)).first()[0] or 0
    classes = spark.sparkContext.broadcast(_classes(profile))
    n_shards = partitions(spark, int(total), SHARD_ENTRIES)
    alone = [_only(u, copies.select("doc_id").distinct(), "left_anti") for u in units]
    entries = exchange(reduce(DataFrame.union, [_prefix_entries(u, classes, n, percent, n_shards) for u in alone]), n_shards)
    pairs = ws.save(_distinct(entries.mapInArrow(tidy(_meet(percent, n_shards)), Packer.schema(PAIR)), n_shards), "pairs")
    sketched = sets.select("doc_id", F.concat(F.unhex(F.lpad(F.hex("size"), 16, "0")), F.col("sketch")).alias("payload")).dropDuplicates(["doc_id"])
    likely = ws.save(_tiles(pairs, lambda ids: sketched).mapInArrow(tidy(_by_tile(_sketch_check(percent))), "a bigint, b bigint"), "likely")
    ws.drop("pairs")
    payload = F.col("text").cast("binary").alias("payload")
    texts = lambda ids: _only(base, ids, "left_semi").select("doc_id", payload)
    check = _set_check(n, percent)
    if summed:
        verified = _tiles(likely, texts, _counted(copies)).mapInArrow(tidy(_summed(check)), "a bigint, b bigint, n_links bigint")
    else:
        verified = _tiles(likely, texts).mapInArrow(tidy(_by_tile(check)), "a bigint, b bigint, n_shared bigint, n_union bigint")
    verified = ws.save(verified, "verified")
    ws.drop("likely", "profile", "sets")
    return verified, copies


def join(docs: DataFrame, n: int = GRAM, percent: int = PERCENT) -> DataFrame:
    """doc_a < doc_b, n_shared, n_union, jaccard: copies with their keeper, and all pairs of distinct sets."""
    verified, copies = similar_pairs(docs, n, percent)
    rows = verified.select(F.col("a").alias("doc_a"), F.col("b").alias("doc_b"), "n_shared", "n_union").union(copies.select("keeper", "doc_id", "size", "size"))
    return rows.withColumn("jaccard", F.col("n_shared") / F.col("n_union"))


def links(docs: DataFrame, n: int = GRAM, percent: int = PERCENT) -> DataFrame:
    """doc_id, class_id, n_links of each document: the least doc_id that its links lead to, however many steps away, and the number of its links."""
    ws = Workspace(docs.sparkSession, "links")
    verified, copies = similar_pairs(docs, n, percent, ws, summed=True)
    roots = components(verified.select("a", "b"), ws, "groups").select(F.col("node").alias("keeper"), "root")
    outside = verified.groupBy(F.col("a").alias("keeper")).agg(F.sum("n_links").alias("outside"))
    ids = docs.select("doc_id").where("doc_id is not null").distinct().join(copies.select("doc_id", "keeper"), "doc_id", "left")
    ids = ids.select(F.col("doc_id").cast("bigint"), F.coalesce("keeper", "doc_id").alias("keeper"))
    sets = roots.join(outside, "keeper").join(_counted(copies).withColumnRenamed("doc_id", "keeper"), "keeper", "full")
    n_links = F.coalesce("outside", F.lit(0)) + F.coalesce("n_copies", F.lit(1)) - 1
    return ids.join(sets, "keeper", "left").select("doc_id", F.coalesce("root", "keeper").alias("class_id"), n_links.alias("n_links"))


def keep_one(docs: DataFrame, n: int = GRAM, percent: int = PERCENT) -> DataFrame:
    """The documents, but of each group of linked ones only the one with the least doc_id; other rows pass."""
    ws = Workspace(docs.sparkSession, "keepone")
    verified, copies = similar_pairs(docs, n, percent, ws)
    linked = components(verified.select("a", "b"), ws, "groups").where("node != root").select(F.col("node").alias("doc_id"))
    gone = ws.save(linked.union(copies.select("doc_id")).distinct(), "gone")
    if "doc_id" not in docs.columns:
        return docs
    return _only(docs, gone, "left_anti")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return links(table(spark, sf_dir, "documents"))


def oracle(n: int = GRAM, percent: int = PERCENT) -> str:
    return rf"""
with recursive d as (select doc_id, regexp_extract_all(lower(text), '[0-9a-z\x{{80}}-\x{{10FFFF}}]+') as w from documents where doc_id is not null),
g as materialized (
  select distinct doc_id, array_to_string(w[i + 1 : i + least({n}, len(w))], ' ') as gram
  from (select doc_id, w, unnest(range(0, greatest(len(w) - {n}, 0) + 1)) as i from d where len(w) > 0)),
s as (select doc_id, count(*) as size, md5(string_agg(gram, '|' order by gram)) as sig from g group by doc_id),
k as materialized (select doc_id, size, min(doc_id) over (partition by sig, size) as keeper from s),
r as materialized (select g.doc_id, g.gram, k.size from g join k on g.doc_id = k.doc_id and k.keeper = k.doc_id),
o as (
  select x.doc_id as doc_a, y.doc_id as doc_b, count(*) as n_shared, any_value(x.size) + any_value(y.size) as total
  from r x join r y on x.gram = y.gram and x.doc_id < y.doc_id
    and x.size * 100 >= {percent} * y.size and y.size * 100 >= {percent} * x.size
  group by 1, 2),
p as materialized (select doc_a, doc_b from o where n_shared * {100 + percent} >= {percent} * total),
e as materialized (select doc_a, doc_b from p union all select doc_b, doc_a from p),
l as (
  select x.doc_id from e join k x on x.keeper = e.doc_a join k y on y.keeper = e.doc_b
  union all
  select x.doc_id from k x join k y on x.keeper = y.keeper and x.doc_id != y.doc_id),
n as (select doc_id, count(*) as n_links from l group by 1),
reached as (select doc_a as doc_id, doc_a as other from e union select reached.doc_id, e.doc_b from reached join e on reached.other = e.doc_a),
c as (select doc_id as keeper, min(other) as class_id from reached group by 1)
select i.doc_id, coalesce(class_id, keeper, i.doc_id) as class_id, coalesce(n_links, 0) as n_links
from (select distinct doc_id from documents where doc_id is not null) i
left join k on k.doc_id = i.doc_id left join c using (keeper) left join n on n.doc_id = i.doc_id"""
