"""Maximal repeats of the corpus: common-prefix intervals of an enhanced suffix array, with all occurrences.

A maximal repeat is a token sequence of at least ``min_tokens`` that occurs at two or more places and can be extended
neither to the left nor to the right without losing an occurrence.  Only text that can take part is ever
sorted:

1. Anchors.  Of every ``window`` consecutive k-grams the least hash is selected; with window + k - 1 = min_tokens any two
   equal passages of min_tokens select the same k-gram in the same place.  Anchors are a few per cent of all positions; those that
   occur twice mark the regions of each document in which a repeat can lie.
2. Starts.  Every position of a region meets, in hash shards, all others with the same min_tokens window.  A start is kept where
   the tokens to the left of the window differ among its occurrences: a common prefix interval below a window without such
   diversity has none either.
3. Intervals.  The starts of a window go, with their regions' tokens, to the group of the least document that has the
   window.  There a suffix array (prefix doubling) with longest common prefixes is built, and a stack scan over it closes
   the common-prefix intervals; each one that is left-diverse is a maximal repeat: a node of the interval tree, and a
   stretch of the put out suffix array that holds all its occurrences.

Defined results
  * null, empty or short text (below min_tokens), null doc_id: no repeats;
  * the start of a document differs from any left neighbour, its end from any right one;
  * repeats within one document count; rows with one doc_id are one document;
  * empty table: no rows; other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .shards import Packer, exchange, runs, unpack
from .store import Workspace, partitions, table, tidy
from .textcore import U64, Tokens, mix, row_of, signed, steps, window_hashes

MIN_TOKENS = 50
NAMES = ["family", "place", "doc_id", "start", "n_tokens", "n_occurrences", "repeats"]
ANCHOR = {"h": "u8", "doc": "i8", "pos": "i4"}
START = {"h": "u8", "left": "u4", "doc": "i8", "region": "i4", "pos": "i4"}
SHARD_ENTRIES = 2_000_000
#: Starts that one interval group takes before it is split by window, and tokens sorted together.
GROUP_STARTS = 400_000
BATCH_TOKENS = 400_000


def _sliding(values: np.ndarray, n: int, op) -> np.ndarray:
    """op over each n consecutive values."""
    out, have = values, 1
    while have < n:
        step = min(have, n - have)
        out = op(out[: len(out) - step], out[step:])
        have += step
    return out


def anchors(tk: Tokens, min_tokens: int) -> tuple[np.ndarray, np.ndarray]:
    """Hashes and positions of the selected k-grams."""
    w = min_tokens // 2
    k = min_tokens - w + 1
    h, at = window_hashes(tk.hashes, tk.offsets, k)
    if len(h) < w:
        return h[:0], at[:0]
    h = np.maximum(h, U64(1))
    row = row_of(at, tk.offsets)
    least = _sliding(h, w, np.minimum)
    whole = row[: len(least)] == row[w - 1 :]
    least = np.where(whole, least, U64(0))
    edge = np.zeros(w - 1, dtype=np.uint64)
    best = _sliding(np.r_[edge, least, edge], w, np.maximum)
    chosen = best == h
    return h[chosen], at[chosen]


def _anchor_entries(docs: DataFrame, n_shards: int, min_tokens: int) -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        packer = Packer(n_shards, ANCHOR)
        for batch in batches:
            for part in steps(batch, "text"):
                tk = Tokens(part["text"])
                h, at = anchors(tk, min_tokens)
                row = row_of(at, tk.offsets)
                doc = part["doc_id"].to_numpy(zero_copy_only=False).astype(np.int64)
                yield from packer.add(h, h, doc[row], at - tk.offsets[row])
        yield from packer.flush()

    return docs.mapInArrow(tidy(run), Packer.schema(ANCHOR))


def _repeated_anchors(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """doc_id and packed positions of anchors that occur at two places or more."""
    e = unpack(batches, ANCHOR)
    if e is None:
        return
    order = np.argsort(e["h"])
    h, doc, pos = e["h"][order], e["doc"][order], e["pos"][order]
    starts, sizes = runs(h)
    several = np.repeat(sizes > 1, sizes)
    h, doc, pos = h[several], doc[several], pos[several]
    order = np.lexsort((pos, doc, h))
    h, doc, pos = h[order], doc[order], pos[order]
    if not len(h):
        return
    fresh = np.r_[True, (h[1:] != h[:-1]) | (doc[1:] != doc[:-1]) | (pos[1:] != pos[:-1])]
    h, doc, pos = h[fresh], doc[fresh], pos[fresh]
    starts, sizes = runs(h)
    several = np.repeat(sizes > 1, sizes)
    doc, pos = doc[several], pos[several]
    if not len(doc):
        return
    order = np.argsort(doc, kind="stable")
    doc, pos = doc[order], pos[order]
    starts, sizes = runs(doc)
    ends = starts + sizes
    yield pa.record_batch([pa.array(doc[starts]), pa.array([pos[a:b].tobytes() for a, b in zip(starts.tolist(), ends.tolist(), strict=True)], pa.binary())], names=["doc_id", "places"])


def _regions(min_tokens: int):
    """doc_id, region (its first token's number), left (hash of the token before, 0 for none), tokens."""
    w = min_tokens // 2
    k = min_tokens - w + 1

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in steps(batch, "text"):
                tk = Tokens(part["text"])
                narrow = np.maximum((tk.hashes >> U64(32)).astype(np.uint32), np.uint32(1))
                docs, firsts, lefts, blobs = [], [], [], []
                for r, (doc, places) in enumerate(zip(part["doc_id"].to_pylist(), part["places"].to_pylist(), strict=True)):
                    a, b = int(tk.offsets[r]), int(tk.offsets[r + 1])
                    at = np.unique(np.concatenate([np.frombuffer(p, dtype="i4") for p in places])).astype(np.int64)
                    lo, hi = np.maximum(at - (min_tokens - k), 0), np.minimum(at + min_tokens, b - a)
                    cut = np.flatnonzero(lo[1:] > hi[:-1]) + 1
                    for s, e in zip(lo[np.r_[0, cut]].tolist(), hi[np.r_[cut - 1, len(at) - 1]].tolist(), strict=True):
                        if e - s >= min_tokens:
                            docs.append(doc)
                            firsts.append(s)
                            lefts.append(int(narrow[a + s - 1]) if s else 0)
                            blobs.append(narrow[a + s : a + e].tobytes())
                if docs:
                    yield pa.record_batch([pa.array(docs, pa.int64()), pa.array(firsts, pa.int32()), pa.array(lefts, pa.int64()), pa.array(blobs, pa.binary())], names=["doc_id", "region", "left", "tokens"])

    return run


def _start_entries(regions: DataFrame, n_shards: int, min_tokens: int) -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        packer = Packer(n_shards, START)
        for batch in batches:
            for at in range(0, batch.num_rows, 512):
                part = batch.slice(at, 512)
                blobs = [np.frombuffer(v.as_buffer(), dtype="u4") for v in part["tokens"]]
                sizes = np.array([len(x) for x in blobs])
                offsets = np.r_[0, np.cumsum(sizes)]
                flat = np.concatenate(blobs)
                h, where = window_hashes(mix(flat.astype(np.uint64)), offsets, min_tokens)
                before = np.empty_like(flat)
                before[1:] = flat[:-1]
                before[offsets[:-1]] = part["left"].to_numpy().astype(np.uint32)
                row = row_of(where, offsets)
                doc, region = part["doc_id"].to_numpy(), part["region"].to_numpy()
                yield from packer.add(h, h, before[where], doc[row], region[row], where - offsets[row] + region[row])
        yield from packer.flush()

    return regions.mapInArrow(tidy(run), Packer.schema(START))


def _diverse_starts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The starts of windows that occur twice or more with different left neighbours; owner: their least document."""
    e = unpack(batches, START)
    if e is None:
        return
    order = np.lexsort((e["pos"], e["doc"], e["h"]))
    h, left, doc, region, pos = (e[k][order] for k in START)
    del e
    fresh = np.r_[True, (h[1:] != h[:-1]) | (doc[1:] != doc[:-1]) | (pos[1:] != pos[:-1])]
    h, left, doc, region, pos = h[fresh], left[fresh], doc[fresh], region[fresh], pos[fresh]
    starts, sizes = runs(h)
    lo, hi = np.minimum.reduceat(left, starts), np.maximum.reduceat(left, starts)
    good = np.repeat((sizes > 1) & ((lo != hi) | (lo == 0)), sizes)
    owner = np.repeat(doc[starts], sizes)
    cols = [owner[good], signed(h[good]), left[good].astype(np.int64), doc[good], region[good], pos[good]]
    names = ["owner", "window", "left", "doc_id", "region", "pos"]
    for at in range(0, len(cols[0]), 200_000):
        yield pa.record_batch([pa.array(c[at : at + 200_000]) for c in cols], names=names)


def suffix_ranks(tokens: np.ndarray, offsets: np.ndarray) -> list[np.ndarray]:
    """Ranks of all suffixes by their first 1, 2, 4 ... tokens; no suffix matches another across a row's end."""
    n = len(tokens)
    longest = int(np.diff(offsets).max())
    rank = np.unique(tokens, return_inverse=True)[1].astype(np.int64)
    levels, size = [rank], 1
    row_end = np.repeat(offsets[1:], np.diff(offsets))
    own = np.arange(n)
    while size < longest:
        following = own + size
        inside = following < row_end
        # past its row a suffix is followed by a mark of its own row
        ahead = np.where(inside, rank[np.minimum(following, n - 1)] + len(offsets), row_of(own, offsets))
        key = rank * (int(ahead.max()) + 1) + ahead
        rank = np.unique(key, return_inverse=True)[1].astype(np.int64)
        levels.append(rank)
        size *= 2
    return levels


def common_prefix(levels: list[np.ndarray], row_end: np.ndarray, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Longest common prefix of suffixes a and b, from the ranks of every level."""
    got = np.zeros(len(a), dtype=np.int64)
    for level in range(len(levels) - 1, -1, -1):
        size = 1 << level
        x, y = a + got, b + got
        ok = (x + size <= row_end[a]) & (y + size <= row_end[b])
        ok[ok] = levels[level][x[ok]] == levels[level][y[ok]]
        got[ok] += size
    return got


def closed_intervals(lcp: np.ndarray, left: np.ndarray, least: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Stack scan for the left-diverse common-prefix intervals of length ``least`` or more: the length, first entry, number of entries and

    parent (or -1) of each, and for each entry the longest interval around it (or -1).  lcp[i] belongs to entries i - 1
    and i.  A left value of 0 (a document's start) differs from everything, itself included.
    """
    mixed = -1
    depth: list[int] = []
    first: list[int] = []
    kind: list[int] = []  # the left value that all entries share so far, or mixed
    found: list[tuple[int, int, int]] = []
    parent: list[int] = []
    longest = [-1] * len(left)
    loose: list[int] = []  # intervals whose parent is still open
    bare: list[int] = []  # entries that no interval holds yet
    lefts = left.tolist()
    for i, now in enumerate([*lcp[1:].tolist(), 0]):
        begin, entry = i, lefts[i]
        bare.append(i)
        while depth and depth[-1] >= now:
            d, s, k = depth.pop(), first.pop(), kind.pop()
            begin, entry = s, k if k == entry and k > 0 else mixed
            if d == now:
                break
            if entry == mixed:
                me = len(found)
                found.append((d, s, i - s + 1))
                parent.append(-1)
                while bare and bare[-1] >= s:
                    longest[bare.pop()] = me
                while loose and found[loose[-1]][1] >= s:
                    parent[loose.pop()] = me
                loose.append(me)
        if now >= least:
            depth.append(now)
            first.append(begin)
            kind.append(entry)
        else:
            bare.clear()
            loose.clear()
    length, begins, sizes = np.array(found, dtype=np.int64).reshape(-1, 3).T
    return length, begins, sizes, np.array(parent, dtype=np.int64), np.array(longest, dtype=np.int64)


def _intervals(min_tokens: int):
    def solve(regions: dict[tuple[int, int], bytes], refs: list[pa.RecordBatch]) -> pa.RecordBatch | None:
        names = sorted(regions)
        blobs = [np.frombuffer(regions[k], dtype="u4") for k in names]
        offsets = np.r_[0, np.cumsum([len(x) for x in blobs])]
        levels = suffix_ranks(np.concatenate(blobs), offsets)
        row_end = np.repeat(offsets[1:], np.diff(offsets))
        base = {k: int(o) - k[1] for k, o in zip(names, offsets[:-1].tolist(), strict=True)}
        t = pa.Table.from_batches(refs)
        doc, region, pos, left, window = (t[c].to_numpy() for c in ("a", "region", "pos", "left", "window"))
        kinds, inverse = np.unique(np.stack([doc, region]), axis=1, return_inverse=True)
        shift = np.array([base[int(d), int(r)] for d, r in kinds.T])
        place = pos + shift[inverse.ravel()]
        # entries of one window stand together in the suffix array; by window first, they are numbered within it
        order = np.lexsort((levels[-1][place], window))
        doc, pos, left, place, window = doc[order], pos[order], left[order], place[order], window[order]
        lcp = np.zeros(len(place), dtype=np.int64)
        lcp[1:] = np.where(window[1:] == window[:-1], common_prefix(levels, row_end, place[:-1], place[1:]), 0)
        length, first, n, parent, longest = closed_intervals(lcp, left, min_tokens)
        held = np.flatnonzero(longest >= 0)
        if not len(held):
            return None
        starts, sizes = runs(window)
        number = np.arange(len(window)) - np.repeat(starts, sizes)
        by = np.lexsort((-n, first))
        above = np.where(parent >= 0, length[np.maximum(parent, 0)], 0)[by]
        of_entry = np.searchsorted(first[by], np.r_[held, len(window)])
        node = pa.StructArray.from_arrays([pa.array(length[by].astype(np.int32)), pa.array(n[by].astype(np.int32)), pa.array(above.astype(np.int32), mask=above == 0)], names=["n_tokens", "n_occurrences", "parent_tokens"])
        best = longest[held]
        cols = [window[held], number[held].astype(np.int32), doc[held], pos[held].astype(np.int32), length[best].astype(np.int32), n[best].astype(np.int32)]
        return pa.record_batch([*map(pa.array, cols), pa.ListArray.from_arrays(pa.array(of_entry.astype(np.int32)), node)], names=NAMES)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        regions: dict[tuple[int, int], bytes] = {}
        refs: list[pa.RecordBatch] = []
        size, now = 0, None
        for batch in batches:
            groups = np.array([hash((a, b)) for a, b in zip(batch["owner"].to_pylist(), batch["part"].to_pylist(), strict=True)])
            cuts = np.r_[0, np.flatnonzero(groups[1:] != groups[:-1]) + 1, batch.num_rows]
            for a, b in zip(cuts[:-1].tolist(), cuts[1:].tolist(), strict=True):
                if groups[a] != now and size > BATCH_TOKENS:
                    if refs:
                        got = solve(regions, refs)
                        if got:
                            yield got
                    regions, refs, size = {}, [], 0
                now = groups[a]
                part = batch.slice(a, b - a)
                is_ref = part["tokens"].is_null()
                for d, r, blob in zip(*(part.filter(pa.compute.invert(is_ref))[c].to_pylist() for c in ("a", "region", "tokens")), strict=True):
                    if (d, r) not in regions:
                        regions[d, r] = blob
                        size += len(blob) // 4
                some = part.filter(is_ref)
                if some.num_rows:
                    refs.append(some.select(["a", "region", "pos", "left", "window"]))
        if refs:
            got = solve(regions, refs)
            if got:
                yield got

    return run


def maximal_repeats(docs: DataFrame, min_tokens: int = MIN_TOKENS, workspace: Workspace | None = None) -> DataFrame:
    """A row for each occurrence of maximal repeats: doc_id and start (token number from 0), with the length and the number of

    occurrences of the longest repeat there.  Occurrences with the same first min_tokens tokens are a family, in which place
    numbers them in suffix order, so that those of any repeat stand one after another.  ``repeats`` has the maximal repeats whose
    list of occurrences begins at this row: one of n_occurrences k has this row and the k - 1 next places of the family, all of them;
    parent_tokens is the length of the repeat around it in the interval tree, null for none.  Thus every repeat has all its
    occurrences, nested repeats share their rows, and the output grows with the occurrences; one list for each repeat would be
    quadratic in groups of near copies.  ``groups`` and ``occurrences`` are these views.
    """
    spark = docs.sparkSession
    ws = workspace or Workspace(spark, "repeats")
    texts = docs.select("doc_id", "text").where("doc_id is not null and text is not null")
    n_bytes = texts.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    n_shards = partitions(spark, n_bytes // 60, SHARD_ENTRIES)
    places = ws.save(exchange(_anchor_entries(texts, n_shards, min_tokens), n_shards).mapInArrow(tidy(_repeated_anchors), "doc_id bigint, places binary"), "places")
    marked = places.groupBy("doc_id").agg(F.collect_list("places").alias("places"))
    schema = "doc_id bigint, region int, left bigint, tokens binary"
    regions = ws.save(texts.join(marked, "doc_id").mapInArrow(tidy(_regions(min_tokens)), schema), "regions")
    ws.drop("places")
    n_tokens = (regions.agg(F.sum(F.octet_length("tokens"))).first()[0] or 0) // 4
    n_shards = partitions(spark, n_tokens, SHARD_ENTRIES)
    starts = ws.save(exchange(_start_entries(regions, n_shards, min_tokens), n_shards).mapInArrow(tidy(_diverse_starts), "owner bigint, window bigint, left bigint, doc_id bigint, region int, pos int"), "starts")
    owners = starts.groupBy("owner").agg(F.ceil(F.count("*") / GROUP_STARTS).cast("int").alias("n_parts"))
    split = starts.join(owners, "owner").withColumn("part", F.pmod("window", F.col("n_parts")).cast("int"))
    wanted = split.select("owner", "part", "doc_id", "region").distinct()
    none = F.lit(None)
    region_rows = wanted.join(regions.dropDuplicates(["doc_id", "region"]), ["doc_id", "region"]).select("owner", "part", F.col("doc_id").alias("a"), "region", none.cast("int").alias("pos"), none.cast("bigint").alias("left"), none.cast("bigint").alias("window"), "tokens")
    ref_rows = split.select("owner", "part", F.col("doc_id").alias("a"), "region", "pos", "left", "window", none.cast("binary").alias("tokens"))
    grouped = region_rows.unionByName(ref_rows).repartition("owner", "part").sortWithinPartitions("owner", "part")
    schema = "family bigint, place int, doc_id bigint, start int, n_tokens int, n_occurrences int, repeats array<struct<n_tokens: int, n_occurrences: int, parent_tokens: int>>"
    return grouped.mapInArrow(tidy(_intervals(min_tokens)), schema)


def groups(found: DataFrame) -> DataFrame:
    """family, place, n_tokens, n_occurrences, parent_tokens: a row for each maximal repeat, the nodes of the interval trees."""
    return found.select("family", "place", F.explode("repeats").alias("r")).select("family", "place", "r.*")


def occurrences(found: DataFrame) -> DataFrame:
    """family, place, n_tokens (a repeat), doc_id, start: every occurrence of every repeat, which can be quadratic in the input."""
    at = F.explode(F.sequence("place", F.col("place") + F.col("n_occurrences") - 1)).alias("at")
    listed = groups(found).select("family", "place", "n_tokens", at)
    return listed.join(found.select("family", F.col("place").alias("at"), "doc_id", "start"), ["family", "at"]).drop("at")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return maximal_repeats(table(spark, sf_dir, "documents"))
