"""Vectorised tokenising and hashing of Arrow text batches.

A *token* is a maximal run of ASCII letters, ASCII digits and non-ASCII
characters of the lower-cased text; everything else separates.  Tokens are
represented by 64-bit hashes computed for a whole batch at once (prefix sums of
a byte polynomial modulo 2**64, then a bit mixer), so no Python-level loop ever
touches a word.  Null text counts as empty text.  The hashes depend on nothing
but the bytes, hence agree between tasks, sessions and machines.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

U64 = np.uint64
#: Bytes of text that one vectorised step handles; longer texts make longer steps, never cut ones.
STEP_BYTES = 1 << 20

_rng = np.random.Generator(np.random.PCG64(20240229))
BYTE_CODE = _rng.integers(1, 2**63, 256, dtype=np.uint64) | U64(1)
IS_WORD = np.zeros(256, dtype=bool)
IS_WORD[ord("0") : ord("9") + 1] = True
IS_WORD[ord("a") : ord("z") + 1] = True
IS_WORD[ord("A") : ord("Z") + 1] = True
IS_WORD[128:] = True

_BASE = 0x9E3779B97F4A7C15 | 1
_BASE_INV = pow(_BASE, -1, 2**64)
_TOKEN_BASE = 0xC2B2AE3D27D4EB4F | 1
_TOKEN_BASE_INV = pow(_TOKEN_BASE, -1, 2**64)
_tables: dict[int, np.ndarray] = {}


def powers(base: int, n: int) -> np.ndarray:
    """base**0 .. base**(n-1) modulo 2**64, kept between calls while small."""
    have = _tables.get(base)
    if have is None or len(have) < n:
        size = max(n, 1 << 16)
        have = np.full(size, U64(base), dtype=np.uint64)
        have[0] = 1
        np.multiply.accumulate(have, out=have)
        if size <= 4 << 20:
            _tables[base] = have
    return have[:n]


def mix(h: np.ndarray) -> np.ndarray:
    """Bijective 64-bit finaliser."""
    h = h ^ (h >> U64(30))
    h = h * U64(0xBF58476D1CE4E5B9)
    h ^= h >> U64(27)
    h *= U64(0x94D049BB133111EB)
    h ^= h >> U64(31)
    return h


def flat_bytes(texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Bytes of all values, and the n+1 offsets into them."""
    if isinstance(texts, pa.ChunkedArray):
        texts = texts.combine_chunks()
    texts = texts.cast(pa.large_string()) if not pa.types.is_large_string(texts.type) else texts
    if texts.null_count:
        texts = pc.fill_null(texts, "")
    n = len(texts)
    if n == 0:
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    _, offs, data = texts.buffers()
    offsets = np.frombuffer(offs, dtype=np.int64)[texts.offset : texts.offset + n + 1]
    raw = np.frombuffer(data, dtype=np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    return raw[offsets[0] : offsets[-1]], offsets - offsets[0]


def lower(texts: pa.Array) -> pa.Array:
    return pc.utf8_lower(texts.cast(pa.large_string()))


def steps(batch: pa.RecordBatch, column: str, step_bytes: int = STEP_BYTES) -> Iterator[pa.RecordBatch]:
    """Slices of a batch that hold about step_bytes of the text column, a row at least."""
    if batch.num_rows == 0:
        return
    sizes = pc.fill_null(pc.binary_length(batch.column(column)), 0).to_numpy(zero_copy_only=False).astype(np.int64)
    ends = np.cumsum(sizes)
    at = 0
    while at < batch.num_rows:
        before = ends[at - 1] if at else 0
        to = max(at + 1, int(np.searchsorted(ends, before + step_bytes, side="right")))
        yield batch.slice(at, to - at)
        at = to


class Tokens:
    """Tokens of a batch of texts: hash and byte span each, grouped by row through ``offsets``."""

    __slots__ = ("hashes", "starts", "ends", "offsets", "data", "byte_offsets")

    def __init__(self, texts: pa.Array, fold_case: bool = True) -> None:
        data, byte_offsets = flat_bytes(lower(texts) if fold_case else texts)
        self.data, self.byte_offsets = data, byte_offsets
        n = len(data)
        word = IS_WORD[data]
        first = word.copy()
        last = word.copy()
        if n:
            first[1:] &= ~word[:-1]
            last[:-1] &= ~word[1:]
            cuts = byte_offsets[1:-1]
            cuts = cuts[(cuts > 0) & (cuts < n)]
            first[cuts] |= word[cuts]
            last[cuts - 1] |= word[cuts - 1]
        self.starts = np.flatnonzero(first)
        self.ends = np.flatnonzero(last) + 1
        sums = np.zeros(n + 1, dtype=np.uint64)
        if n:
            np.cumsum(BYTE_CODE[data] * powers(_BASE, n), out=sums[1:])
        h = (sums[self.ends] - sums[self.starts]) * powers(_BASE_INV, n + 1)[self.starts]
        self.hashes = mix(h + (self.ends - self.starts).astype(np.uint64))
        self.offsets = np.searchsorted(self.starts, byte_offsets)

    @property
    def counts(self) -> np.ndarray:
        return np.diff(self.offsets)

    def rows(self) -> np.ndarray:
        """Row number of each token."""
        return np.repeat(np.arange(len(self.offsets) - 1), self.counts)

    def word(self, i: int) -> bytes:
        return self.data[self.starts[i] : self.ends[i]].tobytes()


def window_hashes(tokens: np.ndarray, offsets: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all windows of n tokens that stay within a row, and the position at which each starts."""
    total = len(tokens)
    if total < n:
        return np.zeros(0, np.uint64), np.zeros(0, np.int64)
    if n <= 8:
        step = U64(_TOKEN_BASE)
        h = tokens[: total - n + 1].copy()
        for k in range(1, n):
            h *= step
            h += tokens[k : total - n + 1 + k]
    else:
        sums = np.zeros(total + 1, dtype=np.uint64)
        np.cumsum(tokens * powers(_TOKEN_BASE, total), out=sums[1:])
        h = (sums[n:] - sums[:-n]) * powers(_TOKEN_BASE_INV, total - n + 1)
    ends = np.repeat(offsets[1:], np.diff(offsets))
    at = np.flatnonzero(np.arange(total - n + 1) + n <= ends[: total - n + 1])
    return mix(h[at]), at


def row_of(positions: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    """Row that each token position belongs to."""
    return np.searchsorted(offsets, positions, side="right") - 1


def signed(h: np.ndarray) -> np.ndarray:
    """The same 64 bits as a signed number, the only kind that Spark has."""
    return h.view(np.int64)
