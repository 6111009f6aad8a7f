"""Whole columns of text as byte arrays: words, their hashes and word shingles by array operations.

Words are maximal runs of bytes other than ``[\\x20\\x09-\\x0D]``; all of these are ASCII, so cutting UTF-8 at them is
safe. Hashes are polynomial over a table of random words, modulo 2**64, and mixed; equal words have equal hashes in
every process.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np

U = np.uint64
_RNG = np.random.default_rng(20240917)
BYTE_WORD = _RNG.integers(1, 1 << 63, 256, dtype=np.uint64) * U(2) + U(1)
BASE = U(0x9E3779B97F4A7C15)
INVERSE = U(pow(0x9E3779B97F4A7C15, -1, 1 << 64))
_POWERS: dict[str, np.ndarray] = {}


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective mixer of 64 bits."""
    x = x ^ (x >> U(30))
    x = x * U(0xBF58476D1CE4E5B9)
    x = x ^ (x >> U(27))
    x = x * U(0x94D049BB133111EB)
    return x ^ (x >> U(31))


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """base**k and base**-k for k < n."""
    if len(_POWERS.get("up", ())) < n:
        size = 1 << max(16, int(n - 1).bit_length())
        if size > 1 << 23:
            size = n
        _POWERS["up"], _POWERS["down"] = (np.concatenate(([U(1)], np.full(size - 1, b, np.uint64))).cumprod(dtype=np.uint64) for b in (BASE, INVERSE))
    return _POWERS["up"][:n], _POWERS["down"][:n]


def slices(offsets: np.ndarray, limit: int = 2_000_000, most: int = 1 << 14) -> Iterator[tuple[int, int]]:
    """Ranges of documents of about ``limit`` bytes together, ``most`` of them; a longer document comes alone."""
    lo, n = 0, len(offsets) - 1
    while lo < n:
        hi = int(np.searchsorted(offsets, offsets[lo] + limit, side="right")) - 1
        hi = min(max(hi, lo + 1), lo + most, n)
        yield lo, hi
        lo = hi


def text_buffers(column) -> tuple[np.ndarray, np.ndarray]:
    """(bytes, offsets) of an Arrow string column; null texts are empty."""
    import pyarrow as pa
    import pyarrow.compute as pc

    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if column.null_count:
        column = pc.fill_null(column, "")
    wide = pa.types.is_large_string(column.type)
    if not wide and not pa.types.is_string(column.type):
        column = column.cast(pa.string())
    _, offsets, data = column.buffers()
    at = np.frombuffer(offsets, np.int64 if wide else np.int32)[column.offset : column.offset + len(column) + 1].astype(np.int64)
    raw = np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    return raw[at[0] : at[-1]], at - at[0]


_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32


def lower_ascii(raw: np.ndarray) -> np.ndarray:
    return _LOWER[raw]


def blanks(raw: np.ndarray) -> np.ndarray:
    return (raw == 32) | ((raw >= 9) & (raw <= 13))


def word_spans(raw: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts and ends of all words, and the number of words before each document."""
    solid = ~blanks(raw)
    opens = solid.copy()
    opens[1:] &= ~solid[:-1]
    edges = offsets[:-1][(offsets[:-1] < len(raw)) & (offsets[:-1] < offsets[1:])]
    opens[edges] = solid[edges]
    closes = solid.copy()
    closes[:-1] &= ~solid[1:]
    last = edges[edges > 0] - 1
    closes[last] = solid[last]
    if len(raw):
        closes[-1] = solid[-1]
    starts, ends = np.flatnonzero(opens), np.flatnonzero(closes) + 1
    return starts, ends, np.searchsorted(starts, offsets)


def span_hashes(raw: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    up, down = powers(len(raw) + 1)
    sums = np.zeros(len(raw) + 1, np.uint64)
    np.cumsum(BYTE_WORD[raw] * up[:-1], out=sums[1:])
    return mix((sums[ends] - sums[starts]) * down[starts] + (ends - starts).astype(np.uint64) * U(0xC2B2AE3D27D4EB4F))


def long_span_hashes(raw: np.ndarray, starts: np.ndarray, ends: np.ndarray, step: int = 1 << 20) -> np.ndarray:
    """span_hashes of a long buffer in bounded memory; starts ascend."""
    out = np.empty(len(starts), np.uint64)
    lo = 0
    while lo < len(starts):
        hi = max(lo + 1, int(np.searchsorted(starts, starts[lo] + step)))
        a, b = int(starts[lo]), int(ends[lo:hi].max())
        out[lo:hi] = span_hashes(raw[a:b], starts[lo:hi] - a, ends[lo:hi] - a)
        lo = hi
    return out


GRAM_BITS = 48
GRAM_MASK = U((1 << GRAM_BITS) - 1)
#: Bits of a shingle's grade, and documents of one call with grades: doc, grade, one bit to spare and the hash share 64 bits.
GRADE_BITS, GRADED_DOCS = 5, 1 << 10
#: Words are told apart by so many bits where their levels are looked up.
WORD_BITS = 20


def word_cells(words: np.ndarray) -> np.ndarray:
    """Where the levels of hashed words stand."""
    return (words >> U(64 - WORD_BITS)).astype(np.int64)


def shingle_sets(raw: np.ndarray, offsets: np.ndarray, width: int = 5, levels: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """Distinct word shingles of each document (at most 2**15 of them), as sorted hashes of GRAM_BITS bits, and the
    offsets of the documents' sets. A document of fewer words has one shingle, all of them; one without words has
    none. levels: one of each word cell, up to 16; then the hashes stand behind a grade, which grows with the levels of the
    words, and at most GRADED_DOCS documents are taken."""
    raw = lower_ascii(raw)
    starts, ends, first = word_spans(raw, offsets)
    words = span_hashes(raw, starts, ends)
    n_words = np.diff(first)
    n_grams = np.where(n_words >= width, n_words - width + 1, np.minimum(n_words, 1))
    total = int(n_grams.sum())
    doc = np.repeat(np.arange(len(n_words)), n_grams)
    at = np.arange(total) - np.repeat(np.cumsum(n_grams) - n_grams - first[:-1], n_grams)
    grams = np.minimum(n_words, width).astype(np.uint64)[doc]
    short = bool(total) and int(n_words[n_words > 0].min()) < width
    for k in range(width):
        if short:
            on = n_words[doc] > k
            grams[on] += words[at[on] + k] * U(0x9FB21C651E98DF25 + 2 * k * 0x100000001B3)
        else:
            grams += words[at + k] * U(0x9FB21C651E98DF25 + 2 * k * 0x100000001B3)
    keyed = mix(grams) >> U(64 - GRAM_BITS)
    bits = GRAM_BITS
    if levels is not None:
        bits += GRADE_BITS
        upto = np.concatenate(([0], np.cumsum(levels[word_cells(words)], dtype=np.int64)))
        grade = (upto[at + np.minimum(n_words, width)[doc]] - upto[at]) * 3 // 8
        keyed |= np.minimum(grade, (1 << GRADE_BITS) - 1).astype(np.uint64) << U(GRAM_BITS)
    keyed = np.sort(doc.astype(np.uint64) << U(bits) | keyed)
    new = np.ones(total, bool)
    new[1:] = keyed[1:] != keyed[:-1]
    keyed = keyed[new]
    return keyed & U((1 << bits) - 1), np.searchsorted(keyed, np.arange(len(n_words) + 1).astype(np.uint64) << U(bits))


def set_marks(grams: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    """One 64-bit mark of each set (its hashes mixed and summed, with its size); 0 for the empty set."""
    sums = np.concatenate(([U(0)], np.cumsum(mix(grams ^ U(0xA0761D6478BD642F)), dtype=np.uint64)))
    n = np.diff(offsets).astype(np.uint64)
    return np.where(n > 0, mix(sums[offsets[1:]] - sums[offsets[:-1]] + n * BASE), U(0))


class HashRows:
    """A growing map from 64-bit hashes to row numbers, read and extended by whole arrays."""

    def __init__(self, bits: int = 16):
        self._clear(bits)

    def _clear(self, bits: int) -> None:
        self.bits, self.n = bits, 0
        self.keys, self.rows = np.zeros(1 << bits, np.uint64), np.full(1 << bits, -1, np.int32)

    def get(self, keys: np.ndarray) -> np.ndarray:
        mask = (1 << self.bits) - 1
        at = (keys >> U(64 - self.bits)).astype(np.int64)
        out = self.rows[at]
        left = np.flatnonzero((out >= 0) & (self.keys[at] != keys))
        at = at[left]
        while len(left):
            at = (at + 1) & mask
            found = self.rows[at]
            out[left] = found
            on = (found >= 0) & (self.keys[at] != keys[left])
            left, at = left[on], at[on]
        return out

    def put(self, keys: np.ndarray, rows: np.ndarray) -> None:
        """Add distinct keys that are not there yet."""
        if (self.n + len(keys)) * 2 > 1 << self.bits:
            used = self.rows >= 0
            held = self.keys[used], self.rows[used]
            self._clear(int((self.n + len(keys)) * 3).bit_length())
            self.put(*held)
        mask = (1 << self.bits) - 1
        at = (keys >> U(64 - self.bits)).astype(np.int64)
        left = np.arange(len(keys))
        while len(left):
            free = self.rows[at[left]] < 0
            mine = left[free]
            _, first = np.unique(at[mine], return_index=True)
            mine = mine[first]
            self.keys[at[mine]], self.rows[at[mine]] = keys[mine], rows[mine]
            left = left[self.keys[at[left]] != keys[left]]
            at[left] = (at[left] + (self.rows[at[left]] >= 0)) & mask
        self.n += len(keys)
