"""Vectorised text hashing on Arrow buffers: words, n-grams and per-document sums without a Python loop over words.

A word's hash is a polynomial over its bytes modulo 2**64, taken from prefix sums, so the cost is a few numpy passes over the bytes.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

CHUNK = 1 << 20  # bytes of text handled at once; one longer document is a chunk of its own
_B = np.uint64(0x9E3779B97F4A7C15)
_BI = np.uint64(pow(0x9E3779B97F4A7C15, -1, 1 << 64))
_pow = [np.ones(1, np.uint64), np.ones(1, np.uint64)]

SPACE, WORD, OTHER = 0, 1, 2
CLASS = np.full(256, OTHER, np.uint8)
CLASS[[9, 10, 11, 12, 13, 28, 29, 30, 31, 32]] = SPACE
for _a, _z in ((48, 57), (65, 90), (97, 122), (128, 255)):
    CLASS[_a : _z + 1] = WORD
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32


def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    if len(_pow[0]) < n + 1:
        size = 1 << n.bit_length()
        for k, base in enumerate((_B, _BI)):
            x = np.full(size + 1, base, np.uint64)
            x[0] = 1
            _pow[k] = np.multiply.accumulate(x)
    return _pow[0], _pow[1]


def mix(x: np.ndarray, salt: int = 0) -> np.ndarray:
    """A 64-bit finaliser (the public splitmix step)."""
    with np.errstate(over="ignore"):
        x = x + np.uint64((0x9E3779B97F4A7C15 * (salt + 1)) & ((1 << 64) - 1))
        x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
        x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
        return x ^ (x >> np.uint64(31))


def chunks(texts: pa.Array) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
    """(first row, bytes, offsets of each text in them and the end) of pieces of about CHUNK bytes; null counts as empty."""
    if isinstance(texts, pa.ChunkedArray):
        texts = texts.combine_chunks()
    if texts.null_count:
        texts = texts.fill_null("")
    n = len(texts)
    if not n:
        return
    kind = np.int64 if pa.types.is_large_string(texts.type) else np.int32
    offsets = np.frombuffer(texts.buffers()[1], kind)[texts.offset : texts.offset + n + 1].astype(np.int64)
    data = np.frombuffer(texts.buffers()[2], np.uint8) if texts.buffers()[2] else np.zeros(0, np.uint8)
    i = 0
    while i < n:
        j = max(i + 1, int(np.searchsorted(offsets, offsets[i] + CHUNK, "right")) - 1)
        yield i, data[offsets[i] : offsets[j]], offsets[i : j + 1] - offsets[i]
        i = j


def lowered(data: np.ndarray) -> np.ndarray:
    """ASCII and two-byte Latin letters in lower case (other scripts stay)."""
    out = LOWER[data]
    lead = np.flatnonzero(data[:-1] == 0xC3) + 1
    second = data[lead]
    out[lead[(second >= 0x80) & (second <= 0x9E) & (second != 0x97)]] += 32
    return out


def words(data: np.ndarray, offsets: np.ndarray, punctuation: bool, lower: bool) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(hash, start, end, row) of every word; with punctuation, runs of other signs are words too."""
    if not len(data):
        return np.zeros(0, np.uint64), *(np.zeros(0, np.int64) for _ in range(3))
    kind = CLASS[data]
    if not punctuation:
        kind = np.where(kind == OTHER, np.uint8(SPACE), kind)
    cut = np.empty(len(data), bool)
    cut[0] = True
    np.not_equal(kind[1:], kind[:-1], out=cut[1:])
    inner = offsets[1:-1]
    cut[inner[inner < len(data)]] = True
    start = np.flatnonzero(cut)
    end = np.append(start[1:], len(data))
    use = kind[start] != SPACE
    start, end = start[use], end[use]
    return span_hashes(lowered(data) if lower else data, start, end), start, end, np.searchsorted(offsets, start, "right") - 1


def span_hashes(data: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    up, down = _powers(len(data))
    with np.errstate(over="ignore"):
        sums = np.zeros(len(data) + 1, np.uint64)
        np.cumsum((data.astype(np.uint64) + np.uint64(1)) * up[: len(data)], out=sums[1:])
        return mix((sums[end] - sums[start]) * down[start])


def row_bounds(row: np.ndarray, n: int) -> np.ndarray:
    """n + 1 positions: items of row r are at [b[r], b[r + 1])."""
    return np.searchsorted(row, np.arange(n + 1))


def row_sums(values: np.ndarray, bounds: np.ndarray) -> np.ndarray:
    total = np.concatenate([np.zeros(1, values.dtype), np.cumsum(values)])
    return total[bounds[1:]] - total[bounds[:-1]]


def shingles(data: np.ndarray, offsets: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    """(hash, row), sorted by both and distinct: the set of word n-grams of every text. A text of fewer than n words, but not none,
    has one shingle of all its words."""
    rows = len(offsets) - 1
    h, _, _, row = words(data, offsets, punctuation=False, lower=True)
    bounds = row_bounds(row, rows)
    count = np.diff(bounds)
    with np.errstate(over="ignore"):
        grams = np.zeros(max(0, len(h)), np.uint64)
        for k in range(n):
            grams[: len(h) - k] = mix(grams[: len(h) - k] * np.uint64(3) + h[k:], k)
        whole = np.flatnonzero((row_position(row, bounds) + n) <= count[row]) if len(row) else np.zeros(0, np.int64)
        g, r = grams[whole], row[whole]
        short = np.flatnonzero((count > 0) & (count < n))
        if len(short):
            one = np.array([_fold(h[bounds[s] : bounds[s + 1]]) for s in short], np.uint64)
            g, r = np.concatenate([g, one]), np.concatenate([r, short])
    order = np.lexsort((g, r))
    g, r = g[order], r[order]
    if len(g):
        new = np.empty(len(g), bool)
        new[0] = True
        new[1:] = (g[1:] != g[:-1]) | (r[1:] != r[:-1])
        g, r = g[new], r[new]
    return g, r


def _fold(h: np.ndarray) -> int:
    x = np.zeros(1, np.uint64)
    with np.errstate(over="ignore"):
        for k in range(len(h)):
            x = mix(x * np.uint64(3) + h[k : k + 1], k)
    return int(x[0])


def row_position(row: np.ndarray, bounds: np.ndarray) -> np.ndarray:
    return np.arange(len(row)) - bounds[row]
