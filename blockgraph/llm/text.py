"""Vectorised text kernels over Arrow string columns.

Words are maximal runs of bytes outside ``\\x20`` and ``\\x09-\\x0D``; A-Z may be folded to
a-z.  Every word gets a 64-bit hash from prefix sums of a polynomial over byte codes, so the
cost is a few passes over the raw bytes and never a Python call per word.  Work is done in
slices of at most ``SLICE`` bytes (one longer document forms its own slice and is cut at white
space), which bounds memory whatever the length of a text.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

SLICE = 1 << 20
_ODD = np.uint64(0x9E3779B97F4A7C15)


def mix(x: np.ndarray) -> np.ndarray:
    """64-bit finaliser: every output bit depends on every input bit."""
    x = x ^ (x >> np.uint64(30))
    x = x * np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    return x


def stream(seed: int, n: int) -> np.ndarray:
    """n pseudo-random 64-bit words, the same on every machine."""
    base = (seed * 0x9E3779B97F4A7C15 + 0x1234567) % (1 << 64)
    return mix(np.uint64(base) + np.arange(1, n + 1, dtype=np.uint64) * _ODD)


_SPACE = np.zeros(256, dtype=bool)
_SPACE[[0x20, *range(0x09, 0x0E)]] = True
_BREAK = _SPACE.copy()
_BREAK[[*range(0x21, 0x30), *range(0x3A, 0x41), *range(0x5B, 0x61), *range(0x7B, 0x7F)]] = True
_CODE = stream(11, 256) | np.uint64(1)
_FOLDED = _CODE.copy()
_FOLDED[65:91] = _CODE[97:123]
_BASE = 0xD6E8FEB86659FD93
_BASE_INV = pow(_BASE, -1, 1 << 64)
_STEP = stream(17, 64) | np.uint64(1)


class _Powers:
    up = np.ones(1, dtype=np.uint64)
    down = np.ones(1, dtype=np.uint64)

    @classmethod
    def upto(cls, n: int) -> tuple[np.ndarray, np.ndarray]:
        if len(cls.up) < n:
            size = max(n, SLICE + 1)
            one = np.ones(size, dtype=np.uint64)
            for name, base in (("up", _BASE), ("down", _BASE_INV)):
                x = one.copy()
                x[1:] = np.uint64(base)
                setattr(cls, name, np.multiply.accumulate(x))
        return cls.up[:n], cls.down[:n]


def utf8(column: pa.Array | pa.ChunkedArray) -> tuple[np.ndarray, np.ndarray]:
    """Bytes of a string column and the offsets of its rows; a null row is empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if column.null_count:
        column = column.fill_null("" if pa.types.is_string(column.type) or pa.types.is_large_string(column.type) else b"")
    wide = pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type)
    _, offsets, data = column.buffers()
    n = len(column)
    if n == 0 or data is None:
        return np.zeros(0, dtype=np.uint8), np.zeros(n + 1, dtype=np.int64)
    off = np.frombuffer(offsets, dtype=np.int64 if wide else np.int32)[column.offset : column.offset + n + 1].astype(np.int64)
    return np.frombuffer(data, dtype=np.uint8)[off[0] : off[-1]], off - off[0]


def slices(offsets: np.ndarray, limit: int = SLICE) -> Iterator[tuple[int, int]]:
    """Runs of rows of at most ``limit`` bytes, one row at least."""
    i, n = 0, len(offsets) - 1
    while i < n:
        j = int(np.searchsorted(offsets, offsets[i] + limit, side="right")) - 1
        j = min(n, max(j, i + 1))
        yield i, j
        i = j


def _segment(data: np.ndarray, bounds: np.ndarray, code: np.ndarray, gap: np.ndarray = _SPACE, prefixes: tuple[int, ...] = ()) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Word hashes, starts and ends in a slice; no word crosses one of ``bounds``.

    With ``prefixes`` the hashes are a matrix: the word, then its first so many bytes (the
    whole word again where it is shorter).
    """
    n = len(data)
    if n == 0:
        return np.zeros((0, 1 + len(prefixes)) if prefixes else 0, np.uint64), np.zeros(0, np.int64), np.zeros(0, np.int64)
    space = gap[data]
    before = np.empty(n, dtype=bool)
    before[0] = True
    before[1:] = space[:-1]
    after = np.empty(n, dtype=bool)
    after[-1] = True
    after[:-1] = space[1:]
    inner = bounds[(bounds > 0) & (bounds < n)]
    before[inner] = True
    after[inner - 1] = True
    word = ~space
    starts = np.flatnonzero(word & before)
    ends = np.flatnonzero(word & after) + 1
    up, down = _Powers.upto(n)
    total = np.empty(n + 1, dtype=np.uint64)
    total[0] = 0
    np.cumsum(code[data] * up, out=total[1:])
    whole = mix((total[ends] - total[starts]) * down[starts])
    if prefixes:
        heads = [mix((total[np.minimum(starts + m, ends)] - total[starts]) * down[starts] ^ _STEP[m]) for m in prefixes]
        whole = np.stack([whole, *heads], axis=1)
    return whole, starts, ends


def wide_stops(data: np.ndarray) -> np.ndarray:
    """Byte positions after the full-width full stop, exclamation and question mark."""
    lead = np.flatnonzero((data == 0xE3) | (data == 0xEF))
    lead = lead[lead + 2 < len(data)]
    a, b, c = data[lead], data[lead + 1], data[lead + 2]
    return lead[((a == 0xE3) & (b == 0x80) & (c == 0x82)) | ((a == 0xEF) & (b == 0xBC) & ((c == 0x81) | (c == 0x9F)))] + 3


def words(data: np.ndarray, offsets: np.ndarray, fold: bool = True, punctuation: bool = False, prefixes: tuple[int, ...] = (), breaks: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Word hashes of rows, row offsets into them, and byte starts and ends.

    A row longer than a slice is cut at white space; a word longer than a slice stays whole.
    punctuation: ASCII punctuation ends a word as well.  breaks: sorted byte positions that no
    word crosses.
    """
    code = _FOLDED if fold else _CODE
    gap = _BREAK if punctuation else _SPACE
    hashes, begins, finishes = [], [], []
    none = np.zeros(0, np.int64)

    def inside(a: int, b: int) -> np.ndarray:
        return none if breaks is None else breaks[np.searchsorted(breaks, a, side="right") : np.searchsorted(breaks, b)] - a

    for i, j in slices(offsets):
        lo, hi = int(offsets[i]), int(offsets[j])
        if hi - lo <= 2 * SLICE or j - i > 1:
            h, s, e = _segment(data[lo:hi], np.concatenate([offsets[i : j + 1] - lo, inside(lo, hi)]), code, gap, prefixes)
            hashes.append(h), begins.append(s + lo), finishes.append(e + lo)
            continue
        at = lo
        while at < hi:
            to, width = hi, SLICE
            while hi - at > width:
                gaps = np.flatnonzero(gap[data[at : at + width]])
                if len(gaps):
                    to = at + int(gaps[-1]) + 1
                    break
                width *= 2
            h, s, e = _segment(data[at:to], inside(at, to), code, gap, prefixes)
            hashes.append(h), begins.append(s + at), finishes.append(e + at)
            at = to
    if not hashes:
        return np.zeros((0, 1 + len(prefixes)) if prefixes else 0, np.uint64), np.zeros(len(offsets), np.int64), np.zeros(0, np.int64), np.zeros(0, np.int64)
    starts = np.concatenate(begins)
    return np.concatenate(hashes), np.searchsorted(starts, offsets), starts, np.concatenate(finishes)


def shingles(hashes: np.ndarray, rows: np.ndarray, size: int) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of every run of ``size`` words within a row, and row offsets.

    A row with fewer words (but some) has one shingle: its whole sequence.  A row without
    words has none.
    """
    counts = np.diff(rows)
    n = len(hashes)
    out_counts = np.where(counts >= size, counts - size + 1, (counts > 0).astype(np.int64))
    offsets = np.concatenate([[0], np.cumsum(out_counts)]).astype(np.int64)
    out = np.empty(int(offsets[-1]), dtype=np.uint64)
    long_rows = counts >= size
    if long_rows.any():
        total = np.zeros(n - size + 1, dtype=np.uint64)
        for j in range(size):
            total += hashes[j : n - size + 1 + j] * _STEP[j]
        row_of = np.repeat(np.flatnonzero(long_rows), out_counts[long_rows])
        within = np.arange(len(row_of)) - np.repeat(np.concatenate([[0], np.cumsum(out_counts[long_rows])])[:-1], out_counts[long_rows])
        out[offsets[row_of] + within] = mix(total[rows[row_of] + within])
    for r in np.flatnonzero((counts > 0) & ~long_rows):
        run = hashes[rows[r] : rows[r + 1]]
        out[offsets[r]] = mix(np.uint64(len(run)) + (run * _STEP[: len(run)]).sum(keepdims=True, dtype=np.uint64))[0]
    return out, offsets


def shingle_sets(column: pa.Array, size: int, fold: bool = True) -> Iterator[np.ndarray]:
    """Per row the sorted distinct shingle hashes of the whole text."""
    data, offsets = utf8(column)
    for i, j in slices(offsets):
        lo, hi = int(offsets[i]), int(offsets[j])
        h, rows, _, _ = words(data[lo:hi], offsets[i : j + 1] - lo, fold)
        s, at = shingles(h, rows, size)
        for r in range(j - i):
            yield np.unique(s[at[r] : at[r + 1]])


def row_sum(values: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    """Sum of each row's run of values; 0 for an empty run."""
    total = np.concatenate([[0.0], np.cumsum(values, dtype=np.float64)])
    return total[offsets[1:]] - total[offsets[:-1]]


def pieces(batch: pa.RecordBatch, column: str, limit: int = 8 * SLICE) -> Iterator[pa.RecordBatch]:
    """Row ranges of a batch whose texts hold at most ``limit`` bytes, one row at least."""
    _, offsets = utf8(batch.column(batch.schema.get_field_index(column)))
    for i, j in slices(offsets, limit):
        yield batch.slice(i, j - i)
