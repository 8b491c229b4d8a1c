"""Vectorised word hashing over Arrow text columns.

Words are the runs of bytes outside 0x20 and 0x09-0x0D after lower-casing A-Z only; the hash of
a word is a polynomial over its bytes modulo 2**64, finished with a bit mixer. Texts are taken in
slices of a bounded number of bytes, cut at white space, so that a very long text needs little
more memory than its word hashes.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa

U = np.uint64
_SPACE = np.zeros(256, dtype=bool)
_SPACE[[0x20, *range(0x09, 0x0E)]] = True
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
_BASE = U(0x9E6C63D0676A9A99)
_SLICE = 1 << 18
_POWERS = np.ones(1, dtype=U)


def mix(x: np.ndarray) -> np.ndarray:
    """Bijective 64-bit finaliser (xor-shift-multiply)."""
    x = x ^ (x >> U(30))
    x = x * U(0xBF58476D1CE4E5B9)
    x ^= x >> U(27)
    x *= U(0x94D049BB133111EB)
    x ^= x >> U(31)
    return x


def _powers(n: int) -> np.ndarray:
    global _POWERS
    if len(_POWERS) < n:
        size = max(n, 64, 2 * len(_POWERS))
        steps = np.full(size, _BASE, dtype=U)
        steps[0] = U(1)
        _POWERS = np.cumprod(steps, dtype=U)
    return _POWERS


def text_buffers(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Bytes and the n+1 offsets of a string column; nulls must have been replaced before."""
    column = column.cast(pa.large_string()) if not pa.types.is_large_string(column.type) else column
    if column.null_count:
        column = column.fill_null("")
    _, offs, data = column.buffers()
    offsets = np.frombuffer(offs, dtype=np.int64)[column.offset : column.offset + len(column) + 1] if len(column) else np.zeros(1, np.int64)
    raw = np.frombuffer(data, dtype=np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    lo, hi = int(offsets[0]), int(offsets[-1])
    return raw[lo:hi], offsets - lo


def _slices(data: np.ndarray, offsets: np.ndarray):
    """Bounds of slices that end at a text's end or at white space."""
    at, n = 0, len(data)
    while at < n:
        end = min(n, at + _SLICE)
        if end < n:
            k = int(np.searchsorted(offsets, end, side="right")) - 1
            if offsets[k] > at:
                end = int(offsets[k])
            else:
                stop = int(offsets[k + 1])
                while end < stop:
                    gaps = np.flatnonzero(_SPACE[data[end : min(stop, end + _SLICE)]])
                    if len(gaps):
                        end += int(gaps[0])
                        break
                    end = min(stop, end + _SLICE)
        yield at, end
        at = end


def hash_words(data: np.ndarray, offsets: np.ndarray, prefix: int | None = None) -> tuple[np.ndarray, ...]:
    """(hash of every word of every text, number of words of each text).

    With ``prefix``, also a hash of each word's first bytes, in one pass.
    """
    hashes, heads, starts = [], [], []
    for lo, hi in _slices(data, offsets):
        raw = data[lo:hi]
        word = ~_SPACE[raw]
        cuts = offsets[(offsets > lo) & (offsets < hi)] - lo
        first = word.copy()
        first[1:] &= ~word[:-1]
        first[cuts] = word[cuts]
        begin = np.flatnonzero(first)
        if not len(begin):
            continue
        kept = _LOWER[raw[word]]
        at = np.cumsum(word, dtype=np.int64)[begin] - 1
        inside = np.arange(len(kept), dtype=np.int64) - np.repeat(at, np.diff(np.append(at, len(kept))))
        value = (kept.astype(U) + U(1)) * _powers(int(inside.max()) + 1)[inside]
        hashes.append(mix(np.add.reduceat(value, at)))
        if prefix is not None:
            value[inside >= prefix] = U(0)
            heads.append(mix(np.add.reduceat(value, at)))
        starts.append(begin + lo)
    none = np.zeros(0, U)
    begin = np.concatenate(starts) if starts else np.zeros(0, np.int64)
    found = (np.concatenate(hashes) if hashes else none, np.diff(np.searchsorted(begin, offsets)))
    return found if prefix is None else (*found, np.concatenate(heads) if heads else none)


def column_words(column: pa.Array, step_bytes: int = 1 << 22, prefix: int | None = None):
    """For blocks of rows of a text column: (first row, hashes, words per row), and hashes of beginnings with ``prefix``."""
    data, offsets = text_buffers(column)
    row, n = 0, len(offsets) - 1
    while row < n:
        end = max(row + 1, int(np.searchsorted(offsets, offsets[row] + step_bytes, side="right")) - 1)
        part = offsets[row : end + 1]
        yield row, *hash_words(data[part[0] : part[-1]], part - part[0], prefix)
        row = end


_STEPS = mix(np.arange(1, 65, dtype=U)) | U(1)


def shingle_hashes(words: np.ndarray, k: int) -> np.ndarray:
    """Hash of each window of k word hashes (of one text, or over texts: mask the borders)."""
    n = len(words) - k + 1
    if n <= 0:
        return np.zeros(0, U)
    out = words[:n] * _STEPS[0]
    for j in range(1, k):
        out += words[j : j + n] * _STEPS[j]
    return mix(out)


def shingle_set(words: np.ndarray, k: int) -> np.ndarray:
    """Sorted distinct k-word shingles of one text; the whole sequence as one if it is shorter."""
    if not len(words):
        return np.zeros(0, U)
    return sorted_distinct(shingle_hashes(words, min(k, len(words))))


def sorted_distinct(values: np.ndarray) -> np.ndarray:
    values = np.sort(values)
    if len(values) > 1:
        values = values[np.append(True, values[1:] != values[:-1])]
    return values
