"""64-bit hashes of all words of a column of texts, by numpy over the column's bytes.

A word's hash is its polynomial over the bytes (A-Z as a-z), modulo 2**64, then mixed; powers are taken out by the inverse
of the base, so one running sum serves all words of a slice. The hash is a fixed function: every process gives the same.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np

BASE = 0x9E3779B97F4A7C15 | 1
INVERSE = pow(BASE, -1, 1 << 64)
SLICE = 1 << 20
_LOWER = np.arange(256, dtype=np.uint64)
_LOWER[65:91] += 32
_LOWER += 1
_WORD = np.ones(256, dtype=bool)
_WORD[[32, 9, 10, 11, 12, 13]] = False
_POWERS: list[np.ndarray] = [np.ones(1, np.uint64), np.ones(1, np.uint64)]


def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    if len(_POWERS[0]) < n:
        for i, base in enumerate((BASE, INVERSE)):
            p = np.full(n, base, dtype=np.uint64)
            p[0] = 1
            _POWERS[i] = np.multiply.accumulate(p)
    return _POWERS[0][:n], _POWERS[1][:n]


def mix(x: np.ndarray) -> np.ndarray:
    """The finaliser of splitmix64: a bijection."""
    x = x.astype(np.uint64, copy=True)
    x ^= x >> np.uint64(30)
    x *= np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    return x


def _slice(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of the words, and how many each text has."""
    n = len(data)
    counts = np.zeros(len(offsets) - 1, dtype=np.int64)
    if not n:
        return np.zeros(0, np.uint64), counts
    inside = _WORD[data]
    begins, ends = np.ones(n, bool), np.ones(n, bool)
    begins[1:], ends[:-1] = ~inside[:-1], ~inside[1:]
    full = np.flatnonzero(np.diff(offsets) > 0)
    begins[offsets[full]] = True
    ends[offsets[full + 1] - 1] = True
    s, e = np.flatnonzero(begins & inside), np.flatnonzero(ends & inside) + 1
    up, down = _powers(n)
    total = np.zeros(n + 1, np.uint64)
    np.cumsum(_LOWER[data] * up, out=total[1:])
    h = mix((total[e] - total[s]) * down[s] + (e - s).astype(np.uint64))
    counts += np.bincount(np.searchsorted(offsets, s, "right") - 1, minlength=len(counts))
    return h, counts


def word_hashes(texts) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
    """For slices of an Arrow string array (null as empty): first row, hashes of all its words in order, words of each row."""
    import pyarrow as pa

    col = texts.cast(pa.large_string()).fill_null("")
    buffers = col.buffers()
    offsets = np.frombuffer(buffers[1], np.int64)[col.offset : col.offset + len(col) + 1]
    data = np.frombuffer(buffers[2], np.uint8) if buffers[2] is not None else np.zeros(0, np.uint8)
    at = 0
    while at < len(col):
        # as many rows as fit a slice, one at least
        to = max(at + 1, int(np.searchsorted(offsets, offsets[at] + SLICE, "right")) - 1)
        to = min(to, len(col))
        h, counts = _slice(data[offsets[at] : offsets[to]], offsets[at : to + 1] - offsets[at])
        yield at, h, counts
        at = to
