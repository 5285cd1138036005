"""Hashes of the words of many texts at once, from Arrow's buffers: no Python object per word."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa

from .common import trimmed

U = np.uint64


def lean(run: Callable) -> Callable:
    """run, a function over batches, that gives memory back to the system when its task ends: workers wait on for later tasks."""

    def whole(batches):
        try:
            yield from run(batches)
        finally:
            trimmed()

    return whole


_P = 0x9E3779B97F4A7C15
_P_INV = pow(_P, -1, 2**64)
CHUNK_BYTES = 1 << 19

#: ASCII letters fold to lower case, other ASCII than letters and digits separates words, all bytes over 127 belong to words.
_FOLD = np.array([0 if not chr(b).isalnum() else ord(chr(b).lower()) for b in range(128)] + list(range(128, 256)), np.uint8)


def mixed(x: np.ndarray) -> np.ndarray:
    """A bijective scrambling of 64-bit numbers."""
    x = x ^ (x >> U(30))
    x = x * U(0xBF58476D1CE4E5B9)
    x = x ^ (x >> U(27))
    x = x * U(0x94D049BB133111EB)
    return x ^ (x >> U(31))


_powers: dict[str, np.ndarray] = {}


def _power(n: int, base: int) -> np.ndarray:
    found = _powers.get(str(base))
    if found is None or len(found) < n:
        size = max(n, CHUNK_BYTES + 1)
        found = np.full(size, U(base))
        found[0] = U(1)
        found = np.multiply.accumulate(found)
        if size <= CHUNK_BYTES + 1:
            _powers[str(base)] = found
    return found[:n]


def chunks(column: pa.Array, most: int = CHUNK_BYTES) -> Iterator[tuple[int, int]]:
    """Row ranges of a text column with at most so many bytes each, or of a single longer text."""
    ends = np.frombuffer(column.buffers()[1], np.int32 if pa.types.is_string(column.type) else np.int64)[column.offset : column.offset + len(column) + 1]
    i = 0
    while i < len(column):
        j = max(i + 1, int(np.searchsorted(ends, ends[i] + most, "right")) - 1)
        yield i, min(j, len(column))
        i = j


def words(column: pa.Array, i: int, j: int, fold: np.ndarray = _FOLD) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of the words of texts i..j-1, in order, and where each text's words begin (j-i+1 numbers).

    fold maps each byte to what it counts as, 0 if it parts words.
    """
    kind = np.int32 if pa.types.is_string(column.type) else np.int64
    ends = np.frombuffer(column.buffers()[1], kind)[column.offset + i : column.offset + j + 1].astype(np.int64)
    if not len(ends) or ends[-1] == ends[0]:
        return np.zeros(0, U), np.zeros(j - i + 1, np.int64)
    raw = fold[np.frombuffer(column.buffers()[2], np.uint8)[ends[0] : ends[-1]]]
    ends -= ends[0]
    word = raw != 0
    first = word.copy()
    first[1:] &= ~word[:-1]
    last = word.copy()
    last[:-1] &= ~word[1:]
    inner = ends[1:-1]
    inner = inner[inner < len(raw)]
    first[inner] = word[inner]
    cut = inner[inner > 0] - 1
    last[cut] = word[cut]
    a, b = np.flatnonzero(first), np.flatnonzero(last) + 1
    total = np.zeros(len(raw) + 1, U)
    np.cumsum(raw.astype(U) * _power(len(raw), _P), out=total[1:])
    hashes = mixed((total[b] - total[a]) * _power(len(raw), _P_INV)[a] + (b - a).astype(U))
    return hashes, np.searchsorted(a, ends, "left")
