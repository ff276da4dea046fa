"""Whole texts as byte arrays: word spans and word hashes without a loop per word.

Arrow hands over a string column as one byte buffer with offsets. White space
of the contracts is ASCII, so words of UTF-8 text are found on bytes. Word
hashes are polynomial in 2**64 over a table of random byte values; folding the
case of A to Z costs nothing, as both letters share a table value.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa

U64 = np.uint64


def mix64(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser (two multiply-xorshift rounds)."""
    x = np.asarray(x, dtype=U64)
    with np.errstate(over="ignore"):
        x = (x ^ (x >> U64(30))) * U64(0xBF58476D1CE4E5B9)
        x = (x ^ (x >> U64(27))) * U64(0x94D049BB133111EB)
    return x ^ (x >> U64(31))


def _space_table() -> np.ndarray:
    sep = np.zeros(256, dtype=bool)
    sep[0x20] = True
    sep[0x09:0x0E] = True
    return sep


def _nonletter_table() -> np.ndarray:
    sep = np.ones(256, dtype=bool)
    sep[ord("A") : ord("Z") + 1] = False
    sep[ord("a") : ord("z") + 1] = False
    sep[0x80:] = False
    return sep


SPACE = _space_table()
NONLETTER = _nonletter_table()


@lru_cache(maxsize=4)
def byte_values(seed: int, fold_case: bool) -> np.ndarray:
    values = mix64(np.arange(256, dtype=U64) * U64(0x9E3779B97F4A7C15) + U64(seed + 1))
    if fold_case:
        values[ord("A") : ord("Z") + 1] = values[ord("a") : ord("z") + 1]
    return values


BASE = 0xD6E8FEB86659FD93
BASE_INVERSE = pow(BASE, -1, 1 << 64)
_POWERS: dict[int, np.ndarray] = {}


def _powers(base: int, n: int) -> np.ndarray:
    got = _POWERS.get(base)
    if got is None or len(got) < n:
        size = max(n, 1 << 16)
        steps = np.full(size, base, dtype=U64)
        steps[0] = 1
        got = np.multiply.accumulate(steps)
        if size <= 1 << 21:
            _POWERS[base] = got
    return got[:n]


def text_chunks(
    column: pa.Array, most: int = 1 << 21
) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """Runs of rows of about ``most`` bytes: (first row, end row, bytes, offsets).

    A text is never cut; one longer than ``most`` is a run of its own. Null
    texts have no bytes.
    """
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if not pa.types.is_string(column.type):
        column = column.cast(pa.string())
    n = len(column)
    if not n:
        return
    _, offsets, data = column.buffers()
    offsets = np.frombuffer(offsets, dtype=np.int32)[column.offset : column.offset + n + 1].astype(np.int64)
    data = np.frombuffer(data, dtype=np.uint8) if data is not None else np.zeros(0, np.uint8)
    row = 0
    while row < n:
        end = int(np.searchsorted(offsets, offsets[row] + most, "right")) - 1
        end = min(max(end, row + 1), n)
        yield row, end, data[offsets[row] : offsets[end]], offsets[row : end + 1] - offsets[row]
        row = end


def word_spans(
    data: np.ndarray, offsets: np.ndarray, separators: np.ndarray = SPACE
) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts and ends of the words, and for each row the index of its first word."""
    n = len(data)
    if not n:
        none = np.zeros(0, dtype=np.int64)
        return none, none, np.zeros(len(offsets), dtype=np.int64)
    word = ~separators[data]
    before = np.empty(n, dtype=bool)
    before[0] = False
    before[1:] = word[:-1]
    inner = offsets[:-1]
    before[inner[inner < n]] = False
    after = np.empty(n, dtype=bool)
    after[-1] = False
    after[:-1] = word[1:]
    last = offsets[1:] - 1
    after[last[last >= 0]] = False
    starts = np.flatnonzero(word & ~before)
    ends = np.flatnonzero(word & ~after) + 1
    return starts, ends, np.searchsorted(starts, offsets)


def word_hashes(
    data: np.ndarray, starts: np.ndarray, ends: np.ndarray, fold_case: bool = False, seed: int = 0
) -> np.ndarray:
    """A 64-bit hash of each span's bytes."""
    if not len(starts):
        return np.zeros(0, dtype=U64)
    total = byte_values(seed, fold_case)[data]
    n = len(data)
    with np.errstate(over="ignore"):
        total *= _powers(BASE, n)
        np.add.accumulate(total, out=total)
        h = total[ends - 1].copy()
        later = starts > 0
        h[later] -= total[starts[later] - 1]
        h *= _powers(BASE_INVERSE, n)[starts]
        return mix64(h + (ends - starts).astype(U64) * U64(0xC2B2AE3D27D4EB4F))


def roll_hashes(words: np.ndarray, width: int) -> np.ndarray:
    """Hashes of all runs of ``width`` consecutive word hashes."""
    n = len(words) - width + 1
    if n <= 0:
        return np.zeros(0, dtype=U64)
    with np.errstate(over="ignore"):
        h = np.full(n, U64(width) * U64(0x9E3779B97F4A7C15), dtype=U64)
        for k in range(width):
            h = h * U64(0xFF51AFD7ED558CCD) + words[k : k + n]
            h ^= h >> U64(32)
    return mix64(h)


def word_counts(column: pa.Array) -> np.ndarray:
    """Words of each row of a text column; null counts as none."""
    out = np.zeros(len(column), dtype=np.int64)
    for row, end, data, offsets in text_chunks(column, 1 << 23):
        if not len(data):
            continue
        word = ~SPACE[data]
        first = word.copy()
        first[1:] &= ~word[:-1]
        inner = offsets[:-1]
        inner = inner[inner < len(data)]
        first[inner] = word[inner]
        total = np.concatenate([[0], np.cumsum(first, dtype=np.int64)])
        out[row:end] = total[offsets[1:]] - total[offsets[:-1]]
    return out
