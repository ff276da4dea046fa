"""Minimal perfect hash over fixed-width keys, by levels of one-key cells.

Each level hashes the keys that are left into about twice as many cells; keys
alone in their cell are settled there. A key's number is the rank of its cell
over all levels. Lookups of other keys give some number or none, so a caller
compares the full key that its slot holds.
"""

from __future__ import annotations

import numpy as np

from viewgap.llm.textbytes import U64, mix64

LEVELS = 64


def _cells(words: np.ndarray, level: int, size: int) -> np.ndarray:
    with np.errstate(over="ignore"):
        h = mix64(words[:, 0] + U64((level * 2 + 1) * 0x9E3779B97F4A7C15 % (1 << 64)))
        for k in range(1, words.shape[1]):
            h = mix64(h ^ (words[:, k] * U64(0xD6E8FEB86659FD93)))
    return (h % U64(size)).astype(np.int64)


class PerfectHash:
    """``levels``: per level the sorted cells that hold one key."""

    def __init__(self, levels: list[tuple[int, np.ndarray]]):
        self.levels = levels

    @classmethod
    def build(cls, words: np.ndarray) -> "PerfectHash":
        """``words``: distinct keys, a row of unsigned 64-bit words each."""
        left, levels = np.asarray(words, dtype=U64), []
        for level in range(LEVELS):
            if not len(left):
                break
            size = max(2 * len(left), 8)
            cell = _cells(left, level, size)
            count = np.bincount(cell, minlength=size)
            levels.append((size, np.flatnonzero(count == 1)))
            left = left[count[cell] != 1]
        if len(left):
            raise ValueError("keys are not distinct")
        return cls(levels)

    def find(self, words: np.ndarray) -> np.ndarray:
        """The key's number, or -1 where no level knows its cell."""
        words = np.asarray(words, dtype=U64)
        out = np.full(len(words), -1, dtype=np.int64)
        left, base = np.arange(len(words)), 0
        for level, (size, cells) in enumerate(self.levels):
            if not len(left):
                break
            cell = _cells(words[left], level, size)
            at = np.searchsorted(cells, cell)
            hit = at < len(cells)
            hit[hit] = cells[at[hit]] == cell[hit]
            out[left[hit]] = base + at[hit]
            left, base = left[~hit], base + len(cells)
        return out
