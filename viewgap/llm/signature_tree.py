"""Signature trees: nodes with OR- and AND-combined token bitmaps and size ranges.

A leaf is one set: its token bitmap and its size. An inner node holds the OR
and the AND of its members' bitmaps and their least and greatest size. Two
trees (or one with itself) are walked together. A pair of nodes is dropped if
the sizes cannot reach the similarity, or if the greatest possible overlap is
too small: every bit that all of one side's sets have and none of the other
side's costs each of them a token. A pair whose members all lie in one
component is dropped as well.

Bitmaps are as wide as their sets are large, so that those of large sets do
not fill up. Linked sets are of like sizes; a wider bitmap is folded to the
narrower one's width by OR.

The trees of many blocks are built and walked together, as most are small.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np

FAN = 8
#: Pairs of nodes, and 64-bit words of their bitmaps, that are held at once.
PAIRS_AT_ONCE = 1 << 17
WORDS_AT_ONCE = 1 << 21
#: Bits for each token of a set, and bits of the narrowest bitmap.
SPREAD = 2
NARROW = 256


def least_overlap(n_a: np.ndarray, n_b: np.ndarray, pct: int) -> np.ndarray:
    """Smallest intersection with 100 * intersection >= pct * union."""
    return -(-(pct * (n_a + n_b)) // (100 + pct))


def signature(tokens: np.ndarray) -> bytes:
    """The bitmap of a set: a power of two of bits, at least ``SPREAD`` for each token."""
    width = max(NARROW, 1 << (SPREAD * len(tokens) - 1).bit_length()) if len(tokens) else NARROW
    place = (tokens & np.uint64(width - 1)).astype(np.int64)
    bits = np.zeros(width, dtype=np.uint8)
    bits[place] = 1
    return np.packbits(bits, bitorder="little").tobytes()


def folded(bits: np.ndarray, words: int) -> np.ndarray:
    """Bitmaps (rows of 64-bit words) at a smaller width of ``words``."""
    while bits.shape[1] > words:
        half = bits.shape[1] // 2
        bits = bits[:, :half] | bits[:, half:]
    return bits


@dataclass
class Level:
    some: np.ndarray
    every: np.ndarray
    least: np.ndarray
    most: np.ndarray
    group: np.ndarray  # the component of all members, or -1
    start: np.ndarray  # first child in the level below
    count: np.ndarray


class Forest:
    """Trees over sets that are numbered by ``tree`` (0, 1, ... without gaps).

    ``levels[0]`` are the sets, tree by tree, in an order that puts like sizes
    and bitmaps together; the last level has one root for each tree.
    """

    def __init__(self, tree: np.ndarray, bits: np.ndarray, size: np.ndarray, group: np.ndarray):
        weight = np.bitwise_count(bits).sum(axis=1)
        self.order = np.lexsort((bits[:, 0], weight, size, group, tree))
        bits, size, group, tree = (x[self.order] for x in (bits, size, group, tree))
        none = np.zeros(0, dtype=np.int64)
        self.levels = [Level(bits, bits, size, size, group, none, none)]
        trees = int(tree[-1]) + 1 if len(tree) else 0
        while len(tree) > trees:
            below = self.levels[-1]
            new = np.flatnonzero(np.concatenate([[True], tree[1:] != tree[:-1]]))
            within = np.arange(len(tree)) - np.repeat(new, np.diff(np.append(new, len(tree))))
            at = np.flatnonzero(within % FAN == 0)
            low, high = np.minimum.reduceat(below.group, at), np.maximum.reduceat(below.group, at)
            self.levels.append(
                Level(
                    np.bitwise_or.reduceat(below.some, at, axis=0),
                    np.bitwise_and.reduceat(below.every, at, axis=0),
                    np.minimum.reduceat(below.least, at),
                    np.maximum.reduceat(below.most, at),
                    np.where(low == high, low, -1),
                    at,
                    np.diff(np.append(at, len(tree))),
                )
            )
            tree = tree[at]

    def _open(self, level: Level, a: np.ndarray, b: np.ndarray, pct: int) -> np.ndarray:
        """Which pairs of nodes may hold a linked pair of different components."""
        ok = (100 * level.most[a] >= pct * level.least[b]) & (100 * level.most[b] >= pct * level.least[a])
        ok &= (level.group[a] != level.group[b]) | (level.group[a] < 0)
        needed = least_overlap(level.least[a], level.least[b], pct)
        left = np.flatnonzero(ok)
        step = max(1, WORDS_AT_ONCE // level.some.shape[1])
        for at in range(0, len(left), step):
            some = left[at : at + step]
            x, y = a[some], b[some]
            lost_x = np.bitwise_count(level.every[x] & ~level.some[y]).sum(axis=1, dtype=np.int64)
            lost_y = np.bitwise_count(level.every[y] & ~level.some[x]).sum(axis=1, dtype=np.int64)
            ok[some] = np.minimum(level.most[x] - lost_x, level.most[y] - lost_y) >= needed[some]
        return ok

    def pairs(self, first: np.ndarray, second: np.ndarray, pct: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        """Yield (i, j) arrays of sets that may be linked, from trees ``first`` and ``second`` pair by pair.

        A tree that is paired with itself gives each of its pairs once.
        """
        if not len(first):
            return
        stack = [(len(self.levels) - 1, first, second)]
        while stack:
            depth, a, b = stack.pop()
            if len(a) > PAIRS_AT_ONCE:
                half = len(a) // 2
                stack += [(depth, a[half:], b[half:]), (depth, a[:half], b[:half])]
                continue
            level = self.levels[depth]
            if depth == 0:
                a, b = a[a != b], b[a != b]
            ok = self._open(level, a, b, pct)
            a, b = a[ok], b[ok]
            if not len(a):
                continue
            if depth == 0:
                yield self.order[a], self.order[b]
                continue
            # children by children; a chain of single nodes goes on as one pair
            wide = np.arange(int(max(level.count[a].max(), level.count[b].max())))
            x = np.repeat(level.start[a][:, None] + wide, len(wide), axis=1)
            y = np.tile(level.start[b][:, None] + wide, (1, len(wide)))
            real = np.repeat(wide < level.count[a][:, None], len(wide), axis=1) & np.tile(wide < level.count[b][:, None], (1, len(wide)))
            real &= (a != b)[:, None] | (x <= y)
            stack.append((depth - 1, x[real], y[real]))


def open_pairs(
    block: np.ndarray, side: np.ndarray, bits: list[bytes], size: np.ndarray, group: np.ndarray, pct: int
) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Yield (i, j) of sets of one block that may be linked across components.

    Blocks are numbered from 0 in ``block``. A block with sets on both sides
    (0 and 1) pairs one side with the other, any other block with itself.
    """
    if not len(block):
        return
    words = np.array([len(x) >> 3 for x in bits], dtype=np.int64)
    blocks = int(block.max()) + 1
    twofold = np.zeros(blocks, dtype=bool)
    twofold[block[side == 1]] = True
    twofold &= np.bincount(block[side == 0], minlength=blocks) > 0
    held = {int(w): np.flatnonzero(words == w) for w in np.unique(words)}
    maps = {w: np.frombuffer(b"".join([bits[i] for i in rows.tolist()]), dtype="<u8").reshape(len(rows), w) for w, rows in held.items()}
    for w in held:
        # sets of this width, and wider ones that are not too large for the largest of them
        top = int(size[held[w]].max())
        near = [v for v in held if v > w and 100 * top >= pct * int(size[held[v]].min())]
        rows = np.concatenate([held[w], *(held[v] for v in near)])
        wider = np.arange(len(rows)) >= len(held[w])
        code, tree = np.unique(block[rows] * 4 + side[rows] * 2 + wider, return_inverse=True)
        number = np.full(blocks * 4, -1, dtype=np.int64)
        number[code] = np.arange(len(code))
        number = number.reshape(blocks, 4)
        meets = [(number[~twofold, s], number[~twofold, s + k]) for s in (0, 2) for k in (0, 1)]
        meets += [(number[twofold, x], number[twofold, y]) for x, y in ((0, 2), (0, 3), (1, 2))]
        first, second = (np.concatenate([m[k] for m in meets]) for k in (0, 1))
        both = (first >= 0) & (second >= 0)
        forest = Forest(tree, np.concatenate([maps[w], *(folded(maps[v], w) for v in near)]), size[rows], group[rows])
        for i, j in forest.pairs(first[both], second[both], pct):
            yield rows[i], rows[j]
