"""Packing tokenised documents into sequences by best-two-fit.

Documents of one length are alike for packing, so the plan is made on the
histogram of lengths, whose size is the sequence length at most. A bin is
filled greedily, largest fitting length first; then its smallest document
gives way to two unpacked ones that fit the gap so expanded more tightly, if
there is such a pair. The pattern found repeats as often as the counts
last, which is what packing bin after bin would do. Documents then take the
places of their length by rank, and ranks come from counts per chunk, so no
task and no driver sees all documents of a length.
"""

from __future__ import annotations

import re
import zlib
from dataclasses import dataclass
from functools import lru_cache
from struct import pack as pack_ids

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from viewgap.llm.common import arrow_map, keep

CAPACITY = 2048
END_ID = 0
CHUNK = 10_000
PIECES = "doc_id long, piece int, start long, length long, ids_crc32 long"
#: Texts of these characters split the same way below as in the tokenizer.
PLAIN = re.compile(r"[\t\n\r -~À-ÖØ-öø-ÿ]*\Z")
PLAIN_PARTS = re.compile(r"'(?:s|t|re|ve|m|ll|d)|[a-zß-öø-ÿ]+|[0-9]|[^\sa-z0-9ß-öø-ÿ]+")
CACHE_WORDS = 250_000


def _byte_letters() -> dict[int, str]:
    """The letters that byte-level vocabularies write for the bytes of Latin-1 letters.

    Printable bytes stand for themselves; the others take the code points from
    256 on, in their order.
    """
    shown = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    letters = {b: chr(b) for b in shown}
    for k, b in enumerate(b for b in range(256) if b not in letters):
        letters[b] = chr(256 + k)
    return {c: "".join(letters[b] for b in chr(c).encode()) for c in range(0x80, 0x100)}


class WordEncoder:
    """Token ids as little-endian bytes, with the ids of words kept from text to text.

    The vocabulary merges within words only. Plain texts are split here and
    only new words go through the merges; any other text goes to the tokenizer
    whole.
    """

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        self.whole = Tokenizer.from_file(path)
        self.letters = _byte_letters()
        self.known: dict[str, bytes] = {}

    def learn(self, words: set[str]) -> None:
        merge, known = self.whole.model.tokenize, self.known
        for word in words:
            ids = [t.id for t in merge(word if word.isascii() else word.translate(self.letters))]
            known[word] = pack_ids(f"<{len(ids)}I", *ids)

    def __call__(self, text: str) -> bytes:
        if not PLAIN.match(text) or "<|" in text:
            return np.array(self.whole.encode(text, add_special_tokens=False).ids, dtype="<u4").tobytes()
        parts = PLAIN_PARTS.findall(text.lower())
        new = set(parts).difference(self.known)
        if new:
            if len(self.known) > CACHE_WORDS:
                self.known.clear()
                new = set(parts)
            self.learn(new)
        return b"".join(map(self.known.__getitem__, parts))


@lru_cache(maxsize=2)
def encoder(path: str) -> WordEncoder:
    import os

    os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
    return WordEncoder(path)


def tokenised(docs: DataFrame, path: str, capacity: int = CAPACITY, end_id: int = END_ID) -> DataFrame:
    """The pieces of every document: doc_id, piece, start, length, ids_crc32."""
    end = np.array([end_id], dtype="<u4").tobytes()

    def work(batch: pa.RecordBatch):
        encode = encoder(path)
        out: tuple[list, ...] = ([], [], [], [], [])
        for doc_id, text in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
            raw = encode(text.as_py() or "") + end
            for piece, at in enumerate(range(0, len(raw), 4 * capacity)):
                part = raw[at : at + 4 * capacity]
                for column, value in zip(out, (doc_id, piece, at // 4, len(part) // 4, zlib.crc32(part)), strict=True):
                    column.append(value)
        kinds = (pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64())
        names = ("doc_id", "piece", "start", "length", "ids_crc32")
        yield pa.RecordBatch.from_arrays([pa.array(x, k) for x, k in zip(out, kinds, strict=True)], names)

    return arrow_map(docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")), work, PIECES)


@dataclass
class Pattern:
    """A bin's documents by length, and how many bins are filled so."""

    used: dict[int, int]
    bins: int


def _largest(have: np.ndarray, most: int) -> int:
    found = np.flatnonzero(have[: most + 1] > 0)
    return int(found[-1]) if len(found) else 0


def _best_pair(have: np.ndarray, room: int) -> tuple[int, int]:
    """Two lengths with the largest sum within ``room``; (0, 0) if there are none."""
    lengths = np.flatnonzero(have[: room + 1] > 0)
    if not len(lengths):
        return 0, 0
    upto = np.maximum.accumulate(np.where(have[: room + 1] > 0, np.arange(room + 1), 0))
    other = upto[room - lengths]
    alone = (other == lengths) & (have[lengths] < 2)
    other = np.where(alone, upto[np.maximum(lengths - 1, 0)], other)
    total = np.where(other > 0, lengths + other, 0)
    best = int(np.argmax(total))
    return (int(lengths[best]), int(other[best])) if total[best] else (0, 0)


def plan(counts: dict[int, int], capacity: int = CAPACITY) -> list[Pattern]:
    """Patterns that pack ``counts[length]`` documents of each length."""
    have = np.zeros(capacity + 1, dtype=np.int64)
    for length, n in counts.items():
        if not 0 < length <= capacity:
            raise ValueError(f"length {length} is not within 1 and {capacity}")
        have[length] = n
    patterns: list[Pattern] = []
    while have.any():
        left, used, touched, gap = have.copy(), {}, {}, capacity

        def take(length: int) -> None:
            left[length] -= 1
            used[length] = used.get(length, 0) + 1
            touched[length] = max(touched.get(length, 0), used[length])

        while gap and (length := _largest(left, gap)):
            take(length)
            gap -= length
        if gap:
            small = min(used)
            # the smallest goes back, and may be one of the pair; one exchange a bin, as more use up the short ones
            left[small] += 1
            a, b = _best_pair(left, gap + small)
            if a + b > small:
                used[small] -= 1
                if not used[small]:
                    del used[small]
                take(a)
                take(b)
        bins = min(int(have[length]) // n for length, n in touched.items())
        for length, n in used.items():
            have[length] -= n * bins
        patterns.append(Pattern(used, bins))
    return patterns


def first_fit_decreasing_bins(lengths: list[int], capacity: int = CAPACITY) -> int:
    """Bins of first-fit decreasing, for comparison on small inputs."""
    gaps: list[int] = []
    for length in sorted(lengths, reverse=True):
        for k, gap in enumerate(gaps):
            if gap >= length:
                gaps[k] -= length
                break
        else:
            gaps.append(capacity - length)
    return len(gaps)


class Places:
    """Where the documents of each length go, by their rank among those of the length."""

    def __init__(self, patterns: list[Pattern], capacity: int):
        rows, first = [], 0
        for p in patterns:
            offset = 0
            for length in sorted(p.used, reverse=True):
                rows.append((length, p.used[length], p.bins, first, offset))
                offset += length * p.used[length]
            first += p.bins
        rows.sort(key=lambda r: (r[0], r[3]))
        grid = np.array(rows, dtype=np.int64).reshape(-1, 5)
        self.length, self.each, self.bins, self.first, self.offset = grid.T
        self.start = np.concatenate([[0], np.cumsum(self.each * self.bins)])
        self.base = np.zeros(capacity + 2, dtype=np.int64)
        np.add.at(self.base, self.length + 1, self.each * self.bins)
        self.base = np.cumsum(self.base)

    def find(self, length: np.ndarray, rank: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        at = self.base[length] + rank
        k = np.searchsorted(self.start, at, "right") - 1
        local = at - self.start[k]
        return self.first[k] + local // self.each[k], self.offset[k] + (local % self.each[k]) * length


def pack(pieces: DataFrame, capacity: int = CAPACITY) -> DataFrame:
    """Add sequence_id and offset to pieces with a length of 1 to ``capacity``.

    Sequences are gapless from 0. Pieces of one length are ranked by doc_id,
    piece and start within their chunk; equal rows may swap places, which does
    not show. No rows give no rows.
    """
    pieces = keep(pieces)
    n = pieces.count()
    chunk = F.pmod(F.xxhash64("doc_id", "piece"), F.lit(max(1, -(-n // CHUNK))))
    pieces = pieces.withColumn("chunk", chunk)
    counts = pieces.groupBy("chunk", "length").agg(F.count(F.lit(1)).alias("n"))
    # one row for each length: no more rows than the capacity
    histogram = {r["length"]: r["n"] for r in counts.groupBy("length").agg(F.sum("n").alias("n")).collect()}
    places = Places(plan(histogram, capacity), capacity)
    by_length = Window.partitionBy("length").orderBy("chunk")
    offsets = counts.select(
        F.col("chunk").alias("_c"), F.col("length").alias("_l"), (F.sum("n").over(by_length) - F.col("n")).alias("_before")
    )
    within = Window.partitionBy("chunk", "length").orderBy("doc_id", "piece", "start", "ids_crc32")
    ranked = (
        pieces.withColumn("_rank", F.row_number().over(within))
        .join(offsets, (F.col("chunk") == F.col("_c")) & (F.col("length") == F.col("_l")))
        .withColumn("_rank", F.col("_before") + F.col("_rank") - 1)
        .drop("_before", "_c", "_l", "chunk")
    )

    def work(batch: pa.RecordBatch):
        length, rank = batch.column("length").to_numpy(), batch.column("_rank").to_numpy()
        sequence, offset = places.find(length, rank)
        out = batch.drop_columns(["_rank"])
        yield out.append_column("sequence_id", pa.array(sequence)).append_column("offset", pa.array(offset))

    return arrow_map(ranked, work, PIECES + ", sequence_id long, offset long")


def pack_documents(docs: DataFrame, path: str, capacity: int = CAPACITY, end_id: int = END_ID) -> DataFrame:
    """Tokenise whole documents (doc_id, text), cut those over ``capacity`` and pack all pieces.

    A null or empty text is one piece that holds the end id. Rows repeated with
    one doc_id are packed each for itself. Other columns are not read.
    """
    return pack(tokenised(docs, path, capacity, end_id), capacity)
