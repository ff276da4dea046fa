"""Toxicity: FTRL-proximal logistic regression over hashed word n-grams and skip-grams.

Words are runs of letters, case folded. Features are single words and their
stems, pairs of neighbours and pairs with one word between them, hashed into
one table; a document has each feature once. Learning rates are per coordinate and L1 keeps
most weights at zero, so the model is a short list of slots and weights that
travels with the scoring function. Scoring is a narrow map.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from viewgap.llm import sampling
from viewgap.llm.common import arrow_map
from viewgap.llm.textbytes import NONLETTER, U64, mix64, text_chunks, word_hashes, word_spans

BITS = 20
#: Stems are single words cut to these numbers of bytes; a shorter word is its own stem.
STEMS = (4, 5, 7)


@dataclass(frozen=True)
class Fit:
    """``per_class`` bounds the sample's rows, ``max_bytes`` a sampled text and ``all_bytes`` all of them."""

    per_class: dict = field(default_factory=lambda: {0: 8000, 1: 4000})
    max_bytes: int = 60_000
    all_bytes: int = 64_000_000
    epochs: int = 4
    alpha: float = 0.5
    beta: float = 1.0
    l1: float = 8.0
    l2: float = 1.0
    bits: int = BITS
    seed: int = 3


def features(hashes: np.ndarray, bits: int) -> np.ndarray:
    """Slots of all features of one document, repeats included.

    ``hashes`` has a row for whole words and one for each stem length.
    """
    drop, words = U64(64 - bits), hashes[0]
    with np.errstate(over="ignore"):
        pair = mix64(words[:-1] * U64(3) + (words[1:] ^ U64(0x9E3779B97F4A7C15)))
        skip = mix64(words[:-2] * U64(5) + (words[2:] ^ U64(0xC2B2AE3D27D4EB4F)))
    return (np.concatenate([hashes.ravel(), pair, skip]) >> drop).astype(np.int64)


def _documents(column: pa.Array):
    """(row, hashes of its words and their stems) of every row."""
    for row, end, data, offsets in text_chunks(column, 1 << 20):
        starts, ends, first = word_spans(data, offsets, NONLETTER)
        cuts = [ends, *(np.minimum(ends, starts + n) for n in STEMS)]
        hashes = np.stack([word_hashes(data, starts, cut, fold_case=True, seed=17) for cut in cuts])
        for k in range(end - row):
            yield row + k, hashes[:, first[k] : first[k + 1]]


class SparseModel:
    """A bias and the weights that L1 left: sorted slots and their values."""

    def __init__(self, slots: np.ndarray, weights: np.ndarray, bias: float, bits: int):
        self.slots, self.weights, self.bias, self.bits = slots, weights, bias, bits

    def table(self) -> np.ndarray:
        dense = np.zeros(1 << self.bits, dtype=np.float32)
        dense[self.slots] = self.weights
        return dense

    def scores(self, column: pa.Array) -> np.ndarray:
        table, out = self.table(), np.zeros(len(column))
        for row, words in _documents(column):
            slots = features(words, self.bits)
            value = table[slots]
            on = value != 0
            if on.any():
                _, first = np.unique(slots[on], return_index=True)
                out[row] = value[on][first].sum(dtype=np.float64)
        return 1 / (1 + np.exp(-(out + self.bias)))


def ftrl(examples: list[np.ndarray], y: np.ndarray, how: Fit) -> SparseModel:
    """Follow the regularised leader, an example at a time in shuffled order."""
    n_slots = 1 << how.bits
    z, n = np.zeros(n_slots + 1), np.zeros(n_slots + 1)

    def weights(at: np.ndarray) -> np.ndarray:
        zs, ns = z[at], n[at]
        w = -(zs - np.sign(zs) * how.l1) / ((how.beta + np.sqrt(ns)) / how.alpha + how.l2)
        return np.where(np.abs(zs) <= how.l1, 0.0, w)

    bias = n_slots  # the last coordinate is on in every example
    rng = np.random.default_rng(how.seed)
    for _ in range(how.epochs):
        for i in rng.permutation(len(examples)).tolist():
            at = np.append(examples[i], bias)
            w = weights(at)
            total = w.sum()
            g = 1 / (1 + np.exp(-total)) - y[i]
            grown = n[at] + g * g
            z[at] += g - (np.sqrt(grown) - np.sqrt(n[at])) / how.alpha * w
            n[at] = grown
    every = weights(np.arange(n_slots + 1))
    slots = np.flatnonzero(every[:-1])
    return SparseModel(slots, every[slots].astype(np.float32), float(every[-1]), how.bits)


def train(docs: DataFrame, labels: DataFrame, folds: int = 4, held_out: int = 2, how: Fit | None = None) -> SparseModel | None:
    """Fit on labelled rows outside the held-out fold; None without rows of both labels."""
    how = how or Fit()
    rows = sampling.usable(labels, "toxic", folds, held_out)
    counts = sampling.class_counts(rows)
    if len(counts) < 2:
        return None
    bits = how.bits

    def work(batch: pa.RecordBatch):
        slots = [np.unique(features(words, bits)).astype("<i4").tobytes() for _, words in _documents(batch.column(2))]
        yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(slots, pa.binary())], ["doc_id", "y", "slots"])

    sample = sampling.one_text_each(docs, sampling.chosen(rows, how.per_class), how.max_bytes, how.all_bytes)
    got = arrow_map(sample, work, "doc_id long, y int, slots binary").toArrow().sort_by("doc_id")
    y = got["y"].to_numpy().astype(float)
    if len(np.unique(y)) < 2:
        return None
    model = ftrl([np.frombuffer(x, dtype="<i4").astype(np.int64) for x in got["slots"].to_pylist()], y, how)
    model.bias += float(np.log(counts[1] / counts[0]) - np.log(y.sum() / (len(y) - y.sum())))
    return model


def score(docs: DataFrame, model: SparseModel | None, column: str = "score") -> DataFrame:
    """``docs`` with the probability of toxicity from its ``text`` in ``column``.

    Null and empty texts have no features and get the bias alone. Without a
    model, as where no labels were usable, every score is 0.
    """
    at = docs.columns.index("text")

    def work(batch: pa.RecordBatch):
        value = model.scores(batch.column(at)) if model else np.zeros(batch.num_rows)
        yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(value)], schema=batch.schema.append(pa.field(column, pa.float64())))

    return arrow_map(docs, work, type(docs.schema)([*docs.schema.fields]).add(column, "double"))


def classify(docs: DataFrame, labels: DataFrame, folds: int = 4, held_out: int = 2, threshold: float = 0.3, how: Fit | None = None) -> DataFrame:
    """doc_id, held_out, score and predicted for every row of ``docs`` (doc_id, text).

    Repeated rows get a row each, with equal scores. Null and empty texts have
    no features. A null id is not held out. Other columns of ``docs`` are not
    read, whatever their names. No rows give no rows.
    """
    model = train(docs, labels, folds, held_out, how)
    return score(docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")), model).select(
        "doc_id",
        (sampling.fold(F.col("doc_id"), folds) == held_out).alias("held_out"),
        "score",
        (F.col("score") >= threshold).cast("int").alias("predicted"),
    )
