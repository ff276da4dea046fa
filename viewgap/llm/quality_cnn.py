"""Quality classifier: a convolutional network over bytes, in numpy.

A document's bytes are cut into overlapping chunks that cover all of it. Bytes
are embedded, learned filters run over each chunk and are max-pooled within
it; a document is the mean and the maximum of its chunks' pooled filters,
which a small hidden layer combines into one probability. The network is
fitted on a bounded sample of labelled rows on the driver; its weights are a
few kB and travel with the scoring function. Scoring is a narrow map.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from viewgap.llm import sampling
from viewgap.llm.common import arrow_map, spare
from viewgap.llm.textbytes import text_chunks


@dataclass(frozen=True)
class Shape:
    """Sizes of the network; ``chunk`` and ``hop`` count bytes."""

    embed: int = 6
    width: int = 8
    stride: int = 4
    filters: int = 24
    hidden: int = 16
    chunk: int = 512
    hop: int = 448


@dataclass(frozen=True)
class Fit:
    """Bounds and settings of the fit. ``per_class`` bounds the sample's rows,
    ``max_bytes`` the length of a sampled text and ``all_bytes`` that of all of them. Small samples are gone through
    more often, until there are ``least_steps``."""

    per_class: dict = field(default_factory=lambda: {0: 1200, 1: 1800})
    max_bytes: int = 60_000
    all_bytes: int = 64_000_000
    epochs: int = 8
    least_steps: int = 500
    batch: int = 24
    rate: float = 4e-3
    seed: int = 5


def layout(offsets: np.ndarray, shape: Shape) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Window starts, each window's chunk, and each chunk's document.

    Chunk j of a document starts at j * hop; windows of a chunk start at
    multiples of the stride, so shared windows of overlapping chunks occur in
    both. An empty document is one chunk with one window of padding.
    """
    sizes = np.diff(offsets)
    chunks = np.maximum(1, -(-np.maximum(sizes - (shape.chunk - shape.hop), 1) // shape.hop))
    doc = np.repeat(np.arange(len(sizes)), chunks)
    first = np.concatenate([[0], np.cumsum(chunks)])[:-1]
    start = (np.arange(len(doc)) - first[doc]) * shape.hop
    length = np.minimum(shape.chunk, np.maximum(sizes[doc] - start, 1))
    windows = np.maximum(1, -(-np.maximum(length - shape.width, 0) // shape.stride) + 1)
    chunk = np.repeat(np.arange(len(doc)), windows)
    w_first = np.concatenate([[0], np.cumsum(windows)])[:-1]
    at = offsets[:-1][doc][chunk] + start[chunk] + (np.arange(len(chunk)) - w_first[chunk]) * shape.stride
    return at, chunk, doc


class ByteNet:
    """Parameters and passes of the network. Symbol 256 pads beyond a text's end."""

    def __init__(self, shape: Shape, seed: int = 0):
        rng, s = np.random.default_rng(seed), shape
        f = lambda *size, scale: (rng.standard_normal(size) * scale).astype(np.float32)
        self.shape = s
        self.p = {
            "embed": f(257, s.embed, scale=0.5),
            "filter": f(s.width * s.embed, s.filters, scale=(s.width * s.embed) ** -0.5),
            "filter_b": np.zeros(s.filters, np.float32),
            "hidden": f(2 * s.filters, s.hidden, scale=(2 * s.filters) ** -0.5),
            "hidden_b": np.zeros(s.hidden, np.float32),
            "out": f(s.hidden, scale=s.hidden**-0.5),
            "out_b": np.zeros(1, np.float32),
        }
        self.shift = 0.0

    def _symbols(self, data: np.ndarray, offsets: np.ndarray, at: np.ndarray, ends: np.ndarray) -> np.ndarray:
        pos = at[:, None] + np.arange(self.shape.width)
        padded = np.concatenate([data.astype(np.int16), np.full(1, 256, np.int16)])
        return padded[np.where(pos < ends[:, None], pos, len(data))]

    def pooled(self, data: np.ndarray, offsets: np.ndarray, trace: dict | None = None, most: int = 1 << 16):
        """Max-pooled filters of every chunk, and each chunk's document."""
        at, chunk, doc = layout(offsets, self.shape)
        ends = offsets[1:][doc][chunk]
        first = np.flatnonzero(np.concatenate([[True], chunk[1:] != chunk[:-1]]))
        n_chunks, p, parts = len(first), self.p, []
        edges = np.concatenate([first, [len(at)]])
        k = 0
        while k < n_chunks:
            # whole chunks, about ``most`` windows at a time
            end = max(k + 1, int(np.searchsorted(edges, edges[k] + most, "right")) - 1)
            w = slice(edges[k], edges[end])
            symbols = self._symbols(data, offsets, at[w], ends[w])
            x = p["embed"][symbols].reshape(len(symbols), -1)
            act = np.maximum(x @ p["filter"] + p["filter_b"], 0)
            parts.append(np.maximum.reduceat(act, edges[k:end] - edges[k], axis=0))
            if trace is not None:
                # the first window that reaches the maximum of its chunk and filter
                hit = act == np.repeat(parts[-1], np.diff(edges[k : end + 1]), axis=0)
                row, col = np.nonzero(hit)
                own = chunk[w][row]
                _, lead = np.unique(own * np.int64(act.shape[1]) + col, return_index=True)
                trace.setdefault("hits", []).append((own[lead], col[lead], symbols[row[lead]], x[row[lead]], act[row[lead], col[lead]]))
            k = end
        return np.concatenate(parts), doc

    def logits(self, data: np.ndarray, offsets: np.ndarray, trace: dict | None = None) -> np.ndarray:
        z, doc = self.pooled(data, offsets, trace)
        first = np.flatnonzero(np.concatenate([[True], doc[1:] != doc[:-1]]))
        count = np.diff(np.concatenate([first, [len(doc)]]))[:, None]
        top, mean = np.maximum.reduceat(z, first, axis=0), np.add.reduceat(z, first, axis=0) / count
        feats = np.concatenate([mean, top], axis=1)
        h = np.tanh(feats @ self.p["hidden"] + self.p["hidden_b"])
        if trace is not None:
            trace |= {"z": z, "doc": doc, "count": count, "top": top, "feats": feats, "h": h}
        return h @ self.p["out"] + self.p["out_b"][0]

    def gradients(self, data: np.ndarray, offsets: np.ndarray, y: np.ndarray) -> tuple[float, dict[str, np.ndarray]]:
        """Mean log loss and its gradients."""
        p, t, s = self.p, {}, self.shape
        logit = self.logits(data, offsets, t)
        prob = 1 / (1 + np.exp(-logit))
        loss = float(np.mean(np.logaddexp(0, logit) - y * logit))
        d = ((prob - y) / len(y)).astype(np.float32)
        g = {"out": t["h"].T @ d, "out_b": d.sum(keepdims=True)}
        dh = d[:, None] * p["out"] * (1 - t["h"] ** 2)
        g |= {"hidden": t["feats"].T @ dh, "hidden_b": dh.sum(0)}
        df = dh @ p["hidden"].T
        doc, z = t["doc"], t["z"]
        share = z == t["top"][doc]
        ties = np.add.reduceat(share, np.flatnonzero(np.concatenate([[True], doc[1:] != doc[:-1]])), axis=0)
        dz = (df[:, : s.filters] / t["count"])[doc] + share * (df[:, s.filters :] / ties)[doc]
        parts = [np.concatenate(x) for x in zip(*t["hits"], strict=True)]
        own, col, symbols, x, act = parts
        da = dz[own, col] * (act > 0)
        g["filter_b"] = np.bincount(col, da, s.filters).astype(np.float32)
        g["filter"] = np.zeros_like(p["filter"])
        dx = np.zeros_like(x)
        for k in range(s.filters):
            on = col == k
            g["filter"][:, k] = x[on].T @ da[on]
            dx[on] = da[on][:, None] * p["filter"][:, k]
        g["embed"] = np.zeros_like(p["embed"])
        np.add.at(g["embed"], symbols.ravel(), dx.reshape(-1, s.embed))
        return loss, g

    def fit(self, texts: list[bytes], y: np.ndarray, how: Fit) -> list[float]:
        """Adam over shuffled batches of whole texts; the mean loss of each epoch."""
        rng = np.random.default_rng(how.seed)
        m = {k: np.zeros_like(v) for k, v in self.p.items()}
        v = {k: np.zeros_like(x) for k, x in self.p.items()}
        step, losses = 0, []
        epochs = max(how.epochs, -(-how.least_steps // max(1, -(-len(texts) // how.batch))))
        for epoch in range(epochs):
            order, total = rng.permutation(len(texts)), 0.0
            rate = how.rate * (1 - 0.9 * epoch / max(1, epochs - 1))
            for at in range(0, len(order), how.batch):
                pick = order[at : at + how.batch]
                data = np.frombuffer(b"".join(texts[i] for i in pick), dtype=np.uint8)
                offsets = np.concatenate([[0], np.cumsum([len(texts[i]) for i in pick])])
                loss, grads = self.gradients(data, offsets, y[pick])
                step, total = step + 1, total + loss * len(pick)
                for k, g in grads.items():
                    m[k] = 0.9 * m[k] + 0.1 * g
                    v[k] = 0.999 * v[k] + 0.001 * g * g
                    self.p[k] -= (rate * (m[k] / (1 - 0.9**step)) / (np.sqrt(v[k] / (1 - 0.999**step)) + 1e-8)).astype(np.float32)
            losses.append(total / max(1, len(texts)))
        return losses

    def scores(self, column: pa.Array) -> np.ndarray:
        """The probability of label 1 for every whole text; null counts as empty."""
        out = np.zeros(len(column), dtype=np.float64)
        for row, end, data, offsets in text_chunks(column, 1 << 20):
            out[row:end] = 1 / (1 + np.exp(-(self.logits(data, offsets).astype(np.float64) + self.shift)))
        return out


def train(docs: DataFrame, labels: DataFrame, folds: int = 3, held_out: int = 1, how: Fit | None = None, shape: Shape | None = None) -> ByteNet | None:
    """Fit on labelled rows outside the held-out fold; None without rows of both labels."""
    how, shape = how or Fit(), shape or Shape()
    rows = sampling.usable(labels, "quality", folds, held_out)
    counts = sampling.class_counts(rows)
    if len(counts) < 2:
        return None
    got = sampling.one_text_each(docs, sampling.chosen(rows, how.per_class), how.max_bytes, how.all_bytes).toArrow().sort_by("doc_id")
    y = got["y"].to_numpy().astype(np.float32)
    if len(np.unique(y)) < 2:
        return None
    net = ByteNet(shape, how.seed)
    net.fit([x.encode() for x in got["text"].to_pylist()], y, how)
    # back from the sample's share of labels to that of all usable rows
    net.shift = float(np.log(counts[1] / counts[0]) - np.log(y.sum() / (len(y) - y.sum())))
    return net


def score(docs: DataFrame, net: ByteNet | None, column: str = "score") -> DataFrame:
    """``docs`` with the probability of good quality from its ``text`` in ``column``.

    Null and empty texts are scored as no bytes. Without a network, as where no
    labels were usable, every score is 0.5.
    """
    at = docs.columns.index("text")

    def work(batch: pa.RecordBatch):
        value = net.scores(batch.column(at)) if net else np.full(batch.num_rows, 0.5)
        yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(value)], schema=batch.schema.append(pa.field(column, pa.float64())))

    return arrow_map(docs, work, type(docs.schema)([*docs.schema.fields]).add(column, "double"))


def classify(docs: DataFrame, labels: DataFrame, folds: int = 3, held_out: int = 1, threshold: float = 0.5, how: Fit | None = None) -> DataFrame:
    """doc_id, held_out, score and predicted for every row of ``docs`` (doc_id, text).

    Repeated rows get a row each, with equal scores. Null and empty texts are
    scored as no bytes. A null id is not held out. Other columns of ``docs``
    are not read, whatever their names. No rows give no rows.
    """
    net = train(docs, labels, folds, held_out, how)
    return score(docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")), net).select(
        "doc_id",
        (sampling.fold(F.col("doc_id"), folds) == held_out).alias("held_out"),
        "score",
        (F.col("score") >= threshold).cast("int").alias("predicted"),
    )


def keep_good(docs: DataFrame, labels: DataFrame, threshold: float = 0.5, how: Fit | None = None) -> DataFrame:
    """The rows whose score reaches ``threshold``, with their own columns.

    Every row is judged by itself, so repeated rows stay or go together. Null
    and empty texts are scored as no bytes. A null id is judged like any other.
    No rows give no rows.
    """
    net = train(docs, labels, how=how)
    (name,) = spare(docs, "q_score")
    return score(docs, net, name).where(F.col(name) >= threshold).drop(name)
