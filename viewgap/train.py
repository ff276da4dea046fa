"""Training networks over packed inputs, and scoring with them.

``average``: every partition trains on its own inputs and the parameters are
averaged by input counts, one Spark job an epoch; it takes all inputs unless
told otherwise. ``sync``: each step's gradient is the sum over partitions,
followed by one step on the driver; it checks ``average`` and is no way to
train on much. ``local``: a bounded sample by hash comes to the driver.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from viewgap.nn.detector import Detector
from viewgap.nn.optim import Adam, gradients
from viewgap.nn.tensor import reuse_memory
from viewgap.series import dense_over_all, packed_arrays
from viewgap.session import keep

Factory = Callable[[int], Detector]
GROUP = 32
#: Numbers in a training part, some 128 MB.
PART_VALUES = 1 << 24


def sample_inputs(packed: DataFrame, cap: int | None, seed: int = 42) -> DataFrame:
    """About ``cap`` inputs, those whose hash is below a bar; all of them if there are no more or ``cap`` is None.

    The bar follows from a count, so the sample is a filter and moves nothing.
    """
    total = packed.count() if cap is not None else 0
    if cap is None or total <= cap:
        return packed
    return packed.where(F.pmod(F.xxhash64(F.lit(seed), "series_id", "win"), F.lit(1 << 32)) < int(cap / total * (1 << 32)))


def read_inputs(packed: DataFrame, length: int) -> tuple[np.ndarray, np.ndarray]:
    """Arrays of a bounded frame of inputs, in the order of series and place."""
    table = packed.select("series_id", "win", "t0", "x").orderBy("series_id", "win").toArrow().combine_chunks()
    if not table.num_rows:
        return np.zeros((0, length, 1)), np.zeros((0, length), bool)
    x, real, _ = packed_arrays(table.to_batches()[0], length)
    return x, real


def fit_local(packed: DataFrame, make: Factory, length: int, cap: int = 20_000, seed: int = 42) -> tuple[Detector, list[float]]:
    x, real = read_inputs(sample_inputs(packed, cap, seed), length)
    model = make(x.shape[2])
    return model, model.fit(x, real, seed) if len(x) else []


def features_of(packed: DataFrame) -> int:
    row = packed.select(F.size(F.col("x")[0]).alias("n")).first()
    return int(row["n"]) if row else 1


def _sum_rows(vector_of: str, weight: str):
    """Weighted sums of binary vectors within a group, as one row."""

    def run(table: pa.Table) -> pa.Table:
        total, n = None, 0.0
        for raw, w in zip(table[vector_of].to_pylist(), table[weight].to_pylist(), strict=True):
            part = np.frombuffer(raw, dtype="<f8") * w
            total = part if total is None else total + part
            n += w
        return pa.table({"part": [0], "vector": pa.array([(total / n if n else total).tobytes()], pa.binary()), "weight": [n]})

    return run


def _tree_mean(parts: DataFrame, n_parts: int) -> np.ndarray | None:
    """The weighted mean of (part, vector, weight) rows by a reduction tree."""
    schema = "part long, vector binary, weight double"
    while n_parts > GROUP:
        n_parts = -(-n_parts // GROUP)
        parts = parts.withColumn("part", F.pmod("part", F.lit(n_parts))).groupBy("part").applyInArrow(_tagged_mean, schema)
    rows = [r for r in parts.collect() if r["weight"] > 0]
    if not rows:
        return None
    total = sum(np.frombuffer(r["vector"], "<f8") * r["weight"] for r in rows)
    return total / sum(r["weight"] for r in rows)


def _tagged_mean(key, table):
    out = _sum_rows("vector", "weight")(table)
    return out.set_column(0, "part", pa.array([key[0].as_py()], pa.int64()))


def dealt_inputs(packed: DataFrame, length: int, partitions: int | None = None, least: int = 1) -> tuple[DataFrame, int]:
    """Training parts: inputs dealt evenly by hash, sorted within, written once for all epochs; and their number.

    Without a wish for their number there are ``least``, or more so that a part holds about ``PART_VALUES`` numbers at most.
    """
    if partitions is None:
        partitions = max(least, -(-packed.count() * length * features_of(packed) // PART_VALUES))
    part = F.pmod(F.xxhash64("series_id", "win"), F.lit(partitions)).cast("int")
    dealt = packed.select("series_id", "win", "t0", "x").withColumn("part", part).repartitionById(partitions, "part")
    return keep(dealt.sortWithinPartitions("series_id", "win")), partitions


def fit_average(packed: DataFrame, make: Factory, length: int, partitions: int | None = None, cap: int | None = None, seed: int = 42, epochs: int | None = None, dealt: tuple[DataFrame, int] | None = None) -> tuple[Detector, list[float]]:
    """Local Adam in every partition, averaged once per epoch; the mean loss of each epoch.

    ``dealt`` are parts that ``dealt_inputs`` made of all of ``packed``, for models that share them.
    """
    model = make(features_of(packed))
    dealt, partitions = dealt or dealt_inputs(sample_inputs(packed, cap, seed), length, partitions)
    losses: list[float] = []
    for n in range(epochs or model.epochs):
        start = model.flat().astype("<f8")

        def run(batches: Iterator[pa.RecordBatch], start=start, n=n) -> Iterator[pa.RecordBatch]:
            reuse_memory()
            tables = [b for b in batches if b.num_rows]
            if not tables:
                return
            whole = pa.Table.from_batches(tables).combine_chunks()
            x, real, _ = packed_arrays(whole.select(["series_id", "win", "t0", "x"]).to_batches()[0], length)
            local = make(x.shape[2])
            local.unflat(start)
            local.epochs = 1
            trace = local.fit(x, real, seed + n)
            # the loss travels as one more number of the vector
            vector = np.append(local.flat().astype("<f8"), np.mean(trace)).astype("<f8")
            yield pa.RecordBatch.from_arrays(
                [pa.array([int(whole["part"][0].as_py())]), pa.array([vector.tobytes()], pa.binary()), pa.array([float(len(x))])], ["part", "vector", "weight"]
            )

        mean = _tree_mean(dealt.mapInArrow(run, "part long, vector binary, weight double"), partitions)
        if mean is None:
            return model, losses
        model.unflat(mean[:-1])
        losses.append(float(mean[-1]))
    return model, losses


def fit_sync(packed: DataFrame, make: Factory, length: int, partitions: int = 4, cap: int | None = None, seed: int = 42, steps: int | None = None) -> tuple[Detector, list[float]]:
    """The local run's batches, with each batch's gradient summed over partitions.

    Batches follow the shuffled order of the local run, so both agree up to
    rounding where a batch's loss is a sum over its inputs.
    """
    chosen = sample_inputs(packed, cap, seed)
    placed = chosen.select("series_id", "win", "t0", "x", F.struct("series_id", "win").alias("_place"))
    numbered = dense_over_all(placed, "_place", partitions).withColumnRenamed("t", "_n").drop("_place").repartition(partitions, "_n").persist()
    total, model = numbered.count(), make(features_of(packed))
    adam, rng, trace = Adam(model.params, model.rate), np.random.default_rng(seed), []
    try:
        for epoch in range(model.epochs):
            order = rng.permutation(total)
            for at in range(0, total, model.batch):
                pick = [int(i) for i in order[at : at + model.batch]]
                theta = model.flat().astype("<f8")

                def run(batches: Iterator[pa.RecordBatch], theta=theta, epoch=epoch) -> Iterator[pa.RecordBatch]:
                    tables = [b for b in batches if b.num_rows]
                    if not tables:
                        return
                    x, real, _ = packed_arrays(pa.Table.from_batches(tables).combine_chunks().to_batches()[0], length)
                    local = make(x.shape[2])
                    local.unflat(theta)
                    value = local.loss(x, real, epoch)
                    grads = gradients(local.params)
                    flat = np.concatenate([grads[k].ravel() for k in sorted(grads)]).astype("<f8")
                    yield pa.RecordBatch.from_arrays([pa.array([flat.tobytes()], pa.binary()), pa.array([float(real.sum())]), pa.array([value])], ["vector", "weight", "loss"])

                rows = numbered.where(F.col("_n").isin(pick)).mapInArrow(run, "vector binary, weight double, loss double").collect()
                weight = sum(r["weight"] for r in rows)
                mean = sum(np.frombuffer(r["vector"], "<f8") * r["weight"] for r in rows) / weight
                begin = 0
                for k in sorted(model.params):
                    p = model.params[k]
                    p.grad = mean[begin : begin + p.data.size].reshape(p.data.shape).astype(p.data.dtype)
                    begin += p.data.size
                adam.step()
                trace.append(sum(r["loss"] * r["weight"] for r in rows) / weight)
                if steps and len(trace) >= steps:
                    return model, trace
    finally:
        numbered.unpersist()
    return model, trace


def score(packed: DataFrame, model: Detector, length: int, name: str = "vgd", most: int | None = None) -> DataFrame:
    """model, series_id, t, split, score and y for every observation; a narrow map over inputs."""
    most = most or getattr(model, "block", 64)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        reuse_memory()
        for batch in batches:
            for at in range(0, batch.num_rows, most):
                part = batch.slice(at, most)
                part = pa.RecordBatch.from_arrays([pa.concat_arrays([c]) for c in part.columns], part.schema.names)
                x, real, t0 = packed_arrays(part, length)
                value = model.score(x, real)
                rows, steps = np.nonzero(real)
                yield pa.RecordBatch.from_arrays(
                    [
                        pa.array([name] * len(rows)), part.column("series_id").take(pa.array(rows)), pa.array(t0[rows] + steps),
                        part.column("split").take(pa.array(rows)), pa.array(value[rows, steps]), part.column("y").flatten(),
                    ],
                    ["model", "series_id", "t", "split", "score", "y"],
                )

    return packed.select("series_id", "t0", "split", "x", "y").mapInArrow(run, "model string, series_id string, t long, split string, score double, y int")
