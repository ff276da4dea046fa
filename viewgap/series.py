"""Series, their splits and fixed-length inputs.

A series is a frame of rows ``series_id, t, x, y`` with t dense from 0. A
packed input is one row for ``length`` consecutive observations; everything
after packing is a narrow map.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

PACKED = "series_id string, win long, t0 long, n int, x array<array<double>>, y array<int>, split string"


def dense_by(rows: DataFrame, keys: list[str], order: list[Column | str]) -> DataFrame:
    """Add t from 0 within ``keys`` in ``order``; a key's rows meet in one task."""
    return rows.withColumn("t", F.row_number().over(Window.partitionBy(*keys).orderBy(*order)) - 1)


def dense_over_all(rows: DataFrame, order: str, chunks: int = 200) -> DataFrame:
    """Add t from 0 over one long series, without a single-task sort.

    Rows are ranked within ranges of ``order``; the ranges' counts, one row
    for each, give the offsets.
    """
    from viewgap.session import keep

    ranged = keep(rows.repartitionByRange(chunks, order).withColumn("_part", F.spark_partition_id()))
    counts = ranged.groupBy("_part").count()
    before = Window.orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)
    offsets = counts.select("_part", F.coalesce(F.sum("count").over(before), F.lit(0)).alias("_from"))
    within = Window.partitionBy("_part").orderBy(order)
    return (
        ranged.join(F.broadcast(offsets), "_part")
        .withColumn("t", F.col("_from") + F.row_number().over(within) - 1)
        .drop("_part", "_from")
    )


def split(series: DataFrame, lengths: DataFrame | None = None) -> DataFrame:
    """Add ``split``: the last half of each series is test, the last fifth of the rest validation."""
    m = lengths or series.groupBy("series_id").agg((F.max("t") + 1).alias("_m"))
    half = F.floor(F.col("_m") / 2)
    return (
        series.join(m, "series_id")
        .withColumn(
            "split",
            F.when(F.col("t") >= half, "test").when(F.col("t") >= F.floor(half * 4 / 5), "validation").otherwise("train"),
        )
        .drop("_m")
    )


def pack(series: DataFrame, length: int = 100, stride: int | None = None, tail: str = "keep") -> DataFrame:
    """Inputs of ``length`` observations, one row each.

    A stride below the length repeats observations in overlapping inputs. The
    last input of a series may be shorter: it is kept, dropped, or with
    ``tail="overlap"`` taken from the last ``length`` observations.
    """
    stride = stride or length
    names = series.columns
    y = F.col("y") if "y" in names else F.lit(None).cast("int")
    part = F.col("split") if "split" in names else F.lit(None).cast("string")
    rows = series.select("series_id", "t", "x", y.alias("y"), part.alias("split"))
    if tail == "overlap":
        m = rows.groupBy("series_id").agg((F.max("t") + 1).alias("_m"))
        rows = rows.join(m, "series_id")
        last = F.floor((F.col("_m") - 1) / stride)
        extra = F.when((F.col("t") >= F.col("_m") - length) & (F.floor(F.col("t") / stride) < last) & (F.col("_m") > length), F.array(F.floor(F.col("t") / stride), last)).otherwise(
            F.array(F.floor(F.col("t") / stride))
        )
        rows = rows.withColumn("win", F.explode(extra)).drop("_m")
    elif stride == length:
        rows = rows.withColumn("win", F.floor(F.col("t") / length))
    else:
        first = F.greatest(F.lit(0), F.ceil((F.col("t") - length + 1) / stride))
        rows = rows.withColumn("win", F.explode(F.sequence(first.cast("long"), F.floor(F.col("t") / stride).cast("long"))))
    packed = rows.groupBy("series_id", "win").agg(
        F.min("t").alias("t0"),
        F.count(F.lit(1)).cast("int").alias("n"),
        F.array_sort(F.collect_list(F.struct("t", "x", "y"))).alias("_rows"),
        F.max("split").alias("split"),
    )
    packed = packed.select(
        "series_id", "win", "t0", "n",
        F.transform("_rows", lambda r: r["x"]).alias("x"),
        F.transform("_rows", lambda r: r["y"]).alias("y"),
        "split",
    )
    return packed.where(F.col("n") == length) if tail == "drop" else packed


def packed_arrays(batch: pa.RecordBatch, length: int, column: str = "x") -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(x padded with zeros to (inputs, length, features), which steps are real, first t) of an Arrow batch."""
    outer = batch.column(column)
    inner = outer.flatten()
    sizes = np.diff(np.asarray(outer.offsets))
    values = inner.flatten().to_numpy(zero_copy_only=False)
    features = len(values) // max(1, len(inner))
    keep = np.arange(length)[None, :] < sizes[:, None]
    x = np.zeros((len(sizes), length, features))
    x[keep] = np.nan_to_num(values.reshape(-1, features)) if features else 0
    return x, keep, batch.column("t0").to_numpy() if "t0" in batch.schema.names else np.zeros(len(sizes), np.int64)


@dataclass(frozen=True)
class SeriesSpec:
    """How rows of a table become a series.

    With ``bucket_seconds`` time is cut into buckets from ``start`` on and each
    feature is an aggregate, ``(name, SQL aggregate)``, per category if
    ``category`` is given; without, observations are numbered in ``order`` and
    features are plain expressions. ``fill`` treats missing values: ``zero``,
    ``ffill``, ``mean`` or ``drop`` (of the whole observation).
    """

    features: tuple[tuple[str, str], ...]
    keys: tuple[str, ...] = ()
    order: tuple[str, ...] = ()
    time: str | None = None
    start: str | None = None
    bucket_seconds: int | None = None
    buckets: int | None = None
    category: str | None = None
    categories: tuple[str, ...] = ()
    label: str | None = None
    fill: str = "zero"


def build(rows: DataFrame, spec: SeriesSpec) -> DataFrame:
    """series_id, t, x and y of a table as ``spec`` says; buckets without rows are filled in."""
    # a bar within a key is escaped, so different keys give different ids
    part = lambda k: F.coalesce(F.regexp_replace(F.col(k).cast("string"), r"([\\|])", r"\\$1"), F.lit(r"\N"))
    key = F.concat_ws("|", *[part(k) for k in spec.keys]) if spec.keys else F.lit("all")
    rows = rows.withColumn("series_id", key)
    if spec.bucket_seconds:
        micros = F.unix_micros(F.col(spec.time).cast("timestamp")) - F.unix_micros(F.lit(spec.start).cast("timestamp"))
        rows = rows.withColumn("t", F.floor(micros / (spec.bucket_seconds * 1_000_000)))
        grouped = rows.groupBy("series_id", "t")
        names = [n for n, _ in spec.features]
        if spec.category:
            grouped = grouped.pivot(spec.category, list(spec.categories))
            names = [f"{c}_{n}" for c in spec.categories for n in names]
        made = grouped.agg(*[F.expr(e).alias(n) for n, e in spec.features])
        if spec.category and len(spec.features) == 1:
            made = made.toDF("series_id", "t", *names)
        last = F.lit(spec.buckets - 1) if spec.buckets else F.max("t")
        grid = made.groupBy("series_id").agg(last.cast("long").alias("last"))
        grid = grid.select("series_id", F.explode(F.sequence(F.lit(0).cast("long"), F.col("last"))).alias("t"))
        made = grid.join(made, ["series_id", "t"], "left")
        y = F.lit(None).cast("int")
    else:
        made = dense_by(rows, ["series_id"], list(spec.order)).withColumn("t", F.col("t").cast("long"))
        names = [n for n, _ in spec.features]
        made = made.withColumns({n: F.expr(e) for n, e in spec.features})
        y = F.expr(spec.label).cast("int") if spec.label else F.lit(None).cast("int")
    values = [F.col(n).cast("double") for n in names]
    match spec.fill:
        case "zero":
            values = [F.coalesce(v, F.lit(0.0)) for v in values]
        case "ffill":
            order = Window.partitionBy("series_id").orderBy("t").rowsBetween(Window.unboundedPreceding, 0)
            values = [F.last(v, ignorenulls=True).over(order) for v in values]
        case "mean":
            means = made.groupBy("series_id").agg(*[F.avg(F.col(n).cast("double")).alias(f"_{n}") for n in names])
            made = made.join(means, "series_id")
            values = [F.coalesce(v, F.col(f"_{n}")) for v, n in zip(values, names, strict=True)]
        case "drop":
            made = made.where(F.greatest(*[F.isnull(v).cast("int") for v in values], F.lit(0)) == 0)
        case _:
            raise ValueError(f"no fill {spec.fill}")
    return made.select("series_id", "t", F.array(*values).alias("x"), y.alias("y"))
