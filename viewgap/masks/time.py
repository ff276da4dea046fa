"""Windowed dispersion and the time mask, as Spark columns and as numpy over packed inputs.

Statistics of a window that ends at its position, with W values:

======================  =====================================================
``vmr_sample``          sample variance / mean
``vmr_inclusive``       W + 1 values, squared deviations over W - 1, / mean
``vmr_pop``             population variance / mean, by moments
``printed_avg``         (mean of squares plus squared mean) / mean
``printed_fft``         (sum of squares plus squared sum) / (sum times W)
``cv``, ``std``         sample deviation / mean, sample deviation
``raw``, ``mean``       the value itself, the window's mean
======================  =====================================================

Values of all features are added up. Means are guarded against zero.
"""

from __future__ import annotations

from functools import cache

import numpy as np
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

STATS = ("vmr_sample", "vmr_inclusive", "vmr_pop", "printed_avg", "printed_fft", "cv", "std", "raw", "mean")
EPS = 1e-8


def choose_engine(length: int, window: int) -> str:
    """Frames for short windows, running sums for longer ones, transforms once windows near the input's length."""
    if window <= 16:
        return "frame"
    return "prefix" if window * 4 <= length else "fft"


def _guard(mean: Column, how: str) -> Column:
    if how == "none":
        return F.nullif(mean, F.lit(0.0))
    return F.greatest(F.abs(mean), F.lit(EPS))


def _from_sums(n: Column, s1: Column, s2: Column, x: Column, stat: str, width: int, guard: str) -> Column:
    """A statistic from a window's count and sums."""
    mean = s1 / n
    pop = F.greatest(s2 / n - mean * mean, F.lit(0.0))
    sample = F.try_divide(F.greatest(s2 - s1 * mean, F.lit(0.0)), F.when(n > 1, n - 1))
    match stat:
        case "vmr_sample":
            return sample / _guard(mean, guard)
        case "vmr_inclusive":
            return F.try_divide(F.greatest(s2 - s1 * mean, F.lit(0.0)), F.when(n > 2, n - 2)) / _guard(mean, guard)
        case "vmr_pop":
            return pop / _guard(mean, guard)
        case "printed_avg":
            return (s2 / n + mean * mean) / _guard(mean, guard)
        case "printed_fft":
            return (s2 + s1 * s1) / (_guard(s1, guard) * width)
        case "cv":
            return F.sqrt(sample) / _guard(mean, guard)
        case "std":
            return F.sqrt(sample)
        case "raw":
            return x
        case "mean":
            return mean
    raise ValueError(f"no statistic {stat}")


def _frame_value(x: Column, frame, stat: str, width: int, guard: str) -> Column:
    mean = F.avg(x).over(frame)
    n = F.count(x).over(frame)
    match stat:
        case "vmr_sample":
            return F.var_samp(x).over(frame) / _guard(mean, guard)
        case "vmr_inclusive":
            return F.try_divide(F.var_pop(x).over(frame) * n, F.when(n > 2, n - 2)) / _guard(mean, guard)
        case "vmr_pop":
            return F.var_pop(x).over(frame) / _guard(mean, guard)
        case "cv":
            return F.stddev_samp(x).over(frame) / _guard(mean, guard)
        case "std":
            return F.stddev_samp(x).over(frame)
        case "raw":
            return x
        case "mean":
            return mean
    return _from_sums(n, F.sum(x).over(frame), F.sum(x * x).over(frame), x, stat, width, guard)


def dispersion(
    series: DataFrame,
    window: int = 10,
    stat: str = "vmr_pop",
    engine: str = "frame",
    n_features: int = 1,
    length: int = 100,
    edge: str = "partial",
    align: str = "trailing",
    guard: str = "abs_eps",
) -> DataFrame:
    """``series`` (series_id, t, x) with win and disp; windows do not reach over an input's start.

    ``frame`` asks the window frame for each statistic, ``prefix`` differences
    running sums, ``array`` slices the packed input, ``fft`` sums by
    transforms. All agree; one exchange by (series_id, win) serves each. With
    ``edge="null"`` positions of shorter windows have no value, with
    ``"circular"`` (fft only) they wrap.
    """
    rows = series.withColumn("win", F.floor(F.col("t") / length))
    keys = Window.partitionBy("series_id", "win").orderBy("t")
    span = window + 1 if stat == "vmr_inclusive" else window
    if engine in ("frame", "prefix"):
        values = []
        lead = (span - 1) // 2 if align == "centred" else 0
        frame = keys.rowsBetween(-(span - 1) + lead, lead)
        for k in range(n_features):
            x = F.col("x")[k]
            if engine == "frame":
                values.append(_frame_value(x, frame, stat, span, guard))
            else:
                running = keys.rowsBetween(Window.unboundedPreceding, 0)
                sums = []
                for power in (F.lit(1.0), x, x * x):
                    total = F.sum(power).over(running)
                    sums.append(total - F.coalesce(F.lag(total, span).over(keys), F.lit(0.0)))
                values.append(_from_sums(*sums, x, stat, span, guard))
        disp = values[0]
        for v in values[1:]:
            disp = disp + v
        if edge == "null":
            disp = F.when(F.row_number().over(keys) >= span, disp)
        return rows.withColumn("disp", disp)
    return _packed_dispersion(rows, window, stat, engine, length, edge, align, guard)


def _packed_dispersion(rows, window, stat, engine, length, edge, align, guard):
    import pyarrow as pa

    from viewgap.series import pack, packed_arrays

    packed = pack(rows, length=length)
    span = window + 1 if stat == "vmr_inclusive" else window

    def run(batches):
        for batch in batches:
            x, keep, _ = packed_arrays(batch, length)
            ids, win, at, value = [], [], [], []
            for k in range(len(x)):
                n = int(keep[k].sum())
                v = values(x[k : k + 1, :n], span, stat, engine, edge, align, guard)[0]
                ids += [batch.column(0)[k].as_py()] * n
                w, t0 = batch.column(1)[k].as_py(), batch.column(2)[k].as_py()
                win += [w] * n
                at += list(range(t0, t0 + n))
                value += [None if np.isnan(z) else float(z) for z in v]
            yield pa.RecordBatch.from_arrays([pa.array(ids, pa.string()), pa.array(win, pa.int64()), pa.array(at, pa.int64()), pa.array(value, pa.float64())], ["series_id", "win", "t", "disp"])

    return packed.select("series_id", "win", "t0", "n", "x").mapInArrow(run, "series_id string, win long, t long, disp double")


@cache
def fast_size(n: int) -> int:
    """The least length from ``n`` on whose transform is quick: no prime factor above seven."""
    rest = n
    for prime in (2, 3, 5, 7):
        while rest % prime == 0:
            rest //= prime
    return n if rest == 1 else fast_size(n + 1)


def window_sums(x: np.ndarray, span: int, engine: str = "fft", edge: str = "partial", align: str = "trailing") -> tuple[np.ndarray, ...]:
    """Counts, sums and sums of squares of the windows along axis 1 of (batch, steps, features)."""
    b, s, n = x.shape
    lead = (span - 1) // 2 if align == "centred" else 0
    if engine == "fft":
        size = s if edge == "circular" else fast_size(s + span - 1)
        ones = np.zeros(size)
        ones[:span] = 1.0
        kernel = np.fft.rfft(ones)
        both = np.stack([x, x * x])
        out = np.fft.irfft(np.fft.rfft(both, n=size, axis=2) * kernel[:, None], n=size, axis=2)
        s1, s2 = out[0][:, lead : lead + s], out[1][:, lead : lead + s]
        if edge == "circular" and lead:
            s1, s2 = (np.roll(o, -lead, axis=1)[:, :s] for o in out)
    else:
        # each position's window on its own: the two loops that the transform replaces
        s1, s2 = np.empty_like(x), np.empty_like(x)
        for t in range(s):
            part = x[:, max(0, t - span + 1 + lead) : t + 1 + lead]
            s1[:, t], s2[:, t] = part.sum(axis=1), (part * part).sum(axis=1)
    at = np.arange(s)
    count = np.minimum(at + lead, s - 1) - np.maximum(at - span + 1 + lead, 0) + 1
    if edge == "circular":
        count = np.full(s, span)
    return count[None, :, None].astype(float), s1, s2


def values(x: np.ndarray, span: int, stat: str, engine: str = "fft", edge: str = "partial", align: str = "trailing", guard: str = "abs_eps") -> np.ndarray:
    """A statistic of (batch, steps, features), added over features; NaN where undefined.

    Variances do not change when a feature is shifted, so sums are taken about
    each feature's mean, which keeps digits.
    """
    if stat == "raw":
        return x.sum(axis=2)
    shift = x.mean(axis=1, keepdims=True) if stat in ("vmr_sample", "vmr_inclusive", "vmr_pop", "cv", "std") else 0.0
    n, s1, s2 = window_sums(x - shift, span, engine, edge, align)
    mean = s1 / n + shift
    held = np.maximum(np.abs(mean), EPS) if guard == "abs_eps" else np.where(mean == 0, np.nan, mean)
    square = np.maximum(s2 - s1 * s1 / n, 0.0)
    with np.errstate(divide="ignore", invalid="ignore"):
        sample = np.where(n > 1, square / np.maximum(n - 1, 1), np.nan)
        match stat:
            case "vmr_sample":
                v = sample / held
            case "vmr_inclusive":
                v = np.where(n > 2, square / np.maximum(n - 2, 1), np.nan) / held
            case "vmr_pop":
                v = square / n / held
            case "printed_avg":
                v = (s2 / n + mean * mean) / held
            case "printed_fft":
                v = (s2 + s1 * s1) / (np.maximum(np.abs(s1), EPS) * span)
            case "cv":
                v = np.sqrt(sample) / held
            case "std":
                v = np.sqrt(sample)
            case "mean":
                v = mean
            case _:
                raise ValueError(f"no statistic {stat}")
    out = v.sum(axis=2)
    if edge == "null":
        out[:, : span - 1] = np.nan
    return out


def select(rows: DataFrame, pct: int, value: str = "disp", length: int = 100) -> DataFrame:
    """Flag the (pct * n div 100) largest values of each input; ties go to the earlier position."""
    every = Window.partitionBy("series_id", "win")
    order = every.orderBy(F.desc_nulls_last(F.round(value, 9)), "t")
    k = F.floor(F.count(F.lit(1)).over(every) * pct / 100)
    return rows.withColumn("masked", F.row_number().over(order) <= k)


def hashed(t: Column, seed: int) -> Column:
    """A reproducible draw for the random mask; plain arithmetic, so any engine can repeat it."""
    return F.pmod(t * F.lit(2654435761) + F.lit(seed), F.lit(4294967296))


def top_positions(value: np.ndarray, keep: np.ndarray, pct: int) -> np.ndarray:
    """The time mask over packed inputs (batch, steps): largest values first, earlier on ties, none in padding."""
    n = keep.sum(axis=1)
    k = n * pct // 100
    key = np.where(keep, np.round(np.nan_to_num(value, nan=-np.inf), 9), -np.inf)
    order = np.argsort(-key, axis=1, kind="stable")
    rank = np.empty_like(order)
    np.put_along_axis(rank, order, np.arange(value.shape[1])[None, :].repeat(len(value), 0), axis=1)
    return (rank < k[:, None]) & keep
