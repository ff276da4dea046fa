"""The spectrum mask: transform, amplitude, selection, substitution and inverse.

Spark has no complex type, so a bin is a row with re and im. The SQL form
joins positions with bins and sums; the packed form is numpy in an Arrow map.
"""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def dft_sql(rows: DataFrame) -> DataFrame:
    """Bins of each (series_id, win, feature) from rows with pos (from 0), n and v.

    Quadratic in the input's length, which is fixed; used as the plain form.
    """
    bins = F.explode(F.sequence(F.lit(0), (F.col("n") - 1).cast("int"))).alias("bin")
    wide = rows.select("series_id", "win", "feature", "pos", "n", "v", bins)
    angle = F.lit(2 * math.pi) * F.pmod(F.col("bin") * F.col("pos"), F.col("n")) / F.col("n")
    return wide.groupBy("series_id", "win", "feature", "n", "bin").agg(
        F.sum(F.col("v") * F.cos(angle)).alias("re"), F.sum(-F.col("v") * F.sin(angle)).alias("im")
    )


def amplitude(bins: DataFrame) -> DataFrame:
    return bins.withColumn("amp", F.hypot("re", "im"))


def select_bins(bins: DataFrame, pct: int, rule: str = "low", seed: int = 42) -> DataFrame:
    """Flag the (pct * n div 100) bins of each feature: least amplitude, highest index or by hash."""
    every = Window.partitionBy("series_id", "win", "feature")
    if rule == "low":
        order = every.orderBy(F.round("amp", 9), "bin")
    elif rule == "high":
        order = every.orderBy(F.desc(F.least("bin", F.col("n") - F.col("bin"))), "bin")
    elif rule == "random":
        order = every.orderBy(F.pmod((F.col("bin") + 1) * F.lit(2654435761) + F.lit(seed), F.lit(4294967296)), "bin")
    else:
        return bins.withColumn("masked", F.lit(False))
    return bins.withColumn("masked", F.row_number().over(order) <= F.floor(F.col("n") * pct / 100))


def substitute(bins: DataFrame, m_re: float, m_im: float) -> DataFrame:
    return bins.withColumn("re", F.when(F.col("masked"), F.lit(m_re)).otherwise(F.col("re"))).withColumn(
        "im", F.when(F.col("masked"), F.lit(m_im)).otherwise(F.col("im"))
    )


def idft_sql(bins: DataFrame) -> DataFrame:
    """The real part of the inverse: pos and v for each (series_id, win, feature)."""
    at = F.explode(F.sequence(F.lit(0), (F.col("n") - 1).cast("int"))).alias("pos")
    wide = bins.select("series_id", "win", "feature", "n", "bin", "re", "im", at)
    angle = F.lit(2 * math.pi) * F.pmod(F.col("bin") * F.col("pos"), F.col("n")) / F.col("n")
    return wide.groupBy("series_id", "win", "feature", "n", "pos").agg(
        (F.sum(F.col("re") * F.cos(angle) - F.col("im") * F.sin(angle)) / F.first("n")).alias("v")
    )


def low_bins(x: np.ndarray, pct: int, rule: str = "low", spectrum: str = "full", seed: int = 42) -> tuple[np.ndarray, np.ndarray]:
    """(spectrum, mask) along axis 1 of (batch, steps, features).

    ``half`` keeps conjugate pairs together: bins of the real transform, whose
    count is the share of all steps, rounded down to whole bins of the half.
    """
    n = x.shape[1]
    z = np.fft.fft(x, axis=1) if spectrum == "full" else np.fft.rfft(x, axis=1)
    m = z.shape[1]
    k = m * pct // 100
    if rule == "none" or not k:
        return z, np.zeros(z.shape, dtype=bool)
    index = np.arange(m)
    if rule == "low":
        key = np.round(np.abs(z), 9)
    elif rule == "high":
        fold = np.minimum(index, n - index)
        key = np.broadcast_to(-fold[None, :, None].astype(float), z.shape)
    else:
        draw = ((index + 1) * 2654435761 + seed) % 4294967296
        key = np.broadcast_to(draw[None, :, None].astype(float), z.shape)
    order = np.argsort(key, axis=1, kind="stable")
    mask = np.zeros(z.shape, dtype=bool)
    np.put_along_axis(mask, order[:, :k], True, axis=1)
    return z, mask


def inverse_parts(z: np.ndarray, mask: np.ndarray, n: int, spectrum: str = "full") -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """The inverse with masked bins at zero, and the responses to a constant of 1 and of the imaginary unit in them."""
    rest = np.where(mask, 0, z)
    if spectrum == "full":
        unit = np.fft.ifft(mask.astype(float), axis=1)
        return np.fft.ifft(rest, axis=1).real, unit.real, -unit.imag
    one = mask.astype(complex)
    return (np.fft.irfft(rest, n=n, axis=1), np.fft.irfft(one, n=n, axis=1), np.fft.irfft(1j * one, n=n, axis=1))
