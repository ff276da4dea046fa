"""Generated carriers and anomaly injectors of five kinds."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

KINDS = ("global", "contextual", "seasonal", "trend", "shape")


def draw(t, seed: int, mod: int):
    """A reproducible number below ``mod`` from t."""
    return F.pmod(F.floor(F.pmod(t * F.lit(1103515245) + F.lit(12345 + seed), F.lit(2147483648)) / 65536), F.lit(mod))


def carrier(spark: SparkSession, n: int, period: float = 25.0, noise: float = 0.05, seed: int = 0) -> DataFrame:
    """A clean wave above zero with bounded noise."""
    t = F.col("t")
    wobble = (draw(t, seed, 1000).cast("double") / 500 - 1) * noise
    value = 10 + F.sin(F.lit(2 * math.pi) * t / period) + wobble
    return spark.range(n).select(F.lit("made").alias("series_id"), F.col("id").alias("t")).withColumn("v", value)


def inject(rows: DataFrame, kind: str, rate_pct: int = 5, magnitude: float = 3.0, seed: int = 0, period: float = 25.0, stretch: int = 25) -> DataFrame:
    """Add anomalies of one kind: x, y and kind.

    Single observations: ``global`` leaves the range, ``contextual`` takes a
    value that is usual elsewhere in the wave. Stretches: ``seasonal`` changes
    the period, ``trend`` adds a slope, ``shape`` squares the wave.
    """
    t, v = F.col("t"), F.col("v")
    slot = F.floor(t / stretch)
    single = draw(t, seed + 7, 100) < rate_pct
    part = F.pmod(slot * 37 + seed, F.lit(100)) < rate_pct
    phase = F.lit(2 * math.pi) * t / period
    match kind:
        case "global":
            on, value = single, v + magnitude
        case "contextual":
            on, value = single, v - 2 * F.sin(phase)
        case "seasonal":
            on, value = part, v - F.sin(phase) + F.sin(phase * 2.5)
        case "trend":
            on, value = part, v + magnitude * F.pmod(t, F.lit(stretch)) / stretch
        case "shape":
            on, value = part, v - F.sin(phase) + F.signum(F.sin(phase))
        case _:
            raise ValueError(f"no kind {kind}")
    return rows.select("series_id", "t", F.array(F.when(on, value).otherwise(v)).alias("x"), on.cast("int").alias("y"), F.lit(kind).alias("kind"))
