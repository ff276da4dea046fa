"""Operation counts per stage and the exponent that measured times follow."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def stages(n, inputs, features: int, length: int, window: int, dim: int, layers: int) -> list[tuple]:
    """Operations for n observations in so many inputs, stage by stage, with and without transforms; for numbers and columns."""
    log = math.log2(length)
    return [
        ("dispersion_loops", n * features * window),
        ("dispersion_fft", n * features * log),
        ("dispersion_prefix", n * features),
        ("spectrum_direct", n * features * length),
        ("spectrum_fft", n * features * log),
        ("embedding", n * features * dim),
        ("attention", inputs * 3.0 * layers * dim * length * length),
        ("projections", n * 3.0 * layers * dim * dim),
    ]


def model(spark: SparkSession, n: int, features: int, length: int, window: int, dim: int, layers: int) -> DataFrame:
    """Operations for n observations in full inputs."""
    return spark.createDataFrame([(s, float(v)) for s, v in stages(n, n / length, features, length, window, dim, layers)], "stage string, ops double")


def over(sizes: DataFrame, features: int, length: int, window: int, dim: int, layers: int) -> DataFrame:
    """Operations for series of the sizes ``n``, each cut into inputs of its own."""
    total = sizes.agg(F.sum("n").cast("double").alias("n"), F.sum(F.ceil(F.col("n") / length)).cast("double").alias("inputs"))
    made = stages(F.col("n"), F.col("inputs"), features, length, window, dim, layers)
    return total.select(F.explode(F.array(*[F.struct(F.lit(s).alias("stage"), v.alias("ops")) for s, v in made])).alias("made")).select("made.*")


def fit_exponent(times: DataFrame) -> DataFrame:
    """Slope of log seconds over log n: the power that the time grows with."""
    return times.agg(F.regr_slope(F.log("seconds"), F.log("n")).alias("exponent"))
