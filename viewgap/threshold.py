"""Thresholds from validation scores and the decision by them."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def fit(scores: DataFrame, flagged_bp: int, method: str = "exact", by: list[str] | None = None) -> DataFrame:
    """delta, the (1 - share) quantile of the validation scores, per ``by``.

    ``exact`` interpolates between values; ``approx`` and ``kll`` return values
    of the data within their error and merge over partitions and days.
    """
    q = (10_000 - flagged_bp) / 10_000
    held = scores.where(F.col("split") == "validation")
    match method:
        case "exact":
            delta = F.percentile("score", F.lit(q))
        case "approx":
            delta = F.percentile_approx("score", F.lit(q), F.lit(10_000))
        case "kll":
            delta = F.expr(f"kll_sketch_get_quantile_double(kll_sketch_agg_double(score), {q}D)")
        case _:
            raise ValueError(f"no method {method}")
    return held.groupBy(*(by or [])).agg(delta.alias("delta"))


def apply(scores: DataFrame, delta: DataFrame, by: list[str] | None = None) -> DataFrame:
    """Add delta and pred; a score equal to its threshold is an anomaly."""
    joined = scores.join(F.broadcast(delta), by, "left") if by else scores.crossJoin(F.broadcast(delta))
    return joined.withColumn("pred", F.when(F.col("score") >= F.col("delta"), 1).otherwise(0))
