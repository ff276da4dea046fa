"""Accuracy measures: adjusted and raw precision, recall, F1, and views of the scores."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def runs(rows: DataFrame, keys: list[str]) -> DataFrame:
    """Add run: a number for each maximal stretch of equal y in t."""
    order = Window.partitionBy(*keys).orderBy("t")
    change = F.coalesce((F.col("y") != F.lag("y").over(order)).cast("int"), F.lit(0))
    return rows.withColumn("run", F.sum(change).over(order.rowsBetween(Window.unboundedPreceding, 0)))


def point_adjust(rows: DataFrame, keys: list[str]) -> DataFrame:
    """Within each stretch of labels, one hit marks all of it; elsewhere predictions stay."""
    whole = Window.partitionBy(*keys, "run")
    return runs(rows, keys).withColumn("pred", F.when(F.col("y") == 1, F.max("pred").over(whole)).otherwise(F.col("pred"))).drop("run")


def point_adjust_long(rows: DataFrame, keys: list[str], chunk: int = 1_000_000) -> DataFrame:
    """The same for series too long for one task.

    Stretches are found within chunks of t. Only those that touch a chunk's
    first or last place can go on in another chunk: two rows a chunk at most,
    which are joined up and sent back. All others are settled in their chunk.
    """
    rows = rows.withColumn("_chunk", F.floor(F.col("t") / chunk))
    inner = [*keys, "_chunk"]
    marked = runs(rows, inner)
    every = marked.where("y = 1").groupBy(*inner, "run").agg(F.max("pred").alias("hit"), F.min("t").alias("lo"), F.max("t").alias("hi"))
    edge = (F.col("lo") == F.col("_chunk") * chunk) | (F.col("hi") == (F.col("_chunk") + 1) * chunk - 1)
    part = every.where(edge)
    order = Window.partitionBy(*keys).orderBy("lo")
    joined = part.withColumn("new", F.coalesce((F.col("lo") != F.lag("hi").over(order) + 1).cast("int"), F.lit(1)))
    joined = joined.withColumn("whole", F.sum("new").over(order.rowsBetween(Window.unboundedPreceding, 0)))
    hits = joined.withColumn("hit", F.max("hit").over(Window.partitionBy(*keys, "whole"))).select(*inner, "run", "hit")
    hits = hits.unionByName(every.where(~edge).select(*inner, "run", "hit"))
    return (
        marked.join(hits, [*inner, "run"], "left")
        .withColumn("pred", F.when(F.col("y") == 1, F.col("hit")).otherwise(F.col("pred")))
        .drop("run", "hit", "_chunk")
    )


def _ratio(a: Column, b: Column) -> Column:
    return F.coalesce(F.try_divide(a.cast("double"), b.cast("double")), F.lit(0.0))


def prf(rows: DataFrame, by: list[str]) -> DataFrame:
    """tp, fp, fn and precision, recall and F1 in percent; 0 where undefined."""
    hit = lambda y, p: F.count_if((F.col("y") == y) & (F.col("pred") == p))
    counts = rows.groupBy(*by).agg(hit(1, 1).alias("tp"), hit(0, 1).alias("fp"), hit(1, 0).alias("fn"))
    p, r = _ratio(F.col("tp"), F.col("tp") + F.col("fp")), _ratio(F.col("tp"), F.col("tp") + F.col("fn"))
    return counts.select(*by, "tp", "fp", "fn", (p * 100).alias("p"), (r * 100).alias("r"), (_ratio(2 * p * r, p + r) * 100).alias("f1"))


def report(rows: DataFrame, by: list[str], keys: list[str]) -> DataFrame:
    """Adjusted figures with the raw F1 beside them, over the test split; a series may be too long for one task."""
    test = rows.where(F.col("split") == "test").select(*dict.fromkeys([*by, *keys, "t", "y", "pred"]))
    raw = prf(test, by).select(*by, F.col("f1").alias("f1_raw"))
    return prf(point_adjust_long(test, keys, 100_000), by).join(raw, by)


def macro_average(report: DataFrame, by: str = "model") -> DataFrame:
    """Means of p, r and f1 over datasets, each on its own."""
    return report.groupBy(by).agg(*[F.avg(c).alias(c) for c in ("p", "r", "f1")])


def anomaly_ratio(rows: DataFrame, by: list[str]) -> DataFrame:
    return rows.groupBy(*by).agg(F.avg("y").alias("ratio"))


def score_cdf(scores: DataFrame, points: int = 100) -> DataFrame:
    """Shares of validation and test scores at or below ``points`` levels of their common range."""
    held = scores.where(F.col("split").isin("validation", "test"))
    span = held.agg(F.min("score").alias("lo"), F.max("score").alias("hi"))
    levels = span.select(F.explode(F.sequence(F.lit(1), F.lit(points))).alias("k"), "lo", "hi").select(
        "k", (F.col("lo") + (F.col("hi") - F.col("lo")) * F.col("k") / points).alias("level")
    )
    # a score counts at its own level and all above it: bucket once, then run sums over the levels
    bucket = F.least(F.lit(points), F.greatest(F.lit(1), F.ceil((F.col("score") - F.col("lo")) / F.nullif(F.col("hi") - F.col("lo"), F.lit(0.0)) * points))).cast("int")
    counts = held.crossJoin(F.broadcast(span)).groupBy("split", F.coalesce(bucket, F.lit(1)).alias("k")).agg(F.count(F.lit(1)).alias("n"))
    grid = levels.crossJoin(F.broadcast(held.select("split").distinct()))
    full = grid.join(counts, ["split", "k"], "left").fillna(0, ["n"])
    order = Window.partitionBy("split").orderBy("k")
    return full.select("split", "k", "level", (F.sum("n").over(order) / F.sum("n").over(Window.partitionBy("split"))).alias("cdf"))


def cdf_gap(cdf: DataFrame) -> DataFrame:
    """Greatest and mean distance between the two splits' curves."""
    wide = cdf.groupBy("k").agg(F.max(F.when(F.col("split") == "validation", F.col("cdf"))).alias("v"), F.max(F.when(F.col("split") == "test", F.col("cdf"))).alias("t"))
    gap = F.abs(F.col("v") - F.col("t"))
    return wide.agg(F.max(gap).alias("sup_gap"), F.avg(gap).alias("area_gap"))


def separation(rows: DataFrame) -> DataFrame:
    """Mean and median score of labelled and other observations."""
    return rows.groupBy("y").agg(F.count(F.lit(1)).alias("n"), F.avg("score").alias("mean_score"), F.percentile("score", F.lit(0.5)).alias("median_score"))


def mask_lift(rows: DataFrame) -> DataFrame:
    """Share of labelled observations among the masked, relative to its share of all."""
    hit = F.sum(F.col("y") * F.col("masked").cast("int"))
    return rows.agg((hit / F.nullif(F.sum("y"), F.lit(0)) / F.nullif(F.avg(F.col("masked").cast("int")), F.lit(0.0))).alias("lift"))


def mask_overlap(one: DataFrame, two: DataFrame) -> DataFrame:
    """Jaccard overlap of two masks over the same observations."""
    a = one.where("masked").select("series_id", "t")
    b = two.where("masked").select("series_id", "t")
    both = a.withColumn("in_a", F.lit(1)).join(b.withColumn("in_b", F.lit(1)), ["series_id", "t"], "full")
    n = F.sum(F.coalesce(F.col("in_a") * F.col("in_b"), F.lit(0)))
    return both.agg((n / F.count(F.lit(1))).alias("jaccard"))


def delta(report: DataFrame, base: str = "full") -> DataFrame:
    """Each variant's F1 less that of ``base``, per dataset."""
    reference = report.where(F.col("model") == base).select("dataset", F.col("f1").alias("base_f1"))
    return report.join(F.broadcast(reference), "dataset").select("dataset", "model", "f1", (F.col("f1") - F.col("base_f1")).alias("delta"))


def rank_models(report: DataFrame) -> DataFrame:
    order = Window.partitionBy("dataset").orderBy(F.desc("f1"), "model")
    return report.select("dataset", "model", "f1", F.rank().over(Window.partitionBy("dataset").orderBy(F.desc("f1"))).alias("rank"), F.row_number().over(order).alias("place"))
