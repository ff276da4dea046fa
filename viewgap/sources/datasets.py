"""Eight stand-in datasets over the given tables: series_id, t, x, y.

Labels are table columns or injected by integer arithmetic on t, so any engine
can repeat them. Injection covers the whole series, training data included.
"""

from __future__ import annotations

import math
from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from viewgap.series import dense_by, split
from viewgap.sources.tables import micros, read

DAY = 86_400_000_000
PLANT_START, PLANT_DAYS = 788_918_400_000_000 + DAY, 2499  # 1995-01-02
EVENTS_START = 1_704_067_200_000_000  # 2024-01-01
GROUPS = [("A", "F"), ("A", "O"), ("N", "F"), ("N", "O"), ("R", "F"), ("R", "O")]
EVENT_TYPES = ["click", "error", "purchase", "signup", "view"]


def segments(every: int, mult: int, mod: int, below: int) -> Column:
    """1 in chosen stretches of ``every`` observations."""
    return F.when(F.pmod(F.floor(F.col("t") / every) * mult, F.lit(mod)) < below, 1).otherwise(0)


def _zero(c: Column) -> Column:
    return F.coalesce(c, F.lit(0.0)).cast("double")


def plant_daily(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One series of days: statistics of six line groups and of the day's orders."""
    day = lambda c: F.floor((micros(c) - PLANT_START) / DAY)
    lines = read(spark, sf_dir, "lineitem").withColumn("t", day("l_shipdate"))
    aggs: list[Column] = []
    for flag, status in GROUPS:
        on = (F.col("l_returnflag") == flag) & (F.col("l_linestatus") == status)
        q, p, d, x = (F.when(on, F.col(c)) for c in ("l_quantity", "l_extendedprice", "l_discount", "l_tax"))
        name = f"{flag}{status}_"
        aggs += [
            F.count(q).alias(name + "n"), F.sum(q).alias(name + "sq"), F.avg(q).alias(name + "aq"), F.max(q).alias(name + "mq"),
            F.sum(p).alias(name + "sp"), F.avg(p).alias(name + "ap"), F.avg(d).alias(name + "ad"), F.avg(x).alias(name + "ax"),
        ]
    by_day = lines.groupBy("t").agg(*aggs)
    orders = read(spark, sf_dir, "orders").withColumn("t", day("o_orderdate")).groupBy("t")
    orders = orders.agg(F.count("o_totalprice").alias("o_n"), F.sum("o_totalprice").alias("o_s"), F.avg("o_totalprice").alias("o_a"))
    grid = spark.range(PLANT_DAYS).withColumnRenamed("id", "t")
    wide = grid.join(by_day, "t", "left").join(orders, "t", "left").withColumn("y", segments(25, 37, 33, 4))
    names = [c for c in wide.columns if c not in ("t", "y")]
    moved = [_zero(F.col(c)) * F.when((F.col("y") == 1) & F.lit(c.startswith("AF_")), 3.0).otherwise(1.0) for c in names]
    return wide.select(F.lit("plant").alias("series_id"), "t", F.array(*moved).alias("x"), "y")


def server_hourly(spark: SparkSession, sf_dir: str, minutes: int = 60) -> DataFrame:
    """One series of time buckets: statistics of each event type."""
    width = minutes * 60_000_000
    rows = read(spark, sf_dir, "events").withColumn("t", F.floor((micros("ts") - EVENTS_START) / width))
    aggs, names = [], []
    for kind in EVENT_TYPES:
        v = F.when(F.col("event_type") == kind, F.col("value"))
        for name, agg in (("n", F.count(v)), ("s", F.sum(v)), ("a", F.avg(v)), ("d", F.stddev_pop(v)), ("m", F.max(v))):
            names.append(f"{kind}_{name}")
            aggs.append(agg.alias(names[-1]))
    wide = spark.range(30 * 24 * 60 // minutes).withColumnRenamed("id", "t").join(rows.groupBy("t").agg(*aggs), "t", "left")
    wide = wide.withColumn("y", segments(20, 37, 18, 5))
    moved = [_zero(F.col(c)) * F.when((F.col("y") == 1) & F.lit(c[-2:] in ("_n", "_s")), 2.0).otherwise(1.0) for c in names]
    return wide.select(F.lit("servers").alias("series_id"), "t", F.array(*moved).alias("x"), "y")


def fleet(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A series per supplier over its lines, with measures of the part and the order."""
    lines = read(spark, sf_dir, "lineitem")
    parts = read(spark, sf_dir, "part").select("p_partkey", "p_size", "p_retailprice")
    orders = read(spark, sf_dir, "orders").select("o_orderkey", "o_totalprice")
    rows = lines.join(parts, F.col("l_partkey") == F.col("p_partkey")).join(orders, F.col("l_orderkey") == F.col("o_orderkey"))
    rows = dense_by(rows, ["l_suppkey"], ["l_shipdate", "l_orderkey", "l_linenumber", "l_partkey"])
    x = F.array(*[F.col(c).cast("double") for c in ("l_quantity", "l_extendedprice", "l_discount", "l_tax", "p_size", "p_retailprice", "o_totalprice")])
    return rows.select(F.col("l_suppkey").cast("string").alias("series_id"), F.col("t").cast("long"), x.alias("x"), F.when(F.col("l_quantity") >= 49, 1).otherwise(0).alias("y"))


def probe_vectors(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One series of vectors: their first 55 components, shifted to be positive."""
    v = read(spark, sf_dir, "embeddings")
    x = F.transform(F.slice("embedding", 1, 55), lambda e: e.cast("double") + 1.0)
    return v.select(F.lit("probes").alias("series_id"), F.col("vec_id").alias("t"), x.alias("x"), F.when(F.col("label") == 0, 1).otherwise(0).alias("y"))


#: Names of the measures that follow, before the language flags.
MEASURES = (
    "chars bytes beyond_ascii spaces lines digits capitals vowels points quotes brackets at slash dash hash "
    "space_share digit_share capital_share vowel_share point_share per_space"
).split()


def text_measures() -> list[tuple[str, Column]]:
    """Twenty-five shape measures of a text."""
    text, n = F.col("text"), F.col("n_chars").cast("double")
    # one character is sought by its bytes, which costs far less than a lookup of every character
    without = lambda chars: F.translate(text, chars, "") if len(chars) > 1 else F.replace(text, F.lit(chars), F.lit(""))
    count = lambda chars: (F.length("text") - F.length(without(chars))).cast("double")
    capitals, digits, vowels, points = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "0123456789", "aeiou", ".,;:!?"
    share = lambda c: F.coalesce(F.try_divide(c, n), F.lit(0.0))
    size = F.octet_length("text").cast("double")
    out = [
        ("chars", n), ("bytes", size), ("beyond_ascii", size - n), ("spaces", count(" ")), ("lines", count("\n")), ("digits", count(digits)),
        ("capitals", count(capitals)), ("vowels", count(vowels)), ("points", count(points)), ("quotes", count("\"'")), ("brackets", count("()[]{}")),
        ("at", count("@")), ("slash", count("/")), ("dash", count("-")), ("hash", count("#")),
        ("space_share", share(count(" "))), ("digit_share", share(count(digits))), ("capital_share", share(count(capitals))),
        ("vowel_share", share(count(vowels))), ("point_share", share(count(points))), ("per_space", n / (count(" ") + 1)),
    ]
    return out + [(f"is_{c}", F.when(F.col("lang") == c, 1.0).otherwise(0.0)) for c in ("en", "de", "fr", "es")]


def labelled_feed(spark: SparkSession, sf_dir: str, label: str = "toxic") -> DataFrame:
    """One series over the labelled documents: shape measures of their texts."""
    docs, marks = read(spark, sf_dir, "documents"), read(spark, sf_dir, "labels")
    hit = F.when(F.col(label) == (1 if label == "toxic" else 0), 1).otherwise(0)
    rows = docs.join(marks, "doc_id").select("doc_id", F.array(*[c for _, c in text_measures()]).alias("x"), hit.alias("y"), F.lit("feed").alias("series_id"))
    # ranks over one long series come from range partitions and their counts
    from viewgap.series import dense_over_all

    return dense_over_all(rows, "doc_id", 32).select("series_id", F.col("t").cast("long").alias("t"), "x", "y")


def spike_raw(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = read(spark, sf_dir, "events")
    return rows.select(F.lit("spikes").alias("series_id"), F.col("event_id").alias("t"), F.array("value").alias("x"), F.when(F.col("value") >= 150, 1).otherwise(0).alias("y"))


def _carrier(period: Column | float) -> Column:
    return F.lit(10.0) + F.sin(F.lit(2 * math.pi) * F.col("t") / period) + F.col("value") / 2000


def clean_wave(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The noisy wave over all events before anything is injected: series_id, t, v."""
    rows = read(spark, sf_dir, "events").select(F.col("event_id").alias("t"), "value")
    return rows.select(F.lit("made").alias("series_id"), "t", _carrier(F.lit(25.0)).alias("v"))


def spike_label() -> Column:
    """About one observation in twenty, by a linear congruence of t."""
    draw = F.pmod(F.col("t") * F.lit(1103515245) + F.lit(12345), F.lit(2147483648))
    return F.when(F.pmod(F.floor(draw / 65536), F.lit(20)) == 0, 1).otherwise(0)


def spike_carrier(spark: SparkSession, sf_dir: str, magnitude: float = 3.0) -> DataFrame:
    """A noisy wave with single observations lifted."""
    rows = read(spark, sf_dir, "events").select(F.col("event_id").alias("t"), "value").withColumn("y", spike_label())
    return rows.select(F.lit("wave").alias("series_id"), "t", F.array(_carrier(F.lit(25.0)) + F.col("y") * magnitude).alias("x"), "y")


def season_single(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A noisy wave whose period drops from 25 to 10 in some stretches."""
    rows = read(spark, sf_dir, "events").select(F.col("event_id").alias("t"), "value").withColumn("y", segments(25, 7, 20, 1))
    period = F.when(F.col("y") == 1, 10.0).otherwise(25.0)
    return rows.select(F.lit("season").alias("series_id"), "t", F.array(_carrier(period)).alias("x"), "y")


def user_streams(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A short series per user."""
    rows = dense_by(read(spark, sf_dir, "events"), ["user_id"], ["ts", "event_id"])
    return rows.select(F.col("user_id").cast("string").alias("series_id"), F.col("t").cast("long"), F.array("value").alias("x"), F.when(F.col("value") >= 150, 1).otherwise(0).alias("y"))


DATASETS: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "plant_daily": plant_daily,
    "server_hourly": server_hourly,
    "fleet": fleet,
    "probe_vectors": probe_vectors,
    "labelled_feed": labelled_feed,
    "spike_raw": spike_raw,
    "spike_carrier": spike_carrier,
    "season_single": season_single,
    "user_streams": user_streams,
}
WIDTHS = {"plant_daily": 51, "server_hourly": 25, "fleet": 7, "probe_vectors": 55, "labelled_feed": 25, "spike_raw": 1, "spike_carrier": 1, "season_single": 1, "user_streams": 1}


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A dataset with its split."""
    return split(DATASETS[name](spark, sf_dir))
