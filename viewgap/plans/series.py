"""Datasets, inputs and splits as queries."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from viewgap.series import SeriesSpec, build, pack
from viewgap.sources import datasets as D


def long(series: DataFrame) -> DataFrame:
    """One row per observation and feature, rounded so that engines agree."""
    return series.select("series_id", "t", "y", F.posexplode("x").alias("f", "v")).select(
        "series_id", "t", F.col("y").cast("long").alias("y"), F.col("f").cast("long").alias("f"), (F.round("v", 6) + 0.0).alias("v")
    )


def _unnest(columns: list[str], source: str, series: str, y: str = "y") -> str:
    listed = ", ".join(columns)
    return (
        f"SELECT {series} AS series_id, t, CAST({y} AS BIGINT) AS y, unnest(range(0, {len(columns)})) AS f, "
        f"unnest(list_transform([{listed}], lambda v: round(CAST(v AS DOUBLE), 6) + 0.0)) AS v FROM ({source})"
    )


def plant_sql() -> tuple[str, list[str]]:
    parts, names = [], []
    for flag, status in D.GROUPS:
        on = f"FILTER (WHERE l_returnflag = '{flag}' AND l_linestatus = '{status}')"
        for name, agg in (
            ("n", "count(l_quantity)"), ("sq", "sum(l_quantity)"), ("aq", "avg(l_quantity)"), ("mq", "max(l_quantity)"),
            ("sp", "sum(l_extendedprice)"), ("ap", "avg(l_extendedprice)"), ("ad", "avg(l_discount)"), ("ax", "avg(l_tax)"),
        ):
            names.append(f"{flag}{status}_{name}")
            parts.append(f"{agg} {on} AS {names[-1]}")
    day = lambda c: f"(epoch_us({c}) - {D.PLANT_START}) // {D.DAY}"
    source = f"""
SELECT g.t, CASE WHEN (g.t // 25 * 37) % 33 < 4 THEN 1 ELSE 0 END AS y, a.*, o.* EXCLUDE (t)
FROM (SELECT unnest(range(0, {D.PLANT_DAYS})) AS t) g
LEFT JOIN (SELECT {day("l_shipdate")} AS d, {", ".join(parts)} FROM lineitem GROUP BY 1) a ON a.d = g.t
LEFT JOIN (SELECT {day("o_orderdate")} AS t, count(o_totalprice) AS o_n, sum(o_totalprice) AS o_s, avg(o_totalprice) AS o_a
           FROM orders GROUP BY 1) o ON o.t = g.t"""
    values = [f"coalesce({c}, 0)" + (" * CASE WHEN y = 1 THEN 3.0 ELSE 1.0 END" if c.startswith("AF_") else "") for c in [*names, "o_n", "o_s", "o_a"]]
    return source, values


def server_sql() -> tuple[str, list[str]]:
    parts, values = [], []
    for kind in D.EVENT_TYPES:
        on = f"FILTER (WHERE event_type = '{kind}')"
        for name, agg in (("n", "count(value)"), ("s", "sum(value)"), ("a", "avg(value)"), ("d", "stddev_pop(value)"), ("m", "max(value)")):
            parts.append(f"{agg} {on} AS {kind}_{name}")
            values.append(f"coalesce({kind}_{name}, 0)" + (" * CASE WHEN y = 1 THEN 2.0 ELSE 1.0 END" if name in "ns" else ""))
    source = f"""
SELECT g.t, CASE WHEN (g.t // 20 * 37) % 18 < 5 THEN 1 ELSE 0 END AS y, a.*
FROM (SELECT unnest(range(0, 720)) AS t) g
LEFT JOIN (SELECT (epoch_us(ts) - {D.EVENTS_START}) // 3600000000 AS d, {", ".join(parts)} FROM events GROUP BY 1) a ON a.d = g.t"""
    return source, values


FLEET_SQL = """
SELECT CAST(l_suppkey AS VARCHAR) AS series_id,
       row_number() OVER (PARTITION BY l_suppkey ORDER BY l_shipdate, l_orderkey, l_linenumber, l_partkey) - 1 AS t,
       CASE WHEN l_quantity >= 49 THEN 1 ELSE 0 END AS y, l_quantity, l_extendedprice, l_discount, l_tax, p_size, p_retailprice, o_totalprice
FROM lineitem JOIN part ON l_partkey = p_partkey JOIN orders ON l_orderkey = o_orderkey"""

PROBES_SQL = """
SELECT 'probes' AS series_id, vec_id AS t, CAST(CASE WHEN label = 0 THEN 1 ELSE 0 END AS BIGINT) AS y, unnest(range(0, 55)) AS f,
       unnest(list_transform(embedding[1:55], lambda e: round(CAST(e AS DOUBLE) + 1.0, 6) + 0.0)) AS v
FROM embeddings"""


def feed_sql() -> tuple[str, list[str]]:
    def count(chars: str) -> str:
        quoted = chars.replace("'", "''")
        return f"CAST(length(text) - length(translate(text, '{quoted}', '')) AS DOUBLE)"

    n = "CAST(n_chars AS DOUBLE)"
    size = "CAST(octet_length(encode(text)) AS DOUBLE)"
    capitals, digits, vowels, points = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "0123456789", "aeiou", ".,;:!?"
    plain = [n, size, f"{size} - {n}", count(" "), count("\n"), count(digits), count(capitals), count(vowels), count(points), count("\"'"), count("()[]{}"), count("@"), count("/"), count("-"), count("#")]
    shares = [f"coalesce({count(c)} / nullif({n}, 0), 0)" for c in (" ", digits, capitals, vowels, points)]
    flags = [f"CASE WHEN lang = '{c}' THEN 1.0 ELSE 0.0 END" for c in ("en", "de", "fr", "es")]
    source = """
SELECT row_number() OVER (ORDER BY doc_id) - 1 AS t, CASE WHEN toxic = 1 THEN 1 ELSE 0 END AS y, text, lang, n_chars
FROM documents JOIN labels USING (doc_id)"""
    return source, [*plain, *shares, f"{n} / ({count(' ')} + 1)", *flags]


SPIKE_Y = "CASE WHEN ((event_id * 1103515245 + 12345) % 2147483648 // 65536) % 20 = 0 THEN 1 ELSE 0 END"
SEASON_Y = "CASE WHEN (event_id // 25 * 7) % 20 < 1 THEN 1 ELSE 0 END"
PI2 = "(2 * pi())"
RAW_SQL = "SELECT 'spikes' AS series_id, event_id AS t, CASE WHEN value >= 150 THEN 1 ELSE 0 END AS y, value AS v FROM events"
WAVE_SQL = f"SELECT 'wave' AS series_id, event_id AS t, {SPIKE_Y} AS y, 10.0 + sin({PI2} * event_id / 25.0) + value / 2000 + {SPIKE_Y} * 3.0 AS v FROM events"
SEASON_SQL = f"SELECT 'season' AS series_id, event_id AS t, {SEASON_Y} AS y, 10.0 + sin({PI2} * event_id / CASE WHEN {SEASON_Y} = 1 THEN 10.0 ELSE 25.0 END) + value / 2000 AS v FROM events"
USERS_SQL = "SELECT CAST(user_id AS VARCHAR) AS series_id, row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) - 1 AS t, CASE WHEN value >= 150 THEN 1 ELSE 0 END AS y, value AS v FROM events"


def _single(sql: str) -> str:
    return f"SELECT series_id, t, CAST(y AS BIGINT) AS y, CAST(0 AS BIGINT) AS f, round(v, 6) + 0.0 AS v FROM ({sql})"


BY_USER = SeriesSpec(
    features=(("n", "count(value)"), ("s", "sum(value)")), keys=("user_id",), time="ts", start="2024-01-01", bucket_seconds=86_400, buckets=30,
    category="event_type", categories=("error", "purchase"), fill="zero",
)


def series_built(spark, sf_dir):
    """Daily counts and sums of two event types for each user, from a specification."""
    from viewgap.sources.tables import read

    made = build(read(spark, sf_dir, "events"), BY_USER)
    return made.select("series_id", "t", F.posexplode("x").alias("f", "v")).select("series_id", "t", F.col("f").cast("long").alias("f"), (F.round("v", 6) + 0.0).alias("v"))


def pack_inputs(spark, sf_dir):
    """Each input's first t, size, sum and labels."""
    packed = pack(D.server_hourly(spark, sf_dir), 100)
    total = F.aggregate("x", F.lit(0.0), lambda a, row: a + F.aggregate(row, F.lit(0.0), lambda b, v: b + v))
    hits = F.aggregate("y", F.lit(0).cast("long"), lambda a, v: a + v)
    return packed.select("series_id", "win", "t0", F.col("n").cast("long").alias("n"), F.round(total, 4).alias("total"), hits.alias("labelled"))


def pack_overlapping(spark, sf_dir):
    packed = pack(D.spike_raw(spark, sf_dir), 100, stride=40)
    return packed.select("series_id", "win", "t0", F.col("n").cast("long").alias("n"))


def pack_tail_overlap(spark, sf_dir):
    packed = pack(D.fleet(spark, sf_dir), 100, tail="overlap")
    return packed.select("series_id", "win", "t0", F.col("n").cast("long").alias("n"))


def split_counts(spark, sf_dir):
    out = None
    for name in ("server_hourly", "plant_daily", "user_streams"):
        part = D.load(spark, sf_dir, name).groupBy("split").agg(F.count(F.lit(1)).alias("n"), F.sum("y").alias("labelled"))
        part = part.select(F.lit(name).alias("dataset"), "split", "n", F.col("labelled").cast("long").alias("labelled"))
        out = part if out is None else out.unionByName(part)
    return out


def split_sql(source: str, keys: str = "series_id") -> str:
    """``source`` with its split, as SQL."""
    m = f"max(t) OVER (PARTITION BY {keys}) + 1"
    return f"SELECT *, CASE WHEN t >= ({m}) // 2 THEN 'test' WHEN t >= (({m}) // 2) * 4 // 5 THEN 'validation' ELSE 'train' END AS split FROM ({source})"


def dataset_stats(spark, sf_dir):
    """Per dataset: width, observations by split and the share of labels."""
    out = None
    for name in D.DATASETS:
        part = D.load(spark, sf_dir, name).agg(
            F.count(F.lit(1)).alias("n"), F.max(F.size("x")).cast("long").alias("width"), F.countDistinct("series_id").alias("n_series"), F.round(F.avg("y"), 6).alias("ratio"),
            *[F.count_if(F.col("split") == s).alias(f"n_{s}") for s in ("train", "validation", "test")],
        ).withColumn("dataset", F.lit(name))
        out = part if out is None else out.unionByName(part)
    return out


_plant, _server, _feed = plant_sql(), server_sql(), feed_sql()
LONG_SQL = {
    "plant_daily": _unnest(_plant[1], _plant[0], "'plant'"),
    "server_hourly": _unnest(_server[1], _server[0], "'servers'"),
    "fleet": _unnest(["l_quantity", "l_extendedprice", "l_discount", "l_tax", "p_size", "p_retailprice", "o_totalprice"], FLEET_SQL, "series_id"),
    "probe_vectors": PROBES_SQL,
    "labelled_feed": _unnest(_feed[1], _feed[0], "'feed'"),
    "spike_raw": _single(RAW_SQL),
    "spike_carrier": _single(WAVE_SQL),
    "season_single": _single(SEASON_SQL),
    "user_streams": _single(USERS_SQL),
}
_LABELS = {"server_hourly": f"SELECT 'servers' AS series_id, t, y FROM ({_server[0]})", "plant_daily": f"SELECT 'plant' AS series_id, t, y FROM ({_plant[0]})", "user_streams": USERS_SQL}

QUERIES = {f"series_{name}": (lambda spark, sf_dir, make=make: long(make(spark, sf_dir))) for name, make in D.DATASETS.items()} | {
    "series_built": series_built,
    "pack_inputs": pack_inputs,
    "pack_overlapping": pack_overlapping,
    "pack_tail_overlap": pack_tail_overlap,
    "split_counts": split_counts,
    "dataset_stats": dataset_stats,
}
ORACLE_SQL = {f"series_{name}": sql for name, sql in LONG_SQL.items()} | {
    "series_built": """
WITH g AS (SELECT DISTINCT CAST(user_id AS VARCHAR) AS series_id, t FROM events, range(0, 30) r(t)),
a AS (SELECT CAST(user_id AS VARCHAR) AS series_id, (epoch_us(ts) - 1704067200000000) // 86400000000 AS t,
      count(value) FILTER (WHERE event_type = 'error') AS en, sum(value) FILTER (WHERE event_type = 'error') AS es,
      count(value) FILTER (WHERE event_type = 'purchase') AS pn, sum(value) FILTER (WHERE event_type = 'purchase') AS ps FROM events GROUP BY 1, 2)
SELECT series_id, t, unnest(range(0, 4)) AS f,
       unnest(list_transform([en, es, pn, ps], lambda v: round(coalesce(CAST(v AS DOUBLE), 0), 6) + 0.0)) AS v FROM g LEFT JOIN a USING (series_id, t)""",
    "pack_inputs": f"""
SELECT series_id, t // 100 AS win, min(t) AS t0, count(DISTINCT t) AS n, round(sum(v), 4) AS total, CAST(sum(y) FILTER (WHERE f = 0) AS BIGINT) AS labelled
FROM ({_unnest(_server[1], _server[0], "'servers'").replace("round(CAST(v AS DOUBLE), 6) + 0.0", "CAST(v AS DOUBLE)")}) GROUP BY 1, 2""",
    "pack_overlapping": """
SELECT 'spikes' AS series_id, win, min(event_id) AS t0, count(*) AS n
FROM (SELECT event_id, unnest(range(CAST(greatest(0, ceil((event_id - 99) / 40)) AS BIGINT), event_id // 40 + 1)) AS win FROM events) GROUP BY 2""",
    "pack_tail_overlap": f"""
WITH s AS (SELECT series_id, t, count(*) OVER (PARTITION BY series_id) AS m FROM ({FLEET_SQL}))
SELECT series_id, win, min(t) AS t0, count(*) AS n FROM (
    SELECT series_id, t, t // 100 AS win FROM s UNION ALL
    SELECT series_id, t, (m - 1) // 100 AS win FROM s WHERE m > 100 AND t >= m - 100 AND t // 100 < (m - 1) // 100
) GROUP BY 1, 2""",
    "split_counts": " UNION ALL ".join(
        f"SELECT '{name}' AS dataset, split, count(*) AS n, CAST(sum(y) AS BIGINT) AS labelled FROM ({split_sql(sql)}) GROUP BY 2" for name, sql in _LABELS.items()
    ),
    "dataset_stats": " UNION ALL ".join(
        f"""SELECT '{name}' AS dataset, count(DISTINCT (series_id, t)) AS n, max(f) + 1 AS width, count(DISTINCT series_id) AS n_series,
round(avg(y) FILTER (WHERE f = 0), 6) AS ratio, {", ".join(f"count(*) FILTER (WHERE f = 0 AND split = '{s}') AS n_{s}" for s in ("train", "validation", "test"))}
FROM ({split_sql(sql)})"""
        for name, sql in LONG_SQL.items()
    ),
}
