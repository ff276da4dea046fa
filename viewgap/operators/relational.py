"""Sources, sinks, projections, filters, joins and set operations."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from viewgap.masks import time as T
from viewgap.operators.common import Catalogue
from viewgap.plans.masks import disp_sql, mask_sql
from viewgap.plans.measures import decided, decided_sql
from viewgap.plans.series import SEASON_SQL, WAVE_SQL, split_sql
from viewgap.session import shared_dir
from viewgap.sources import datasets as D
from viewgap.sources.tables import micros, read

op = Catalogue()


def _home(spark, name: str) -> str:
    return f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"


@op("SELECT count(*) AS n, epoch_us(min(ts)) AS first_us, epoch_us(max(ts)) AS last_us FROM events")
def q_scan_parquet_schema(spark, sf_dir):
    return read(spark, sf_dir, "events").agg(F.count(F.lit(1)).alias("n"), F.min(micros("ts")).alias("first_us"), F.max(micros("ts")).alias("last_us"))


ROUNDTRIP = "SELECT event_type, count(*) AS n, round(sum(value), 4) AS total FROM events GROUP BY 1"


def _same(rows: DataFrame, back: DataFrame, kind: str) -> None:
    """Raise unless both frames hold the same rows, repeated ones as often."""

    def marks(df: DataFrame):
        h = F.xxhash64(*df.columns)
        parts = [F.sum(part.cast("decimal(38,0)")) for part in (h, F.xxhash64(h, F.lit(1)))]
        return tuple(df.agg(F.count(F.lit(1)), *parts).first())

    was, now = marks(rows), marks(back)
    if was != now:
        raise ValueError(f"{kind}: {was[0]} rows written, {now[0]} read, or rows changed on the way")


def _roundtrip(spark, sf_dir, kind: str) -> DataFrame:
    """The whole table goes through the format and is compared and summed as it is read back."""
    path = _home(spark, kind)
    rows = read(spark, sf_dir, "events").select("event_id", "event_type", "value", "props")
    rows.write.format(kind).option("header", "true").save(path)
    back = spark.read.format(kind).option("header", "true").schema("event_id long, event_type string, value double, props string").load(path)
    _same(rows, back, kind)
    return back.groupBy("event_type").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("value"), 4).alias("total"))


@op(ROUNDTRIP)
def q_scan_csv_roundtrip(spark, sf_dir):
    return _roundtrip(spark, sf_dir, "csv")


@op(ROUNDTRIP)
def q_scan_json_roundtrip(spark, sf_dir):
    return _roundtrip(spark, sf_dir, "json")


@op(ROUNDTRIP)
def q_scan_orc_roundtrip(spark, sf_dir):
    return _roundtrip(spark, sf_dir, "orc")


@op(f"SELECT split, count(*) AS n FROM ({split_sql(SEASON_SQL)}) WHERE split IN ('validation', 'test') GROUP BY 1")
def q_sink_partitioned(spark, sf_dir):
    """Written by split, sorted by time within; read back with the partition pruned."""
    path = _home(spark, "splits")
    D.load(spark, sf_dir, "season_single").repartitionByRange(4, "split", "t").sortWithinPartitions("series_id", "t").write.partitionBy("split").parquet(path)
    return spark.read.parquet(path).where(F.col("split") != "train").groupBy("split").agg(F.count(F.lit(1)).alias("n"))


@op("SELECT user_id, count(*) AS n, round(sum(value), 4) AS total FROM events GROUP BY 1")
def q_sink_bucketed(spark, sf_dir):
    """Written in buckets of the series key, so that later grouping needs no exchange."""
    name = f"viewgap_bucketed_{uuid.uuid4().hex[:8]}"
    read(spark, sf_dir, "events").select("user_id", "value").write.bucketBy(4, "user_id").sortBy("user_id").option("path", _home(spark, name)).saveAsTable(name)
    return spark.table(name).groupBy("user_id").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("value"), 4).alias("total"))


@op("SELECT event_id AS t, value AS v, round(value * value, 6) AS square FROM events")
def q_proj_struct(spark, sf_dir):
    rows = read(spark, sf_dir, "events").select(F.struct(F.col("event_id").alias("t"), F.col("value").alias("v")).alias("s"))
    return rows.withColumns({"t": F.col("s.t"), "v": F.col("s.v"), "square": F.round(F.col("s.v") * F.col("s.v"), 6)}).drop("s")


@op("SELECT event_id, event_type, value FROM events WHERE ts >= TIMESTAMP '2024-01-10' AND ts < TIMESTAMP '2024-01-11'")
def q_filter_range(spark, sf_dir):
    ts = F.col("ts")
    day = (ts >= F.lit("2024-01-10").cast("timestamp_ntz")) & (ts < F.lit("2024-01-11").cast("timestamp_ntz"))
    return read(spark, sf_dir, "events").where(day).select("event_id", "event_type", "value")


@op("SELECT event_id, event_type, value FROM events WHERE (event_type = 'error' OR event_type IN ('purchase') AND value > 150) AND NOT (user_id IS NOT DISTINCT FROM 3)")
def q_filter_compound(spark, sf_dir):
    kind = F.col("event_type")
    keep = ((kind == "error") | (kind.isin("purchase") & (F.col("value") > 150))) & ~F.col("user_id").eqNullSafe(3)
    return read(spark, sf_dir, "events").where(keep).select("event_id", "event_type", "value")


@op("SELECT p_brand, count(*) AS n, round(avg(l_extendedprice), 4) AS mean_price FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY 1")
def q_join_broadcast(spark, sf_dir):
    """The dimension is broadcast as long as its file is small; beyond that the engine shuffles."""
    part = read(spark, sf_dir, "part").select("p_partkey", "p_brand")
    lines = read(spark, sf_dir, "lineitem").select("l_partkey", "l_extendedprice")
    return lines.join(part, F.col("l_partkey") == F.col("p_partkey")).groupBy("p_brand").agg(F.count(F.lit(1)).alias("n"), F.round(F.avg("l_extendedprice"), 4).alias("mean_price"))


@op("SELECT strftime(o_orderdate, '%Y-%m') AS month, count(*) AS n, round(sum(l_extendedprice * (1 - l_discount)), 4) AS revenue FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1")
def q_join_sortmerge(spark, sf_dir):
    lines, orders = read(spark, sf_dir, "lineitem"), read(spark, sf_dir, "orders")
    joined = lines.join(orders.hint("merge"), F.col("l_orderkey") == F.col("o_orderkey"))
    return joined.groupBy(F.date_format("o_orderdate", "yyyy-MM").alias("month")).agg(F.count(F.lit(1)).alias("n"), F.round(F.sum(F.col("l_extendedprice") * (1 - F.col("l_discount"))), 4).alias("revenue"))


@op("SELECT s_name, count(*) AS n, round(sum(l_quantity), 2) AS quantity FROM lineitem JOIN supplier ON l_suppkey = s_suppkey GROUP BY 1")
def q_join_shuffle_hash(spark, sf_dir):
    joined = read(spark, sf_dir, "lineitem").join(read(spark, sf_dir, "supplier").hint("shuffle_hash"), F.col("l_suppkey") == F.col("s_suppkey"))
    return joined.groupBy("s_name").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("l_quantity"), 2).alias("quantity"))


@op("SELECT t AS hour, coalesce(n, 0) AS n FROM range(0, 720) g(t) LEFT JOIN (SELECT (epoch_us(ts) - 1704067200000000) // 3600000000 AS t, count(*) AS n FROM events GROUP BY 1) USING (t)")
def q_join_left_grid(spark, sf_dir):
    rows = read(spark, sf_dir, "events").groupBy(F.floor((micros("ts") - D.EVENTS_START) / 3_600_000_000).alias("hour")).agg(F.count(F.lit(1)).alias("n"))
    return spark.range(720).withColumnRenamed("id", "hour").join(rows, "hour", "left").fillna(0, ["n"])


_HIST = "SELECT CAST(floor(v * 10) AS BIGINT) AS bin, count(*) AS n FROM ({s}) WHERE split = '{p}' GROUP BY 1"
_S = split_sql(WAVE_SQL)


@op(f"SELECT coalesce(a.bin, b.bin) AS bin, coalesce(a.n, 0) AS n_validation, coalesce(b.n, 0) AS n_test FROM ({_HIST.format(s=_S, p='validation')}) a FULL JOIN ({_HIST.format(s=_S, p='test')}) b ON a.bin = b.bin")
def q_join_full(spark, sf_dir):
    rows = D.load(spark, sf_dir, "spike_carrier").select("split", F.floor(F.col("x")[0] * 10).alias("bin"))
    side = lambda p: rows.where(F.col("split") == p).groupBy("bin").agg(F.count(F.lit(1)).alias(f"n_{p}"))
    return side("validation").join(side("test"), "bin", "full").fillna(0)


@op("SELECT s_suppkey, s_name FROM supplier WHERE s_suppkey IN (SELECT l_suppkey FROM lineitem WHERE l_quantity >= 50)")
def q_join_semi(spark, sf_dir):
    alerts = read(spark, sf_dir, "lineitem").where("l_quantity >= 50")
    return read(spark, sf_dir, "supplier").join(alerts, F.col("s_suppkey") == F.col("l_suppkey"), "left_semi").select("s_suppkey", "s_name")


@op("SELECT doc_id, source FROM documents d WHERE NOT EXISTS (SELECT 1 FROM labels l WHERE l.doc_id = d.doc_id)")
def q_join_anti(spark, sf_dir):
    return read(spark, sf_dir, "documents").join(read(spark, sf_dir, "labels"), "doc_id", "left_anti").select("doc_id", "source")


@op("SELECT bar, count(*) AS n FROM events JOIN (VALUES (50.0::DOUBLE), (100.0::DOUBLE), (150.0::DOUBLE), (200.0::DOUBLE)) b(bar) ON value > bar GROUP BY 1")
def q_join_theta(spark, sf_dir):
    bars = spark.createDataFrame([(50.0,), (100.0,), (150.0,), (200.0,)], "bar double")
    return read(spark, sf_dir, "events").join(F.broadcast(bars), F.col("value") > F.col("bar")).groupBy("bar").agg(F.count(F.lit(1)).alias("n"))


def incidents(spark, sf_dir) -> DataFrame:
    """Stretches of flagged observations of the seasonal series: lo and hi."""
    rows = decided(spark, sf_dir, "season_single").where("split = 'test' and pred = 1").select("t")
    order = Window.orderBy("t")
    marked = rows.withColumn("new", F.coalesce((F.col("t") > F.lag("t").over(order) + 5).cast("int"), F.lit(0)))
    return marked.withColumn("g", F.sum("new").over(order)).groupBy("g").agg(F.min("t").alias("lo"), F.max("t").alias("hi")).select("lo", "hi")


_FLAGGED = f"SELECT t FROM ({decided_sql(SEASON_SQL)}) WHERE pred = 1"
_INCIDENTS = f"SELECT min(t) AS lo, max(t) AS hi FROM (SELECT t, sum(n) OVER (ORDER BY t) AS g FROM (SELECT t, coalesce(CAST(t > lag(t) OVER (ORDER BY t) + 5 AS INT), 0) AS n FROM ({_FLAGGED}))) GROUP BY g"


@op(f"SELECT i.lo, i.hi, count(*) AS n, round(sum(value), 4) AS total FROM ({_INCIDENTS}) i JOIN events ON event_id BETWEEN i.lo AND i.hi GROUP BY 1, 2")
def q_join_interval(spark, sf_dir):
    """Events within incidents: both sides meet in buckets of 64 observations, so no nested loop."""
    spans = incidents(spark, sf_dir).withColumn("bucket", F.explode(F.sequence(F.floor(F.col("lo") / 64), F.floor(F.col("hi") / 64))))
    events = read(spark, sf_dir, "events").select("event_id", "value", F.floor(F.col("event_id") / 64).alias("bucket"))
    joined = events.join(spans, "bucket").where(F.col("event_id").between(F.col("lo"), F.col("hi")))
    return joined.groupBy("lo", "hi").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("value"), 4).alias("total"))


@op("""SELECT e.event_id, r.event_id AS error_id FROM events e ASOF LEFT JOIN (SELECT * FROM events WHERE event_type = 'error') r
ON e.user_id = r.user_id AND e.ts >= r.ts""")
def q_join_asof(spark, sf_dir):
    """The user's latest error at or before each event: a running last value over one sort."""
    order = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, 0)
    error = F.when(F.col("event_type") == "error", F.col("event_id"))
    return read(spark, sf_dir, "events").select("event_id", F.last(error, ignorenulls=True).over(order).alias("error_id"))


@op("SELECT a.event_id, round(a.value - b.value, 6) AS step FROM events a JOIN events b ON b.event_id = a.event_id - 1")
def q_join_self_lag(spark, sf_dir):
    a = read(spark, sf_dir, "events").select("event_id", "value")
    b = a.select((F.col("event_id") + 1).alias("next_id"), F.col("value").alias("before"))
    return a.join(b, F.col("event_id") == F.col("next_id")).select("event_id", F.round(F.col("value") - F.col("before"), 6).alias("step"))


@op("""WITH h AS (SELECT DISTINCT CAST(hour(ts) AS BIGINT) AS t FROM events)
SELECT a.t AS pos, b.t AS bin, round(cos(2 * pi() * ((a.t * b.t) % 24) / 24), 6) + 0.0 AS c FROM h a, h b""")
def q_cross_bins(spark, sf_dir):
    """Each hour of the day that has events with each frequency of the day."""
    hours = read(spark, sf_dir, "events").select(F.hour("ts").cast("long").alias("pos")).distinct()
    angle = F.lit(2.0) * F.pi() * F.pmod(F.col("pos") * F.col("bin"), F.lit(24)) / 24
    return hours.crossJoin(hours.withColumnRenamed("pos", "bin")).select("pos", "bin", (F.round(F.cos(angle), 6) + 0.0).alias("c"))


@op("SELECT r_name, count(*) AS alerts FROM lineitem JOIN supplier ON l_suppkey = s_suppkey JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey WHERE l_quantity >= 49 GROUP BY 1")
def q_join_dimension_chain(spark, sf_dir):
    lines = read(spark, sf_dir, "lineitem").where("l_quantity >= 49").select("l_suppkey")
    chain = lines.join(read(spark, sf_dir, "supplier"), F.col("l_suppkey") == F.col("s_suppkey"))
    chain = chain.join(read(spark, sf_dir, "nation"), F.col("s_nationkey") == F.col("n_nationkey")).join(read(spark, sf_dir, "region"), F.col("n_regionkey") == F.col("r_regionkey"))
    return chain.groupBy("r_name").agg(F.count(F.lit(1)).alias("alerts"))


def _mask(spark, sf_dir, stat: str) -> DataFrame:
    return T.select(T.dispersion(D.spike_carrier(spark, sf_dir), 10, stat), 25).where("masked").select("t")


_A = f"SELECT t FROM ({mask_sql(disp_sql(WAVE_SQL, 'vmr_pop'))}) WHERE masked"
_B = f"SELECT t FROM ({mask_sql(disp_sql(WAVE_SQL, 'mean'))}) WHERE masked"


@op(f"SELECT t, count(*) AS n FROM (({_A}) UNION ALL ({_B})) GROUP BY 1")
def q_set_union(spark, sf_dir):
    return _mask(spark, sf_dir, "vmr_pop").unionByName(_mask(spark, sf_dir, "mean")).groupBy("t").agg(F.count(F.lit(1)).alias("n"))


@op(f"({_A}) INTERSECT ({_B})")
def q_set_intersect(spark, sf_dir):
    return _mask(spark, sf_dir, "vmr_pop").intersect(_mask(spark, sf_dir, "mean"))


@op(f"({_A}) EXCEPT ALL ({_B})")
def q_set_except(spark, sf_dir):
    return _mask(spark, sf_dir, "vmr_pop").exceptAll(_mask(spark, sf_dir, "mean"))
