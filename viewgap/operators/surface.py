"""Time windows, UDF kinds, SQL text, lateral joins, quality checks and scaling."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from viewgap.functions import sql as registered
from viewgap.operators.common import Catalogue
from viewgap.plans.masks import BINS, disp_sql
from viewgap.plans.series import WAVE_SQL, split_sql
from viewgap.sources import datasets as D
from viewgap.sources.tables import micros, read

op = Catalogue()
R = lambda c, n=6: F.round(c, n)


def _timed(spark, sf_dir) -> DataFrame:
    return read(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp"))


@op("SELECT epoch_us(date_trunc('hour', ts)) AS start_us, event_type, count(*) AS n, round(sum(value), 4) AS total FROM events GROUP BY 1, 2")
def q_tumble(spark, sf_dir):
    rows = _timed(spark, sf_dir).groupBy(F.window("ts", "1 hour"), "event_type").agg(F.count(F.lit(1)).alias("n"), R(F.sum("value"), 4).alias("total"))
    return rows.select(F.unix_micros("window.start").alias("start_us"), "event_type", "n", "total")


@op("SELECT (epoch_us(ts) // 1800000000 - k) * 1800000000 AS start_us, count(*) AS n FROM events, range(0, 2) r(k) GROUP BY 1")
def q_slide(spark, sf_dir):
    rows = _timed(spark, sf_dir).groupBy(F.window("ts", "1 hour", "30 minutes")).agg(F.count(F.lit(1)).alias("n"))
    return rows.select(F.unix_micros("window.start").alias("start_us"), "n")


@op("""SELECT user_id, epoch_us(min(ts)) AS start_us, count(*) AS n FROM (SELECT *, sum(c) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS g FROM
(SELECT *, CASE WHEN epoch_us(ts) - epoch_us(lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id)) < 3600000000 THEN 0 ELSE 1 END AS c FROM events)) GROUP BY user_id, g""")
def q_session(spark, sf_dir):
    rows = _timed(spark, sf_dir).groupBy(F.session_window("ts", "1 hour"), "user_id").agg(F.count(F.lit(1)).alias("n"))
    return rows.select("user_id", F.unix_micros("session_window.start").alias("start_us"), "n")


@op(f"SELECT series_id, win, round(disp, 6) + 0.0 AS disp, t FROM ({disp_sql(WAVE_SQL, 'vmr_pop')})")
def q_udf_arrow(spark, sf_dir):
    """The registered SQL function over packed inputs."""
    from viewgap.series import pack

    registered.register(spark)
    packed = pack(D.spike_carrier(spark, sf_dir)).select("series_id", "win", "t0", F.flatten("x").alias("v"))
    packed.createOrReplaceTempView("_vg_packed")
    got = spark.sql("SELECT series_id, win, t0, posexplode(vg_dispersion(v, 10)) AS (p, disp) FROM _vg_packed")
    return got.select("series_id", "win", (F.col("t0") + F.col("p")).alias("t"), (R("disp") + 0.0).alias("disp"))


@op("SELECT event_type, round(sqrt(avg(value * value)), 6) AS rms FROM events GROUP BY 1")
def q_udf_pandas_agg(spark, sf_dir):
    @F.pandas_udf("double")
    def rms(v: pd.Series) -> float:
        return float(np.sqrt((v * v).mean()))

    return read(spark, sf_dir, "events").groupBy("event_type").agg(R(rms("value")).alias("rms"))


@op("SELECT t AS lo, least(t + 99, 999) AS hi FROM range(0, 1000, 40) r(t)")
def q_udtf_windows(spark, sf_dir):
    registered.register(spark)
    return spark.sql("SELECT lo, hi FROM vg_windows(1000, 100, 40)")


@op(f"SELECT win, bin, round(amp, 6) + 0.0 AS amp FROM ({BINS})")
def q_map_arrow_fft(spark, sf_dir):
    from viewgap.plans.masks import spectrum_fft

    return spectrum_fft(spark, sf_dir)


@op("""SELECT user_id, n_error, n_other, round(mean_other, 6) AS mean_other FROM (SELECT user_id, count(*) FILTER (WHERE event_type = 'error') AS n_error,
count(*) FILTER (WHERE event_type <> 'error') AS n_other, avg(value) FILTER (WHERE event_type <> 'error') AS mean_other FROM events GROUP BY 1)""")
def q_cogroup_views(spark, sf_dir):
    """Two groupings of one table met by key."""
    rows = read(spark, sf_dir, "events").select("user_id", "event_type", "value")
    one, two = rows.where("event_type = 'error'"), rows.where("event_type != 'error'")

    def both(key: tuple, a: pa.Table, b: pa.Table) -> pa.Table:
        v = b["value"].to_numpy()
        return pa.table({"user_id": [key[0].as_py()], "n_error": [a.num_rows], "n_other": [b.num_rows], "mean_other": [float(np.round(v.mean(), 6)) if len(v) else None]})

    return one.groupBy("user_id").cogroup(two.groupBy("user_id")).applyInArrow(both, "user_id long, n_error long, n_other long, mean_other double")


_SPLIT = split_sql(WAVE_SQL)


@op(f"SELECT t, round(v, 6) AS v FROM ({_SPLIT}) WHERE split = 'test' AND v >= (SELECT quantile_cont(v, 0.95) FROM ({_SPLIT}) WHERE split = 'validation')")
def q_sql_text(spark, sf_dir):
    """The threshold as a scalar subquery in SQL."""
    D.load(spark, sf_dir, "spike_carrier").withColumn("v", F.col("x")[0]).createOrReplaceTempView("_vg_wave")
    return spark.sql(
        "WITH held AS (SELECT v FROM _vg_wave WHERE split = 'validation') "
        "SELECT t, round(v, 6) AS v FROM _vg_wave WHERE split = 'test' AND v >= (SELECT percentile(v, 0.95) FROM held)"
    )


@op("SELECT user_id, event_id, value FROM (SELECT *, row_number() OVER (PARTITION BY user_id ORDER BY value DESC, event_id) AS n FROM events) WHERE n <= 2")
def q_lateral(spark, sf_dir):
    read(spark, sf_dir, "events").createOrReplaceTempView("_vg_events")
    return spark.sql(
        "SELECT u.user_id, e.event_id, e.value FROM (SELECT user_id, array_sort(collect_list(struct(-value AS v, event_id, value))) AS a FROM _vg_events GROUP BY user_id) u, "
        "LATERAL (SELECT x.event_id, x.value FROM explode(slice(u.a, 1, 2)) AS t(x)) e"
    )


@op(f"""SELECT count(*) AS n, count(*) FILTER (WHERE v IS NULL) AS n_null, count(*) - count(DISTINCT t) AS n_duplicate,
count(*) FILTER (WHERE gap > 1) AS n_gaps, min(v) = max(v) AS constant FROM (SELECT *, t - lag(t) OVER (ORDER BY t) AS gap FROM ({WAVE_SQL}))""")
def q_quality(spark, sf_dir):
    rows = D.spike_carrier(spark, sf_dir).withColumn("v", F.col("x")[0])
    rows = rows.withColumn("gap", F.col("t") - F.lag("t").over(Window.partitionBy("series_id").orderBy("t")))
    return rows.agg(F.count(F.lit(1)).alias("n"), F.count_if(F.col("v").isNull()).alias("n_null"), (F.count(F.lit(1)) - F.count_distinct("t")).alias("n_duplicate"), F.count_if(F.col("gap") > 1).alias("n_gaps"), (F.min("v") == F.max("v")).alias("constant"))


def _scaled(spark, sf_dir, make) -> DataFrame:
    rows = D.load(spark, sf_dir, "spike_carrier").withColumn("v", F.col("x")[0])
    stats = rows.where("split = 'train'").groupBy("series_id").agg(F.avg("v").alias("m"), F.stddev_pop("v").alias("s"), F.min("v").alias("lo"), F.max("v").alias("hi"))
    return rows.join(F.broadcast(stats), "series_id").select("t", (R(make) + 0.0).alias("z"))


_STATS = f"SELECT avg(v) AS m, stddev_pop(v) AS s, min(v) AS lo, max(v) AS hi FROM ({_SPLIT}) WHERE split = 'train'"


@op(f"SELECT t, round((v - m) / s, 6) + 0.0 AS z FROM ({_SPLIT}), ({_STATS})")
def q_scale_standard(spark, sf_dir):
    return _scaled(spark, sf_dir, (F.col("v") - F.col("m")) / F.col("s"))


@op(f"SELECT t, round((v - lo) / (hi - lo), 6) + 0.0 AS z FROM ({_SPLIT}), ({_STATS})")
def q_scale_minmax(spark, sf_dir):
    return _scaled(spark, sf_dir, (F.col("v") - F.col("lo")) / (F.col("hi") - F.col("lo")))


@op(f"SELECT t, round(v - avg(v) OVER (PARTITION BY t // 1000 ORDER BY t ROWS BETWEEN 12 PRECEDING AND 12 FOLLOWING), 6) + 0.0 AS z FROM ({WAVE_SQL})")
def q_trend_removed(spark, sf_dir):
    """A moving mean taken off, in chunks so that no task needs a whole series."""
    w = Window.partitionBy("series_id", F.floor(F.col("t") / 1000)).orderBy("t").rowsBetween(-12, 12)
    rows = D.spike_carrier(spark, sf_dir).withColumn("v", F.col("x")[0])
    return rows.select("t", (R(F.col("v") - F.avg("v").over(w)) + 0.0).alias("z"))


@op("SELECT event_id, round(value, 6) AS value, CAST(NULL AS VARCHAR) AS fill FROM events WHERE false")
def q_empty_input(spark, sf_dir):
    """An empty frame passes through a Python map with its schema."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        yield from batches

    # no text is that short, but only the rows can tell
    rows = read(spark, sf_dir, "events").where(F.length("event_type") < 0).select("event_id", R("value").alias("value"), F.lit(None).cast("string").alias("fill"))
    return rows.mapInArrow(run, rows.schema)


@op("SELECT event_id, micros FROM (SELECT event_id, epoch_us(ts) AS micros FROM events)")
def q_micros(spark, sf_dir):
    return read(spark, sf_dir, "events").select("event_id", micros("ts").alias("micros"))
