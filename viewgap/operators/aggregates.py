"""Aggregation, grouping sets and window functions."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from viewgap.operators.common import Catalogue
from viewgap.plans.series import SEASON_SQL
from viewgap.sources import datasets as D
from viewgap.sources.tables import micros, read

op = Catalogue()
R = lambda c, n=6: F.round(c, n)


@op("SELECT event_type, count(*) AS n, round(sum(value), 4) AS s, round(avg(value), 6) AS a, min(value) AS lo, max(value) AS hi FROM events GROUP BY 1")
def q_agg_basic(spark, sf_dir):
    return read(spark, sf_dir, "events").groupBy("event_type").agg(F.count(F.lit(1)).alias("n"), R(F.sum("value"), 4).alias("s"), R(F.avg("value")).alias("a"), F.min("value").alias("lo"), F.max("value").alias("hi"))


@op("""SELECT user_id, round(var_samp(value), 4) AS vs, round(var_pop(value), 4) AS vp, round(stddev_samp(value), 6) AS sd,
round(avg(pow(value - m, 3)) / pow(var_pop(value), 1.5), 5) AS skew, round(avg(pow(value - m, 4)) / pow(var_pop(value), 2) - 3, 5) AS kurt
FROM (SELECT *, avg(value) OVER (PARTITION BY user_id) AS m FROM events) GROUP BY 1""")
def q_agg_moments(spark, sf_dir):
    return read(spark, sf_dir, "events").groupBy("user_id").agg(
        R(F.var_samp("value"), 4).alias("vs"), R(F.var_pop("value"), 4).alias("vp"), R(F.stddev_samp("value")).alias("sd"), R(F.skewness("value"), 5).alias("skew"), R(F.kurtosis("value"), 5).alias("kurt"),
    )


@op("SELECT event_type, count(DISTINCT user_id) AS users, count(DISTINCT date_trunc('day', ts)) AS days FROM events GROUP BY 1")
def q_agg_distinct(spark, sf_dir):
    return read(spark, sf_dir, "events").groupBy("event_type").agg(F.count_distinct("user_id").alias("users"), F.count_distinct(F.date_trunc("day", "ts")).alias("days"))


@op()
def q_agg_approx_distinct(spark, sf_dir):
    got = read(spark, sf_dir, "events").agg(F.approx_count_distinct("event_id", 0.02).alias("about"), F.count_distinct("event_id").alias("exact"))
    return got.withColumn("relative_error", F.abs(F.col("about") - F.col("exact")) / F.col("exact"))


@op()
def q_agg_sketch_quantile(spark, sf_dir):
    got = read(spark, sf_dir, "events").agg(F.expr("kll_sketch_get_quantile_double(kll_sketch_agg_double(value), 0.95D)").alias("about"), F.percentile("value", F.lit(0.95)).alias("exact"))
    return got.withColumn("relative_error", F.abs(F.col("about") - F.col("exact")) / F.col("exact"))


@op("SELECT event_type, round(quantile_cont(value, 0.25), 6) AS q1, round(median(value), 6) AS med, round(quantile_cont(value, 0.95), 6) AS q95 FROM events GROUP BY 1")
def q_agg_percentile(spark, sf_dir):
    return read(spark, sf_dir, "events").groupBy("event_type").agg(R(F.percentile("value", F.lit(0.25))).alias("q1"), R(F.median("value")).alias("med"), R(F.percentile("value", F.lit(0.95))).alias("q95"))


@op("SELECT CAST(hour(ts) AS BIGINT) AS hour, count(*) FILTER (WHERE value >= 150) AS labelled, round(sum(CASE WHEN event_type = 'purchase' THEN value ELSE 0 END), 4) AS bought, bool_or(value > 300) AS extreme FROM events GROUP BY 1")
def q_agg_conditional(spark, sf_dir):
    return read(spark, sf_dir, "events").groupBy(F.hour("ts").cast("long").alias("hour")).agg(
        F.count_if(F.col("value") >= 150).alias("labelled"), R(F.sum(F.when(F.col("event_type") == "purchase", F.col("value")).otherwise(0.0)), 4).alias("bought"), F.bool_or(F.col("value") > 300).alias("extreme"),
    )


@op("SELECT user_id, arg_max(event_id, value) AS peak_id, max(value) AS peak FROM events GROUP BY 1")
def q_agg_argmax(spark, sf_dir):
    """Of equal peaks the one with the smallest event_id, which comes first in the table."""
    # the complement turns the order of ids round and cannot overflow
    place = F.when(F.col("value").isNotNull() & F.col("event_id").isNotNull(), F.struct("value", F.bitwise_not("event_id")))
    return read(spark, sf_dir, "events").groupBy("user_id").agg(F.max_by("event_id", place).alias("peak_id"), F.max("value").alias("peak"))


@op("SELECT l_returnflag, round(corr(l_extendedprice, l_quantity), 6) AS corr, round(regr_slope(l_extendedprice, l_quantity), 4) AS slope, round(covar_samp(l_extendedprice, l_quantity), 2) AS cov FROM lineitem GROUP BY 1")
def q_agg_corr_slope(spark, sf_dir):
    return read(spark, sf_dir, "lineitem").groupBy("l_returnflag").agg(
        R(F.corr("l_extendedprice", "l_quantity")).alias("corr"), R(F.regr_slope("l_extendedprice", "l_quantity"), 4).alias("slope"), R(F.covar_samp("l_extendedprice", "l_quantity"), 2).alias("cov"),
    )


@op("SELECT user_id, string_agg(event_type, '>' ORDER BY event_id) AS path FROM events GROUP BY 1")
def q_agg_collect_sorted(spark, sf_dir):
    rows = read(spark, sf_dir, "events").groupBy("user_id").agg(F.array_sort(F.collect_list(F.struct("event_id", "event_type"))).alias("a"))
    return rows.select("user_id", F.array_join(F.transform("a", lambda x: x["event_type"]), ">").alias("path"))


_FLAGS = "coalesce(l_returnflag, '*') AS flag, coalesce(l_linestatus, '*') AS status, count(*) AS n, round(sum(l_quantity), 2) AS q FROM lineitem"


def _grouped(rows):
    return rows.agg(F.count(F.lit(1)).alias("n"), R(F.sum("l_quantity"), 2).alias("q")).select(F.coalesce("l_returnflag", F.lit("*")).alias("flag"), F.coalesce("l_linestatus", F.lit("*")).alias("status"), "n", "q")


@op(f"SELECT {_FLAGS} GROUP BY CUBE (l_returnflag, l_linestatus)")
def q_group_cube(spark, sf_dir):
    return _grouped(read(spark, sf_dir, "lineitem").cube("l_returnflag", "l_linestatus"))


@op(f"SELECT {_FLAGS} GROUP BY ROLLUP (l_returnflag, l_linestatus)")
def q_group_rollup(spark, sf_dir):
    return _grouped(read(spark, sf_dir, "lineitem").rollup("l_returnflag", "l_linestatus"))


@op(f"SELECT {_FLAGS} GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus))")
def q_group_sets(spark, sf_dir):
    rows = read(spark, sf_dir, "lineitem")
    return _grouped(rows.groupingSets([[F.col("l_returnflag")], [F.col("l_linestatus")]], "l_returnflag", "l_linestatus"))


_KINDS = ", ".join(f"count(*) FILTER (WHERE event_type = '{k}') AS {k}" for k in D.EVENT_TYPES)


@op(f"SELECT CAST(hour(ts) AS BIGINT) AS hour, {_KINDS} FROM events GROUP BY 1")
def q_pivot(spark, sf_dir):
    rows = read(spark, sf_dir, "events").withColumn("hour", F.hour("ts").cast("long"))
    return rows.groupBy("hour").pivot("event_type", D.EVENT_TYPES).agg(F.count("value")).fillna(0)


@op("SELECT CAST(hour(ts) AS BIGINT) AS hour, event_type AS kind, count(*) AS n FROM events GROUP BY 1, 2")
def q_unpivot(spark, sf_dir):
    return q_pivot(spark, sf_dir).unpivot(["hour"], D.EVENT_TYPES, "kind", "n").where("n > 0")


@op("SELECT CAST(hour(ts) AS BIGINT) AS hour, count(*) AS n FROM events GROUP BY 1 HAVING count(*) > (SELECT count(*) / 24.0 FROM events)")
def q_having(spark, sf_dir):
    rows = read(spark, sf_dir, "events")
    mean = rows.agg((F.count(F.lit(1)) / 24.0).alias("mean"))
    return rows.groupBy(F.hour("ts").cast("long").alias("hour")).agg(F.count(F.lit(1)).alias("n")).crossJoin(F.broadcast(mean)).where("n > mean").drop("mean")


def _by_value():
    return Window.partitionBy("user_id").orderBy(F.desc("value"))


@op("SELECT event_id, row_number() OVER (PARTITION BY user_id ORDER BY value DESC, event_id) AS rn, rank() OVER w AS rk, dense_rank() OVER w AS dr FROM events WINDOW w AS (PARTITION BY user_id ORDER BY value DESC)")
def q_win_rank(spark, sf_dir):
    one = Window.partitionBy("user_id").orderBy(F.desc("value"), "event_id")
    long = lambda c, n: c.cast("long").alias(n)
    return read(spark, sf_dir, "events").select("event_id", long(F.row_number().over(one), "rn"), long(F.rank().over(_by_value()), "rk"), long(F.dense_rank().over(_by_value()), "dr"))


@op("SELECT event_id, round(percent_rank() OVER w, 6) AS pr, round(cume_dist() OVER w, 6) AS cd, ntile(4) OVER (PARTITION BY event_type ORDER BY value, event_id) AS quarter FROM events WINDOW w AS (PARTITION BY event_type ORDER BY value)")
def q_win_dist(spark, sf_dir):
    w = Window.partitionBy("event_type").orderBy("value")
    one = Window.partitionBy("event_type").orderBy("value", "event_id")
    return read(spark, sf_dir, "events").select("event_id", R(F.percent_rank().over(w)).alias("pr"), R(F.cume_dist().over(w)).alias("cd"), F.ntile(4).over(one).cast("long").alias("quarter"))


def _order():
    return Window.partitionBy("user_id").orderBy("ts", "event_id")


@op("SELECT event_id, epoch_us(ts) - epoch_us(lag(ts) OVER w) AS gap_us, lead(event_type, 1, 'end') OVER w AS next FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
def q_win_offset(spark, sf_dir):
    rows = read(spark, sf_dir, "events").withColumn("us", micros("ts"))
    return rows.select("event_id", (F.col("us") - F.lag("us").over(_order())).alias("gap_us"), F.lead("event_type", 1, "end").over(_order()).alias("next"))


@op("SELECT event_id, first_value(value) OVER w AS f, last_value(value) OVER w AS l, nth_value(value, 2) OVER w AS s FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)")
def q_win_values(spark, sf_dir):
    w = _order().rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return read(spark, sf_dir, "events").select("event_id", F.first_value("value").over(w).alias("f"), F.last_value("value").over(w).alias("l"), F.nth_value("value", 2).over(w).alias("s"))


@op("SELECT event_id, round(avg(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 9 PRECEDING AND CURRENT ROW), 6) AS trailing, round(stddev_pop(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 2 PRECEDING AND 2 FOLLOWING), 5) AS centred FROM events")
def q_win_rows(spark, sf_dir):
    return read(spark, sf_dir, "events").select("event_id", R(F.avg("value").over(_order().rowsBetween(-9, 0))).alias("trailing"), R(F.stddev_pop("value").over(_order().rowsBetween(-2, 2)), 5).alias("centred"))


@op("SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY epoch_us(ts) RANGE BETWEEN 3600000000 PRECEDING AND CURRENT ROW) AS last_hour FROM events")
def q_win_range(spark, sf_dir):
    w = Window.partitionBy("user_id").orderBy("us").rangeBetween(-3_600_000_000, 0)
    return read(spark, sf_dir, "events").withColumn("us", micros("ts")).select("event_id", F.count(F.lit(1)).over(w).alias("last_hour"))


@op("SELECT event_id, round(sum(value) OVER (PARTITION BY user_id ORDER BY ts, event_id), 4) AS total FROM events")
def q_win_running(spark, sf_dir):
    return read(spark, sf_dir, "events").select("event_id", R(F.sum("value").over(_order().rowsBetween(Window.unboundedPreceding, 0)), 4).alias("total"))


@op(f"""SELECT min(t) AS lo, max(t) AS hi, count(*) AS n FROM (SELECT t, y, sum(c) OVER (ORDER BY t) AS g FROM
(SELECT t, y, coalesce(CAST(y <> lag(y) OVER (ORDER BY t) AS INT), 0) AS c FROM ({SEASON_SQL}))) WHERE y = 1 GROUP BY g""")
def q_win_islands(spark, sf_dir):
    from viewgap.metrics import runs

    rows = runs(D.season_single(spark, sf_dir), ["series_id"]).where("y = 1")
    return rows.groupBy("run").agg(F.min("t").alias("lo"), F.max("t").alias("hi"), F.count(F.lit(1)).alias("n")).drop("run")


@op("SELECT event_id, last_value(CASE WHEN value >= 100 THEN value END IGNORE NULLS) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS filled FROM events")
def q_win_ignore_nulls(spark, sf_dir):
    w = _order().rowsBetween(Window.unboundedPreceding, 0)
    return read(spark, sf_dir, "events").select("event_id", F.last(F.when(F.col("value") >= 100, F.col("value")), ignorenulls=True).over(w).alias("filled"))
