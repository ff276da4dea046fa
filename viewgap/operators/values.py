"""Ordering, scalar, array, map and JSON functions, sampling."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from viewgap.operators.common import Catalogue
from viewgap.plans.series import feed_sql
from viewgap.sources import datasets as D
from viewgap.sources.tables import micros, read

op = Catalogue()
R = lambda c, n=6: F.round(c, n)
TOP = 20


@op(f"SELECT event_id, value FROM events ORDER BY value DESC, event_id LIMIT {TOP}")
def q_topk(spark, sf_dir):
    return read(spark, sf_dir, "events").orderBy(F.desc("value"), "event_id").limit(TOP).select("event_id", "value")


@op("SELECT event_id, value, row_number() OVER (ORDER BY value DESC, event_id) AS place FROM events")
def q_sort_global(spark, sf_dir):
    """Places over all rows from range partitions and their counts, without one task for all."""
    from viewgap.session import keep

    rows = read(spark, sf_dir, "events").select("event_id", "value")
    ranged = keep(rows.repartitionByRange(8, F.desc("value"), "event_id").sortWithinPartitions(F.desc("value"), "event_id").withColumn("part", F.spark_partition_id()))
    counts = ranged.groupBy("part").count()
    before = F.coalesce(F.sum("count").over(Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    offsets = counts.select("part", before.alias("before"))
    place = F.row_number().over(Window.partitionBy("part").orderBy(F.desc("value"), "event_id"))
    return ranged.join(F.broadcast(offsets), "part").select("event_id", "value", (F.col("before") + place).alias("place"))


@op("SELECT user_id, event_id, value FROM (SELECT *, row_number() OVER (PARTITION BY user_id ORDER BY value DESC, event_id) AS n FROM events) WHERE n <= 3")
def q_topk_group(spark, sf_dir):
    w = Window.partitionBy("user_id").orderBy(F.desc("value"), "event_id")
    return read(spark, sf_dir, "events").withColumn("n", F.row_number().over(w)).where("n <= 3").select("user_id", "event_id", "value")


@op("SELECT event_id, value FROM events WHERE value >= 150 ORDER BY value DESC, event_id LIMIT 10 OFFSET 10")
def q_limit_offset(spark, sf_dir):
    return read(spark, sf_dir, "events").where("value >= 150").orderBy(F.desc("value"), "event_id").offset(10).limit(10).select("event_id", "value")


_FEED = feed_sql()[1][:15]


@op(f"SELECT doc_id, {', '.join(f'CAST({v} AS BIGINT) AS {n}' for n, v in zip(D.MEASURES, _FEED, strict=False))} FROM documents")
def q_str_shape(spark, sf_dir):
    return read(spark, sf_dir, "documents").select("doc_id", *[c.cast("long").alias(n) for n, c in D.text_measures()[:15]])


@op("""SELECT event_id, CAST(hour(ts) AS BIGINT) AS hour, CAST(dayofweek(ts) AS BIGINT) + 1 AS dow, epoch_us(ts) AS us, epoch_us(date_trunc('day', ts)) AS day_us,
CAST(datediff('day', DATE '2024-01-01', CAST(ts AS DATE)) AS BIGINT) AS day FROM events""")
def q_date_parts(spark, sf_dir):
    return read(spark, sf_dir, "events").select(
        "event_id", F.hour("ts").cast("long").alias("hour"), F.dayofweek("ts").cast("long").alias("dow"), micros("ts").alias("us"),
        F.unix_micros(F.date_trunc("day", F.col("ts").cast("timestamp"))).alias("day_us"), F.datediff(F.col("ts").cast("date"), F.lit("2024-01-01").cast("date")).cast("long").alias("day"),
    )


@op("""SELECT event_id, round(sqrt(value), 6) AS sq, round(ln(value + 1), 6) AS lg, round(exp(-value / 100), 6) AS ex, round(pow(value, 1.5), 4) AS pw, round(sin(value), 6) + 0.0 AS sn,
round(atan2(value, 50), 6) AS at, round(sqrt(value * value + 2500), 6) AS hy, CAST(floor(value) AS BIGINT) % 7 AS md, CAST(floor(value / 10) AS BIGINT) AS fl FROM events""")
def q_math_scalar(spark, sf_dir):
    v = F.col("value")
    return read(spark, sf_dir, "events").select(
        "event_id", R(F.sqrt(v)).alias("sq"), R(F.ln(v + 1)).alias("lg"), R(F.exp(-v / 100)).alias("ex"), R(F.pow(v, F.lit(1.5)), 4).alias("pw"), (R(F.sin(v)) + 0.0).alias("sn"),
        R(F.atan2(v, F.lit(50.0))).alias("at"), R(F.hypot(v, F.lit(50.0))).alias("hy"), F.pmod(F.floor(v), F.lit(7)).alias("md"), F.floor(v / 10).alias("fl"),
    )


_E = "list_transform(embedding, lambda e: CAST(e AS DOUBLE))"


@op(f"""SELECT vec_id, round(sqrt(list_sum(list_transform({_E}, lambda e: e * e))), 5) AS norm, len(list_filter({_E}, lambda e: e > 0)) AS positive,
round(list_sum(list_transform(range(1, 65), lambda i: CAST(embedding[i] AS DOUBLE) * i)), 5) AS weighted, list_max({_E}) > 0.4 AS strong FROM embeddings""")
def q_array_hof(spark, sf_dir):
    x = F.transform("embedding", lambda e: e.cast("double"))
    total = lambda a: F.aggregate(a, F.lit(0.0), lambda s, v: s + v)
    rows = read(spark, sf_dir, "embeddings").select("vec_id", x.alias("x"))
    return rows.select(
        "vec_id", R(F.sqrt(total(F.transform("x", lambda e: e * e))), 5).alias("norm"), F.size(F.filter("x", lambda e: e > 0)).cast("long").alias("positive"),
        R(total(F.zip_with("x", F.sequence(F.lit(1), F.lit(64)), lambda e, i: e * i)), 5).alias("weighted"), F.exists("x", lambda e: e > 0.4).alias("strong"),
    )


@op(f"SELECT vec_id, k, round(list_reverse_sort({_E})[k], 6) AS v FROM embeddings, range(1, 6) r(k)")
def q_array_topk(spark, sf_dir):
    x = F.transform("embedding", lambda e: e.cast("double"))
    top = F.slice(F.sort_array(x, asc=False), 1, 5)
    return read(spark, sf_dir, "embeddings").select("vec_id", F.posexplode(top).alias("p", "v")).select("vec_id", (F.col("p") + 1).cast("long").alias("k"), R("v").alias("v"))


@op("SELECT label, f, round(avg(CAST(e AS DOUBLE)), 6) + 0.0 AS mean FROM (SELECT label, unnest(range(0, 64)) AS f, unnest(embedding) AS e FROM embeddings) GROUP BY 1, 2")
def q_array_explode(spark, sf_dir):
    rows = read(spark, sf_dir, "embeddings").select("label", F.posexplode("embedding").alias("f", "e"))
    return rows.groupBy("label", F.col("f").cast("long").alias("f")).agg((R(F.avg(F.col("e").cast("double"))) + 0.0).alias("mean"))


@op("SELECT user_id, event_type AS kind, count(*) * 10 AS tenfold FROM events GROUP BY 1, 2 HAVING count(*) >= 12")
def q_map_features(spark, sf_dir):
    counts = read(spark, sf_dir, "events").groupBy("user_id", "event_type").count().groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "count"))).alias("m"))
    kept = F.transform_values(F.map_filter("m", lambda k, v: v >= 12), lambda k, v: v * 10)
    return counts.select("user_id", F.explode(kept).alias("kind", "tenfold"))


@op("SELECT event_type, CAST(sum(CAST(json_extract_string(props, '$.k') AS BIGINT)) AS BIGINT) AS total, max(CAST(json_extract_string(props, '$.k') AS BIGINT)) AS top FROM events GROUP BY 1")
def q_json_extract(spark, sf_dir):
    rows = read(spark, sf_dir, "events").select("event_type", F.get_json_object("props", "$.k").cast("long").alias("a"), F.from_json("props", "k long")["k"].alias("b"))
    return rows.groupBy("event_type").agg(F.sum("a").alias("total"), F.max("b").alias("top"))


@op("SELECT event_type, CAST(sum(CAST(json_extract_string(props, '$.k') AS BIGINT)) AS BIGINT) AS total FROM events GROUP BY 1")
def q_variant_extract(spark, sf_dir):
    rows = read(spark, sf_dir, "events").select("event_type", F.try_variant_get(F.parse_json("props"), "$.k", "long").alias("k"))
    return rows.groupBy("event_type").agg(F.sum("k").alias("total"))


@op("SELECT event_id, value FROM events WHERE ((event_id * 1103515245 + 12345) % 2147483648 // 65536) % 10 = 0")
def q_sample_hash(spark, sf_dir):
    draw = F.pmod(F.floor(F.pmod(F.col("event_id") * F.lit(1103515245) + F.lit(12345), F.lit(2147483648)) / 65536), F.lit(10))
    return read(spark, sf_dir, "events").where(draw == 0).select("event_id", "value")


@op("SELECT vec_id, label FROM (SELECT *, row_number() OVER (PARTITION BY label ORDER BY (vec_id * 2654435761) % 4294967296, vec_id) AS n FROM embeddings) WHERE n <= 5")
def q_sample_stratified(spark, sf_dir):
    w = Window.partitionBy("label").orderBy(F.pmod(F.col("vec_id") * F.lit(2654435761), F.lit(4294967296)), "vec_id")
    return read(spark, sf_dir, "embeddings").withColumn("n", F.row_number().over(w)).where("n <= 5").select("vec_id", "label")
