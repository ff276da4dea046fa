"""Streaming jobs as queries: the replay's result against the batch's SQL."""

from __future__ import annotations

import uuid
from functools import partial

from pyspark.sql import Window
from pyspark.sql import functions as F

from viewgap import store, threshold, train
from viewgap.nn.vgd import VGD
from viewgap.presets import VGDConfig
from viewgap.series import pack
from viewgap.session import keep, shared_dir
from viewgap.sources import tables
from viewgap.streaming import jobs as J

TUMBLE = """
SELECT epoch_us(date_trunc('hour', ts)) AS start_us, event_type, count(*) AS n, round(sum(value), 4) AS total FROM events
GROUP BY 1, 2"""
#: Complete mode keeps every window; append mode holds back those the watermark has not passed.
CLOSED = f"SELECT * FROM ({TUMBLE}) WHERE start_us + 3600000000 <= (SELECT max(epoch_us(ts)) - 3600000000 FROM events)"


def q_stream_tumble(spark, sf_dir):
    return J.replay(spark, J.tumbling(J.stream(spark, sf_dir)), "complete")


def q_stream_late(spark, sf_dir):
    """Append mode: only windows that the watermark has closed."""
    return J.replay(spark, J.tumbling(J.stream(spark, sf_dir)))


def q_stream_incidents(spark, sf_dir):
    return J.replay(spark, J.incidents(J.stream(spark, sf_dir)), "complete")


def q_stream_dedup(spark, sf_dir):
    return J.replay(spark, J.deduplicated(J.stream(spark, sf_dir)))


def q_stream_label_join(spark, sf_dir):
    rows = J.replay(spark, J.labelled(J.stream(spark, sf_dir, None)))
    return rows.groupBy("y", "pred").agg(F.count(F.lit(1)).alias("n")).select(F.col("y").cast("long").alias("y"), F.col("pred").cast("long").alias("pred"), "n")


def q_stream_dispersion(spark, sf_dir):
    return J.with_rocks(spark, lambda: J.replay(spark, J.dispersion(J.stream(spark, sf_dir, None))))


def q_stream_slide(spark, sf_dir):
    return J.replay(spark, J.sliding(J.stream(spark, sf_dir)), "complete")


def user_inputs(spark, sf_dir, length: int):
    """Each user's values in order as packed inputs; the series is the user, t the event's place."""
    rows = tables.read(spark, sf_dir, "events").select(F.col("user_id").cast("string").alias("series_id"), "ts", "event_id", "value")
    order = Window.partitionBy("series_id").orderBy("ts", "event_id")
    rows = rows.select("series_id", (F.row_number().over(order) - 1).cast("long").alias("t"), F.array("value").alias("x"), F.lit(0).alias("y"), F.lit("train").alias("split"))
    return pack(rows, length)


def stored_detector(spark, sf_dir, bp: int = 100):
    """A small detector trained on the batch, saved, read back, and its threshold."""
    config = VGDConfig(length=20, dim=8, layers=1, rate=2e-3, prep="standard", batch=16)
    packed = keep(user_inputs(spark, sf_dir, config.length))
    model, _ = train.fit_average(packed, partial(VGD, config=config), config.length, 2)
    path = f"{shared_dir(spark)}/detector-{uuid.uuid4().hex}"
    store.save(spark, model, path)
    model = store.load(spark, path)
    scores = train.score(packed, model, config.length).withColumn("split", F.lit("validation"))
    return model, threshold.fit(scores, bp).first()["delta"], packed


def q_stream_scored(spark, sf_dir):
    """Events scored as they come by a stored detector and its threshold."""
    model, delta, _ = stored_detector(spark, sf_dir)
    return J.with_rocks(spark, lambda: J.replay(spark, J.scored(J.stream(spark, sf_dir), model, delta)))


QUERIES = {f.__name__: f for f in (q_stream_tumble, q_stream_late, q_stream_incidents, q_stream_dedup, q_stream_label_join, q_stream_dispersion, q_stream_slide, q_stream_scored)}
ORACLE_SQL = {
    "q_stream_tumble": TUMBLE,
    "q_stream_late": CLOSED,
    "q_stream_slide": """
SELECT start_us, event_type, count(*) AS n, round(sum(value), 4) AS total
FROM (SELECT event_type, value, unnest([h, h - 3600000000]) AS start_us FROM (SELECT *, epoch_us(date_trunc('hour', ts)) AS h FROM events)) GROUP BY 1, 2""",
    "q_stream_incidents": """
SELECT user_id, epoch_us(min(ts)) AS start_us, count(*) AS n, max(value) AS peak FROM (SELECT *, sum(c) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS g FROM
(SELECT *, CASE WHEN epoch_us(ts) - epoch_us(lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id)) < 7200000000 THEN 0 ELSE 1 END AS c FROM events WHERE value >= 150)) GROUP BY user_id, g""",
    "q_stream_dedup": "SELECT event_id, value FROM events",
    "q_stream_label_join": "SELECT CASE WHEN value >= 150 THEN 1 ELSE 0 END AS y, CASE WHEN value >= 120 THEN 1 ELSE 0 END AS pred, count(*) AS n FROM events GROUP BY 1, 2",
    "q_stream_dispersion": """
SELECT user_id, event_id, round(var_pop(value) OVER w / greatest(abs(avg(value) OVER w), 1e-8), 6) + 0.0 AS disp FROM events
WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 9 PRECEDING AND CURRENT ROW)""",
}
