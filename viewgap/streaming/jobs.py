"""Streaming jobs over the event files, replayed to the end.

Event time is read without a zone and taken as UTC. Every job is a plain
transformation of a streaming frame; ``replay`` runs one to the end of its
input and returns what its sink holds.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.stateful_processor import StatefulProcessor, StatefulProcessorHandle

from viewgap.nn.vgd import VGD
from viewgap.presets import VGDConfig
from viewgap.session import shared_dir
from viewgap.sources.tables import SCHEMAS

ROCKS = "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider"


def stream(spark: SparkSession, sf_dir: str, watermark: str | None = "1 hour") -> DataFrame:
    """The event file as a stream, event time as a zoned timestamp."""
    rows = spark.readStream.schema(SCHEMAS["events"]).option("pathGlobFilter", "events.parquet").parquet(sf_dir)
    rows = rows.withColumn("ts", F.col("ts").cast("timestamp"))
    return rows.withWatermark("ts", watermark) if watermark else rows


def replay(spark: SparkSession, job: DataFrame, mode: str = "append") -> DataFrame:
    """Run ``job`` over all that is there into a Parquet sink (append) or a memory table (else)."""
    home = f"{shared_dir(spark)}/stream-{uuid.uuid4().hex}"
    writer = job.writeStream.outputMode(mode).trigger(availableNow=True).option("checkpointLocation", f"{home}/state")
    if mode == "append":
        query = writer.format("parquet").option("path", f"{home}/rows").start()
        query.awaitTermination()
        return spark.read.schema(job.schema).parquet(f"{home}/rows")
    name = f"vg_{uuid.uuid4().hex}"
    query = writer.format("memory").queryName(name).start()
    query.awaitTermination()
    return spark.table(name)


def tumbling(rows: DataFrame) -> DataFrame:
    """Counts and sums per hour and type."""
    out = rows.groupBy(F.window("ts", "1 hour"), "event_type").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("value"), 4).alias("total"))
    return out.select(F.unix_micros("window.start").alias("start_us"), "event_type", "n", "total")


def sliding(rows: DataFrame) -> DataFrame:
    """Counts and sums over two hours, hour by hour."""
    out = rows.groupBy(F.window("ts", "2 hours", "1 hour"), "event_type").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("value"), 4).alias("total"))
    return out.select(F.unix_micros("window.start").alias("start_us"), "event_type", "n", "total")


def incidents(rows: DataFrame, gap: str = "2 hours", bar: float = 150.0) -> DataFrame:
    """High values of a user merged into sessions."""
    out = rows.where(F.col("value") >= bar).groupBy(F.session_window("ts", gap), "user_id").agg(F.count(F.lit(1)).alias("n"), F.max("value").alias("peak"))
    return out.select("user_id", F.unix_micros("session_window.start").alias("start_us"), "n", "peak")


def deduplicated(rows: DataFrame) -> DataFrame:
    """Each event once, however often it was delivered within the watermark."""
    twice = rows.withColumn("copy", F.explode(F.array(F.lit(0), F.lit(1))))
    return twice.dropDuplicatesWithinWatermark(["event_id"]).select("event_id", "value")


def labelled(rows: DataFrame, late: str = "30 minutes") -> DataFrame:
    """Scores met with labels that arrive up to ``late`` after them; ``rows`` comes without a watermark."""
    scores = rows.withWatermark("ts", "1 hour").select("event_id", "ts", (F.col("value") >= 120).cast("int").alias("pred"))
    marks = rows.select(F.col("event_id").alias("label_id"), (F.col("ts") + F.expr(f"INTERVAL {late}")).alias("label_ts"), (F.col("value") >= 150).cast("int").alias("y"))
    marks = marks.withWatermark("label_ts", "1 hour")
    on = (F.col("event_id") == F.col("label_id")) & (F.col("label_ts") >= F.col("ts")) & (F.col("label_ts") <= F.col("ts") + F.expr("INTERVAL 1 HOUR"))
    return scores.join(marks, on).select("event_id", "pred", "y")


class RunningDispersion(StatefulProcessor):
    """Per user: the last values and the dispersion of the window that ends at each event."""

    window = 10

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.state = handle.getValueState("last", "values array<double>")

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timerValues) -> Iterator[pd.DataFrame]:
        held = list(self.state.get()[0]) if self.state.exists() else []
        batch = pd.concat(list(rows)).sort_values(["ts", "event_id"])
        out = []
        for event_id, value in zip(batch["event_id"], batch["value"], strict=True):
            held = [*held, float(value)][-self.window :]
            v = np.array(held)
            out.append((int(key[0]), int(event_id), float(np.round(v.var() / max(abs(v.mean()), 1e-8), 6)) + 0.0))
        self.state.update((held,))
        yield pd.DataFrame(out, columns=["user_id", "event_id", "disp"])

    def close(self) -> None:
        pass


def dispersion(rows: DataFrame) -> DataFrame:
    grouped = rows.select("user_id", "event_id", "ts", "value").groupBy("user_id")
    return grouped.transformWithStateInPandas(RunningDispersion(), "user_id long, event_id long, disp double", "Append", "None")


class InputScorer(StatefulProcessor):
    """Per user: a buffer of the next input's values, scored by a trained detector when it is full.

    A user without events for ``idle_ms`` of event time is scored on what the
    buffer holds, and the state goes. The detector's parameters and threshold
    travel with the processor, as the static side of the stream.
    """

    def __init__(self, state: dict, config: VGDConfig, delta: float, idle_ms: int):
        self.saved, self.config, self.delta, self.idle_ms = state, config, delta, idle_ms

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.handle = handle
        self.buffer = handle.getValueState("buffer", "ids array<long>, values array<double>, timer long")
        self.model = VGD(1, self.config)
        self.model.load(self.saved)

    def scored(self, user: int, ids: list[int], values: list[float]) -> pd.DataFrame:
        """Scores of the values as one input, which may be short."""
        x = np.zeros((1, self.config.length, 1))
        x[0, : len(values), 0] = values
        keep = np.arange(self.config.length)[None, :] < len(values)
        score = self.model.score(x, keep)[0, : len(values)]
        return pd.DataFrame({"user_id": user, "event_id": ids, "score": score, "pred": (score >= self.delta).astype(int), "full": len(values) == self.config.length})

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timerValues) -> Iterator[pd.DataFrame]:
        ids, values, timer = [], [], None
        if self.buffer.exists():
            held = self.buffer.get()
            ids, values, timer = list(held[0]), list(held[1]), held[2]
        batch = pd.concat(list(rows)).sort_values(["ts", "event_id"])
        ids += [int(v) for v in batch["event_id"]]
        values += [float(v) for v in batch["value"]]
        n = self.config.length
        while len(ids) >= n:
            yield self.scored(int(key[0]), ids[:n], values[:n])
            ids, values = ids[n:], values[n:]
        if timer is not None:
            self.handle.deleteTimer(timer)
        timer = int(batch["ts"].max().timestamp() * 1000) + self.idle_ms
        if timer <= timerValues.getCurrentWatermarkInMs():
            timer = timerValues.getCurrentWatermarkInMs() + 1
        self.handle.registerTimer(timer)
        self.buffer.update((ids, values, timer))

    def handleExpiredTimer(self, key, timerValues, expiredTimerInfo) -> Iterator[pd.DataFrame]:
        if self.buffer.exists():
            ids, values, _ = self.buffer.get()
            self.buffer.clear()
            if len(ids):
                yield self.scored(int(key[0]), list(ids), list(values))

    def close(self) -> None:
        pass


def scored(rows: DataFrame, model: VGD, delta: float, idle: int = 86_400_000) -> DataFrame:
    """user_id, event_id, score, pred and full: each user's values as inputs of the detector, as they fill."""
    grouped = rows.select("user_id", "event_id", "ts", "value").groupBy("user_id")
    worker = InputScorer(model.state(), model.c, delta, idle)
    return grouped.transformWithStateInPandas(worker, "user_id long, event_id long, score double, pred long, full boolean", "Append", "EventTime")


def with_rocks(spark: SparkSession, run: Callable[[], DataFrame]) -> DataFrame:
    """Run with the state store that stateful processors need, then set the session back."""
    key = "spark.sql.streaming.stateStore.providerClass"
    before = spark.conf.get(key, None)
    spark.conf.set(key, ROCKS)
    try:
        return run()
    finally:
        spark.conf.set(key, before) if before else spark.conf.unset(key)
