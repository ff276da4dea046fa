"""Saved parameters: one row per tensor, with the configuration beside it."""

from __future__ import annotations

import json
from dataclasses import asdict

import numpy as np
from pyspark.sql import DataFrame, SparkSession

from viewgap.nn.vgd import VGD
from viewgap.presets import VGDConfig

SCHEMA = "name string, shape array<int>, kind string, data binary, step long, config string"


def table(spark: SparkSession, model: VGD, step: int = 0) -> DataFrame:
    config = json.dumps({"n_features": model.n, **asdict(model.c)})
    rows = [(k, list(v.shape), str(v.dtype), v.tobytes(), step, config) for k, v in sorted(model.state().items())]
    return spark.createDataFrame(rows, SCHEMA)


def save(spark: SparkSession, model: VGD, path: str, step: int = 0) -> None:
    table(spark, model, step).coalesce(1).write.mode("overwrite").parquet(path)


def load(spark: SparkSession, path: str) -> VGD:
    rows = spark.read.parquet(path).collect()
    config = json.loads(rows[0]["config"])
    model = VGD(config.pop("n_features"), VGDConfig(**config))
    model.load({r["name"]: np.frombuffer(r["data"], r["kind"]).reshape(r["shape"]).copy() for r in rows})
    return model
