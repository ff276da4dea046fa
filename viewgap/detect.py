"""From a series to labelled observations in one call."""

from __future__ import annotations

from functools import partial

from pyspark.sql import DataFrame

from viewgap import threshold, train
from viewgap.nn.vgd import VGD
from viewgap.presets import VGDConfig
from viewgap.series import pack
from viewgap.session import keep


def fit(packed: DataFrame, config: VGDConfig, mode: str = "average", partitions: int | None = None) -> tuple[VGD, list[float]]:
    """A detector trained on the training inputs; ``mode`` is local, average or sync.

    ``local`` takes about ``config.sample_cap`` inputs, the others all.
    """
    make = partial(VGD, config=config)
    rows = packed.where("split = 'train'")
    match mode:
        case "local":
            return train.fit_local(rows, make, config.length, config.sample_cap, config.seed)
        case "average":
            return train.fit_average(rows, make, config.length, partitions, None, config.seed)
        case "sync":
            return train.fit_sync(rows, make, config.length, partitions or 4, None, config.seed)
    raise ValueError(f"no mode {mode}")


def pack_by_split(series: DataFrame, length: int) -> DataFrame:
    """Inputs that do not mix splits: the split is part of the series for packing, t stays.

    ``series`` has series_id, t, x, y and split.
    """
    from pyspark.sql import functions as F

    named = series.withColumn("series_id", F.concat_ws("|", "series_id", "split"))
    packed = pack(named, length)
    # the split's name has no bar, so what stands before the last one is the series
    return packed.withColumn("series_id", F.regexp_replace("series_id", r"\|[^|]*$", ""))


def detect(series: DataFrame, config: VGDConfig, mode: str = "average", partitions: int | None = None, by: list[str] | None = None) -> DataFrame:
    """series_id, t, split, score, delta, pred and y; trained on the training split, threshold from validation."""
    packed = keep(pack_by_split(series, config.length))
    model, _ = fit(packed, config, mode, partitions)
    scores = keep(train.score(packed, model, config.length))
    return threshold.apply(scores, threshold.fit(scores, config.flagged_bp, by=by), by)
