"""Dispersion, both masks and the spectrum chain as queries."""

from __future__ import annotations


from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from viewgap import metrics
from viewgap.masks import spectrum as S
from viewgap.masks import time as T
from viewgap.plans.series import RAW_SQL, WAVE_SQL, server_sql
from viewgap.sources import datasets as D

W, PCT, FREQ_PCT = 10, 25, 30


def _disp(df: DataFrame) -> DataFrame:
    return df.select("series_id", "win", "t", (F.round("disp", 6) + 0.0).alias("disp"))


def dispersion(stat: str, engine: str = "frame", name: str = "spike_carrier"):
    return lambda spark, sf_dir: _disp(T.dispersion(D.DATASETS[name](spark, sf_dir), W, stat, engine))


def _multi(spark, sf_dir):
    """All 25 features of the server series, added up."""
    return _disp(T.dispersion(D.server_hourly(spark, sf_dir), W, "vmr_pop", "frame", n_features=25))


def masked(spark, sf_dir, stat="vmr_pop", name="spike_carrier", engine="frame", pct=PCT):
    return T.select(T.dispersion(D.DATASETS[name](spark, sf_dir), W, stat, engine), pct)


def _shown(df: DataFrame) -> DataFrame:
    return df.select("series_id", "win", "t", "masked")


def random_masked(spark, sf_dir):
    rows = D.spike_carrier(spark, sf_dir).withColumn("win", F.floor(F.col("t") / 100)).withColumn("disp", T.hashed(F.col("t"), 42).cast("double"))
    return T.select(rows, PCT)


def centred(spark, sf_dir):
    return _disp(T.dispersion(D.spike_carrier(spark, sf_dir), W, "vmr_pop", "frame", align="centred"))


# the first feature of the server series: clicks per hour, in inputs of 100
def clicks(spark, sf_dir) -> DataFrame:
    rows = D.server_hourly(spark, sf_dir).select("series_id", F.floor(F.col("t") / 100).alias("win"), F.lit(0).alias("feature"), F.pmod("t", F.lit(100)).cast("int").alias("pos"), F.col("x")[0].alias("v"))
    return rows.withColumn("n", F.count(F.lit(1)).over(Window.partitionBy("series_id", "win", "feature")))


def bins(spark, sf_dir) -> DataFrame:
    return S.amplitude(S.dft_sql(clicks(spark, sf_dir)))


def _r(c: str, digits: int = 6):
    return (F.round(c, digits) + 0.0).alias(c)


def dft_spectrum(spark, sf_dir):
    return bins(spark, sf_dir).select("win", F.col("bin").cast("long").alias("bin"), _r("re"), _r("im"))


def amplitude(spark, sf_dir):
    return bins(spark, sf_dir).select("win", F.col("bin").cast("long").alias("bin"), _r("amp"))


def freq_mask(rule: str):
    def run(spark, sf_dir):
        return S.select_bins(bins(spark, sf_dir), FREQ_PCT, rule).select("win", F.col("bin").cast("long").alias("bin"), "masked")

    return run


def masked_spectrum(rule: str):
    """The mask and the amplitude that it leaves of each bin."""

    def run(spark, sf_dir):
        left = F.when(F.col("masked"), 0.0).otherwise(F.round("amp", 6) + 0.0)
        return S.select_bins(bins(spark, sf_dir), FREQ_PCT, rule).select("win", F.col("bin").cast("long").alias("bin"), "masked", left.alias("amp"))

    return run


def spectrum_substitute(spark, sf_dir):
    got = S.substitute(S.select_bins(bins(spark, sf_dir), FREQ_PCT), 0.5, -0.25)
    return got.select("win", F.col("bin").cast("long").alias("bin"), _r("re"), _r("im"))


def idft_series(spark, sf_dir):
    got = S.idft_sql(S.substitute(S.select_bins(bins(spark, sf_dir), FREQ_PCT), 0.5, -0.25))
    return got.select("win", F.col("pos").cast("long").alias("pos"), _r("v"))


def parseval(spark, sf_dir):
    """Energy of each input in time and in its spectrum."""
    time = clicks(spark, sf_dir).groupBy("win").agg(F.round(F.sum(F.col("v") * F.col("v")), 4).alias("in_time"))
    freq = bins(spark, sf_dir).groupBy("win").agg(F.round(F.sum(F.col("amp") * F.col("amp") / F.col("n")), 4).alias("in_spectrum"))
    return time.join(freq, "win")


def spectrum_fft(spark, sf_dir):
    """The packed transform: the same bins from numpy in one Arrow map."""
    import numpy as np
    import pyarrow as pa

    from viewgap.series import pack, packed_arrays

    def run(batches):
        for batch in batches:
            x, keep, _ = packed_arrays(batch, 100)
            out = ([], [], [])
            for k, w in enumerate(batch.column("win").to_pylist()):
                z = np.fft.fft(x[k, : int(keep[k].sum()), 0])
                out[0].extend([w] * len(z))
                out[1].extend(range(len(z)))
                out[2].extend((np.round(np.abs(z), 6) + 0.0).tolist())
            yield pa.RecordBatch.from_arrays([pa.array(out[0], pa.int64()), pa.array(out[1], pa.int64()), pa.array(out[2], pa.float64())], ["win", "bin", "amp"])

    return pack(D.server_hourly(spark, sf_dir)).select("win", "t0", "x").mapInArrow(run, "win long, bin long, amp double")


def mask_lift(spark, sf_dir):
    """How much likelier a labelled observation is to be masked, by statistic and dataset."""
    out = None
    for name in ("spike_raw", "spike_carrier"):
        for stat in ("vmr_pop", "std"):
            got = metrics.mask_lift(masked(spark, sf_dir, stat, name)).select(F.lit(name).alias("dataset"), F.lit(stat).alias("stat"), F.round("lift", 6).alias("lift"))
            out = got if out is None else out.unionByName(got)
    return out


def mask_overlap(spark, sf_dir):
    """Overlap of each statistic's mask with the default one's."""
    base, out = masked(spark, sf_dir), None
    for stat in ("vmr_sample", "printed_avg", "printed_fft", "std", "mean"):
        got = metrics.mask_overlap(base, masked(spark, sf_dir, stat)).select(F.lit(stat).alias("stat"), F.round("jaccard", 6).alias("jaccard"))
        out = got if out is None else out.unionByName(got)
    return out


def ratio_sweep(spark, sf_dir):
    """Masked share and lift for time ratios of 5 to 95 percent, without any training."""
    rows = T.dispersion(D.spike_carrier(spark, sf_dir), W, "vmr_pop", "frame")
    ranked = rows.withColumn("place", F.row_number().over(Window.partitionBy("series_id", "win").orderBy(F.desc_nulls_last(F.round("disp", 9)), "t")))
    ranked = ranked.withColumn("n", F.count(F.lit(1)).over(Window.partitionBy("series_id", "win")))
    wide = ranked.withColumn("pct", F.explode(F.sequence(F.lit(5), F.lit(95), F.lit(10)))).withColumn("on", (F.col("place") <= F.floor(F.col("n") * F.col("pct") / 100)).cast("int"))
    return wide.groupBy(F.col("pct").cast("long").alias("pct")).agg(F.sum("on").alias("masked"), F.round(F.sum(F.col("on") * F.col("y")) / F.sum("y") / F.avg("on"), 6).alias("lift"))


def window_sweep(spark, sf_dir):
    """Lift of the mask for window lengths from 1 up."""
    out = None
    for w in (1, 2, 5, 10, 20, 50):
        got = metrics.mask_lift(T.select(T.dispersion(D.spike_carrier(spark, sf_dir), w, "raw" if w == 1 else "vmr_pop", "frame"), PCT))
        got = got.select(F.lit(w).cast("long").alias("w"), F.round("lift", 6).alias("lift"))
        out = got if out is None else out.unionByName(got)
    return out


GUARD = "greatest(abs({m}), 1e-8)"


def disp_sql(source: str, stat: str, w: int = W, centre: bool = False) -> str:
    """The statistic over ``source`` (series_id, t, y, v) as plain window SQL."""
    span = w + 1 if stat == "vmr_inclusive" else w
    lead = (span - 1) // 2 if centre else 0
    m, s1, s2, n = "avg(v) OVER f", "sum(v) OVER f", "sum(v * v) OVER f", "count(v) OVER f"
    guard = GUARD.format(m=m)
    expr = {
        "vmr_sample": f"var_samp(v) OVER f / {guard}",
        "vmr_inclusive": f"var_pop(v) OVER f * ({n}) / nullif(greatest({n} - 2, 0), 0) / {guard}",
        "vmr_pop": f"var_pop(v) OVER f / {guard}",
        "printed_avg": f"(({s2}) / ({n}) + ({m}) * ({m})) / {guard}",
        "printed_fft": f"(({s2}) + ({s1}) * ({s1})) / (greatest(abs({s1}), 1e-8) * {span})",
        "cv": f"stddev_samp(v) OVER f / {guard}",
        "std": "stddev_samp(v) OVER f",
        "raw": "v",
        "mean": m,
    }[stat]
    return (
        f"SELECT series_id, t // 100 AS win, t, y, {expr} AS disp FROM ({source}) "
        f"WINDOW f AS (PARTITION BY series_id, t // 100 ORDER BY t ROWS BETWEEN {span - 1 - lead} PRECEDING AND {lead} FOLLOWING)"
    )


def mask_sql(disp: str, pct: int = PCT) -> str:
    order = "row_number() OVER (PARTITION BY series_id, win ORDER BY round(disp, 9) DESC NULLS LAST, t)"
    return f"SELECT *, {order} <= count(*) OVER (PARTITION BY series_id, win) * {pct} // 100 AS masked FROM ({disp})"


def _disp_out(sql: str) -> str:
    return f"SELECT series_id, win, t, round(disp, 6) + 0.0 AS disp FROM ({sql})"


def _lift_sql(mask: str) -> str:
    return f"SELECT round(sum(y * CAST(masked AS INT)) / sum(y) / avg(CAST(masked AS INT)), 6) AS lift FROM ({mask})"


_server = server_sql()
_multi_sql = f"""
SELECT series_id, t // 100 AS win, t, sum(d) AS disp FROM (
    SELECT *, var_pop(v) OVER w / greatest(abs(avg(v) OVER w), 1e-8) AS d FROM (
        SELECT 'servers' AS series_id, t, unnest(range(0, 25)) AS f, unnest([{", ".join(f"CAST({v} AS DOUBLE)" for v in _server[1])}]) AS v FROM ({_server[0]})
    ) WINDOW w AS (PARTITION BY f, t // 100 ORDER BY t ROWS BETWEEN 9 PRECEDING AND CURRENT ROW)
) GROUP BY 1, 2, 3"""

CLICKS = f"SELECT t // 100 AS win, t % 100 AS pos, count(*) OVER (PARTITION BY t // 100) AS n, CAST({_server[1][0]} AS DOUBLE) AS v FROM ({_server[0]})"
ANGLE = "2 * pi() * ((b.bin * c.pos) % c.n) / c.n"
BINS = f"""
SELECT c.win, b.bin, c.n, sum(v * cos({ANGLE})) AS re, sum(-v * sin({ANGLE})) AS im,
       sqrt(sum(v * cos({ANGLE})) ** 2 + sum(v * sin({ANGLE})) ** 2) AS amp
FROM ({CLICKS}) c JOIN (SELECT unnest(range(0, 100)) AS bin) b ON b.bin < c.n GROUP BY 1, 2, 3"""


def _bin_mask_sql(order: str) -> str:
    return f"SELECT *, row_number() OVER (PARTITION BY win ORDER BY {order}) <= n * {FREQ_PCT} // 100 AS masked FROM ({BINS})"


_LEFT = "SELECT win, bin, masked, CASE WHEN masked THEN 0.0 ELSE round(amp, 6) + 0.0 END AS amp FROM"
LOW = _bin_mask_sql("round(amp, 9), bin")
REPLACED = f"SELECT win, bin, n, CASE WHEN masked THEN 0.5 ELSE re END AS re, CASE WHEN masked THEN -0.25 ELSE im END AS im FROM ({LOW})"
RANDOM_DISP = f"SELECT series_id, t // 100 AS win, t, y, CAST((t * 2654435761 + 42) % 4294967296 AS DOUBLE) AS disp FROM ({WAVE_SQL})"

QUERIES = {f"dispersion_{stat}": dispersion(stat) for stat in T.STATS} | {
    "dispersion_prefix": dispersion("vmr_pop", "prefix"),
    "dispersion_fft": dispersion("vmr_pop", "fft"),
    "dispersion_array": dispersion("vmr_pop", "array"),
    "dispersion_multivariate": _multi,
    "dispersion_centred": centred,
    "time_mask_topk": lambda spark, sf_dir: _shown(masked(spark, sf_dir)),
    "time_mask_std": lambda spark, sf_dir: _shown(masked(spark, sf_dir, "std")),
    "time_mask_random": lambda spark, sf_dir: _shown(random_masked(spark, sf_dir)),
    "dft_spectrum": dft_spectrum,
    "amplitude": amplitude,
    "spectrum_fft": spectrum_fft,
    "freq_mask_low": freq_mask("low"),
    "freq_mask_high": masked_spectrum("high"),
    "freq_mask_random": masked_spectrum("random"),
    "spectrum_substitute": spectrum_substitute,
    "idft_series": idft_series,
    "parseval": parseval,
    "mask_lift": mask_lift,
    "mask_overlap": mask_overlap,
    "time_ratio_sweep": ratio_sweep,
    "window_sweep": window_sweep,
}
_POP = _disp_out(disp_sql(WAVE_SQL, "vmr_pop"))
ORACLE_SQL = {f"dispersion_{stat}": _disp_out(disp_sql(WAVE_SQL, stat)) for stat in T.STATS} | {
    "dispersion_prefix": _POP,
    "dispersion_fft": _POP,
    "dispersion_array": _POP,
    "dispersion_multivariate": _disp_out(_multi_sql),
    "dispersion_centred": _disp_out(disp_sql(WAVE_SQL, "vmr_pop", centre=True)),
    "time_mask_topk": f"SELECT series_id, win, t, masked FROM ({mask_sql(disp_sql(WAVE_SQL, 'vmr_pop'))})",
    "time_mask_std": f"SELECT series_id, win, t, masked FROM ({mask_sql(disp_sql(WAVE_SQL, 'std'))})",
    "time_mask_random": f"SELECT series_id, win, t, masked FROM ({mask_sql(RANDOM_DISP)})",
    "dft_spectrum": f"SELECT win, bin, round(re, 6) + 0.0 AS re, round(im, 6) + 0.0 AS im FROM ({BINS})",
    "amplitude": f"SELECT win, bin, round(amp, 6) + 0.0 AS amp FROM ({BINS})",
    "spectrum_fft": f"SELECT win, bin, round(amp, 6) + 0.0 AS amp FROM ({BINS})",
    "freq_mask_low": f"SELECT win, bin, masked FROM ({LOW})",
    "freq_mask_high": f"{_LEFT} ({_bin_mask_sql('least(bin, n - bin) DESC, bin')})",
    "freq_mask_random": f"{_LEFT} ({_bin_mask_sql('((bin + 1) * 2654435761 + 42) % 4294967296, bin')})",
    "spectrum_substitute": f"SELECT win, bin, round(re, 6) + 0.0 AS re, round(im, 6) + 0.0 AS im FROM ({REPLACED})",
    "idft_series": f"""
SELECT b.win, c.pos, round(sum(b.re * cos({ANGLE}) - b.im * sin({ANGLE})) / max(b.n), 6) + 0.0 AS v
FROM ({REPLACED}) b JOIN (SELECT DISTINCT win, pos, n FROM ({CLICKS})) c USING (win) GROUP BY 1, 2""",
    "parseval": f"""
SELECT win, in_time, in_spectrum FROM (SELECT win, round(sum(v * v), 4) AS in_time FROM ({CLICKS}) GROUP BY 1)
JOIN (SELECT win, round(sum(amp * amp / n), 4) AS in_spectrum FROM ({BINS}) GROUP BY 1) USING (win)""",
    "mask_lift": " UNION ALL ".join(
        f"SELECT '{name}' AS dataset, '{stat}' AS stat, lift FROM ({_lift_sql(mask_sql(disp_sql(sql, stat)))})"
        for name, sql in (("spike_raw", RAW_SQL), ("spike_carrier", WAVE_SQL))
        for stat in ("vmr_pop", "std")
    ),
    "mask_overlap": " UNION ALL ".join(
        f"""SELECT '{stat}' AS stat, round(count(*) FILTER (WHERE a.masked AND b.masked) / count(*) FILTER (WHERE a.masked OR b.masked), 6) AS jaccard
FROM ({mask_sql(disp_sql(WAVE_SQL, "vmr_pop"))}) a JOIN ({mask_sql(disp_sql(WAVE_SQL, stat))}) b USING (series_id, t)"""
        for stat in ("vmr_sample", "printed_avg", "printed_fft", "std", "mean")
    ),
    "time_ratio_sweep": f"""
SELECT pct, CAST(sum(m) AS BIGINT) AS masked, round(sum(m * y) / sum(y) / avg(m), 6) AS lift FROM (
    SELECT y, pct, CASE WHEN row_number() OVER (PARTITION BY pct, series_id, win ORDER BY round(disp, 9) DESC NULLS LAST, t)
                        <= count(*) OVER (PARTITION BY pct, series_id, win) * pct // 100 THEN 1 ELSE 0 END AS m
    FROM ({disp_sql(WAVE_SQL, "vmr_pop")}), (SELECT unnest(range(5, 96, 10)) AS pct)) GROUP BY 1""",
    "window_sweep": " UNION ALL ".join(
        f"SELECT CAST({w} AS BIGINT) AS w, lift FROM ({_lift_sql(mask_sql(disp_sql(WAVE_SQL, 'raw' if w == 1 else 'vmr_pop', w)))})" for w in (1, 2, 5, 10, 20, 50)
    ),
}
