"""The published experiments, re-expressed on the stand-in datasets.

Each returns a tidy table. Sizes default to small networks so that a query
ends in seconds; ``full`` gives the published settings. Results on
stand-ins are not reproductions of the published numbers.
"""

from __future__ import annotations

import time
from collections.abc import Iterator
from concurrent.futures import ThreadPoolExecutor, as_completed
from functools import partial, reduce

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from viewgap import detect, metrics, train
from viewgap.baselines.networks import NETWORKS
from viewgap.nn.tensor import reuse_memory
from viewgap.nn.vgd import VGD
from viewgap.plans import models as M
from viewgap.presets import MASK_VARIANTS, MODEL_VARIANTS, OTHER_VARIANTS, VGDConfig, preset
from viewgap.session import keep
from viewgap.sources import datasets as D

SETS = ("plant_daily", "server_hourly", "fleet", "probe_vectors", "labelled_feed")
SYNTHETIC = ("spike_carrier", "season_single")


def union(parts: list[DataFrame]) -> DataFrame:
    return reduce(lambda a, b: a.unionByName(b), parts)


def full(dataset: str, **changes) -> VGDConfig:
    return preset(dataset, **changes)


#: Cells of a study whose jobs are sent at the same time.
AT_ONCE = 6


def cells(spark, sf_dir, wanted, ready: dict[tuple[str, int], M.Prepared] | None = None) -> DataFrame:
    """The figures of (dataset, model, bp, config, name) cells, each written, so that the union holds results and no plans.

    A dataset's inputs and training parts are written once for its cells, and
    not again if they are ``ready`` by (dataset, length); its observations too,
    if some models take those. A dataset's cells begin when it is ready,
    whatever others take. A cell trains on few parts, so some cells run side
    by side, those with the most work first, as one that is left over at the
    end has few tasks for all cores.
    """
    length = lambda model, c: 100 if model in NETWORKS else c.length
    wanted, ready = list(wanted), dict(ready or {})
    shared = [k for k in dict.fromkeys((d, length(model, c)) for d, model, _, c, _ in wanted if model not in M.CLASSIC) if k not in ready]

    direct = {d for d, model, *_ in wanted if model in M.CLASSIC}
    by_set: dict[str, list[int]] = {}
    for k, cell in enumerate(wanted):
        by_set.setdefault(cell[0], []).append(k)

    def one(cell) -> DataFrame:
        d, model, bp, c, name = cell
        return keep(M.figures(spark, sf_dir, d, model, bp, c, name, ready.get((d, length(model, c)))))

    def begin(d: str) -> tuple[str, dict, int]:
        keys = [k for k in shared if k[0] == d]
        series = keep(D.load(spark, sf_dir, d)) if keys and d in direct else None
        made = {k: M.prepare(M.packed(spark, sf_dir, *k) if series is None else detect.pack_by_split(series, k[1]), k[1], series=series) for k in keys}
        inputs = next((rows.inputs for (name, _), rows in {**ready, **made}.items() if name == d), None)
        return d, made, inputs.count() if inputs is not None else 0

    with ThreadPoolExecutor(AT_ONCE) as pool:
        begun = {}
        for made in as_completed([pool.submit(begin, d) for d in by_set]):
            d, rows, size = made.result()
            ready.update(rows)
            begun |= {k: pool.submit(one, wanted[k]) for k in sorted(by_set[d], key=lambda k: -work(wanted[k], {d: size}))}
        return union([begun[k].result() for k in range(len(wanted))])


def work(cell, sizes: dict[str, int]) -> float:
    """About how long a cell takes beside others, by the inputs of each dataset; only the order matters."""
    d, model, _, c, _ = cell
    # neighbours and trees go over all rows, some exchanges each
    cost = 100 if model in M.CLASSIC else c.dim if model in NETWORKS else c.dim * c.layers
    return sizes.get(d, 0) * cost


def main_comparison(spark, sf_dir, datasets=SETS, models=(*M.MODELS, "VGD_raw"), config=M.small, bp=None) -> DataFrame:
    """Every model on every dataset, with the published share flagged unless ``bp`` says otherwise."""
    return cells(spark, sf_dir, [(d, m, bp, config(d), None) for d in datasets for m in models])


def ablation(spark, sf_dir, variants: dict, datasets=SETS, config=M.small, bp=None) -> DataFrame:
    """The full detector and its variants, with the loss in F1 against it."""
    report = cells(spark, sf_dir, [(d, "VGD", bp, config(d, **change), name) for d in datasets for name, change in {"full": {}, **variants}.items()])
    return metrics.delta(report).join(report.select("dataset", "model", "p", "r", "f1_raw"), ["dataset", "model"])


def sensitivity(spark, sf_dir, field: str, values, dataset: str = "fleet", config=M.small, bp=None) -> DataFrame:
    """F1 as one setting moves."""
    return _moved(spark, sf_dir, field, [(dataset, v) for v in values], config, bp)


def _moved(spark, sf_dir, field: str, points, config, bp) -> DataFrame:
    parts = cells(spark, sf_dir, [(d, "VGD", bp, config(d, **{field: v}), f"{field}={v}") for d, v in points])
    return parts.select("dataset", F.lit(field).alias("setting"), F.split("model", "=")[1].alias("value"), "p", "r", "f1", "f1_raw")


GRIDS = {"time_pct": range(5, 96, 10), "freq_pct": range(10, 91, 10), "window": (1, 5, 10, 20), "layers": (1, 2, 3, 4, 5), "dim": (16, 32, 64, 128, 256)}
#: The stand-ins of the datasets that the published sweeps use.
SWEPT = ("probe_vectors", "fleet")


def sweep(spark, sf_dir, field: str, config=M.small, bp=None, datasets=SWEPT) -> DataFrame:
    """All points of one setting's grid on every swept dataset."""
    return _moved(spark, sf_dir, field, [(d, v) for d in datasets for v in GRIDS[field]], config, bp)


def case_study(spark, sf_dir, models=("VGD", "DCdetector"), bp=500) -> DataFrame:
    """Scores and thresholds around the injected anomalies of the synthetic pair."""
    parts = [M.flagged(spark, sf_dir, d, m, bp).withColumn("dataset", F.lit(d)) for d in SYNTHETIC for m in models]
    return union(parts).where("split = 'test'").select("dataset", "model", "series_id", "t", "score", "delta", "pred", "y")


SHIFTED = (("view_gap", "VGD", {}), ("reconstruction", "VGD", {"score": "reconstruction"}), ("TimesNet", "TimesNet", {}))


def _shift_scores(spark, sf_dir, dataset, config):
    return [(name, keep(M.scores(spark, sf_dir, dataset, model, config(dataset, **change)))) for name, model, change in SHIFTED]


def shift_study(spark, sf_dir, dataset="labelled_feed", config=M.small) -> DataFrame:
    """Distance between the score curves of validation and test, for three kinds of score."""
    parts = []
    for name, s in _shift_scores(spark, sf_dir, dataset, config):
        gap = metrics.cdf_gap(metrics.score_cdf(s))
        parts.append(keep(gap.select(F.lit(name).alias("model"), "sup_gap", "area_gap")))
    return union(parts)


def shift_curves(spark, sf_dir, dataset="labelled_feed", config=M.small) -> DataFrame:
    """The curves themselves: shares of validation and test scores up to each of the bars."""
    return union([keep(metrics.score_cdf(s).withColumn("model", F.lit(name))) for name, s in _shift_scores(spark, sf_dir, dataset, config)])


def abnormal_bias(spark, sf_dir) -> DataFrame:
    """Mean reconstruction error at injected anomalies and elsewhere."""
    s = M.scores(spark, sf_dir, "spike_carrier", "TimesNet")
    return metrics.separation(s.where("split = 'train'")).withColumn("model", F.lit("TimesNet"))


EFFICIENT = ("VGD", "no_fft", "TimesNet", "GPT4TS", "TranAD", "AnoTran", "DCdetector")


def efficiency(spark, sf_dir, dataset="fleet", models=EFFICIENT, inputs: int = 512, repeats: int = 3, config=M.small) -> DataFrame:
    """Training speed and memory in one task, model by model, with F1 on the whole dataset.

    Speed: the median over ``repeats`` passes of a fresh model over a bounded
    sample, after a first pass that does not count, and their spread. Memory:
    the peak of what one pass allocates, from a pass of its own.
    """
    ready = M.prepare(M.packed(spark, sf_dir, dataset))
    rows = train.sample_inputs(ready.inputs.where("split = 'train'"), inputs)
    x, real = train.read_inputs(rows, 100)
    c = config(dataset, epochs=1)
    makers = {"VGD": partial(VGD, config=c), "no_fft": partial(VGD, config=c.with_(engine="loop"))}
    makers = {m: makers.get(m) or partial(NETWORKS[m], dim=c.dim, batch=c.batch, rate=c.rate, epochs=1) for m in models}

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import tracemalloc

        reuse_memory()
        for batch in batches:
            for name in batch.column(0).to_pylist():
                seconds = []
                for _ in range(repeats + 1):
                    model = makers[name](x.shape[2])
                    begin = time.perf_counter()
                    model.fit(x, real)
                    seconds.append(time.perf_counter() - begin)
                model = makers[name](x.shape[2])
                tracemalloc.start()
                model.fit(x, real)
                peak = tracemalloc.get_traced_memory()[1] / 1e6
                tracemalloc.stop()
                speed = sorted(len(x) / s for s in seconds[1:])
                size = sum(p.data.nbytes for p in model.params.values()) / 1e6
                values = (speed[len(speed) // 2], speed[-1] - speed[0], size, peak)
                yield pa.RecordBatch.from_arrays([pa.array([name]), *[pa.array([float(v)]) for v in values]], ["model", "inputs_per_second", "spread", "parameters_mb", "peak_mb"])

    names = spark.createDataFrame([(m,) for m in models], "model string").coalesce(1)
    speed = keep(names.mapInArrow(run, "model string, inputs_per_second double, spread double, parameters_mb double, peak_mb double"))
    change = {"no_fft": ("VGD", {"engine": "loop"})}
    accuracy = cells(spark, sf_dir, [(dataset, change.get(m, (m,))[0], None, config(dataset, **change.get(m, (m, {}))[1]), m) for m in models], {(dataset, 100): ready})
    return speed.join(accuracy.select("model", "f1"), "model")


def hypotheses(spark, sf_dir, datasets=("spike_carrier", "season_single")) -> DataFrame:
    """Statements about which method wins, with the measured difference and a verdict."""
    models = ("VGD", "LOF", "DAGMM", "TimesNet", "GPT4TS", "TranAD", "USAD", "OmniAno", "AnoTran", "DCdetector")
    report = main_comparison(spark, sf_dir, datasets, models, bp=500)
    mean = {r["model"]: r["f1"] for r in metrics.macro_average(report).collect()}
    pairs = [
        ("learned_beats_density", "DAGMM", "LOF"), ("adversarial_beats_plain", "TranAD", "GPT4TS"), ("contrast_beats_reconstruction", "DCdetector", "TimesNet"),
        ("frequency_helps", "TimesNet", "GPT4TS"), ("view_gap_leads", "VGD", max((m for m in models if m != "VGD"), key=mean.get)),
    ]
    rows = [(h, a, b, float(mean[a] - mean[b]), "supported" if mean[a] > mean[b] else "not supported") for h, a, b in pairs]
    return spark.createDataFrame(rows, "statement string, winner string, other string, f1_difference double, verdict string")


def injected_kinds(spark: SparkSession, sf_dir: str) -> DataFrame:
    """How well the training-free dispersion score finds each kind of injected anomaly."""
    from viewgap import threshold
    from viewgap.masks import time as T
    from viewgap.series import split
    from viewgap.sources import synth

    wave = D.clean_wave(spark, sf_dir)
    parts = []
    for kind in synth.KINDS:
        rows = synth.inject(wave, kind)
        # scored once: the threshold and every measure read what was written
        s = keep(split(T.dispersion(rows, 10, "vmr_pop", "frame").select("series_id", "t", "y", F.coalesce("disp", F.lit(0.0)).alias("score"))))
        done = threshold.apply(s, threshold.fit(s, 500)).withColumn("dataset", F.lit("made")).withColumn("model", F.lit(kind))
        parts.append(metrics.report(done, ["dataset", "model"], ["series_id"]))
    return union(parts)


QUERIES = {
    "main_comparison": main_comparison,
    "ablation_model": lambda s, d: ablation(s, d, MODEL_VARIANTS),
    "ablation_mask": lambda s, d: ablation(s, d, MASK_VARIANTS),
    "ablation_other": lambda s, d: ablation(s, d, OTHER_VARIANTS, ("server_hourly",)),
    **{f"sensitivity_{f}": (lambda s, d, f=f: sweep(s, d, f)) for f in GRIDS},
    "case_study": case_study,
    "shift_study": shift_study,
    "shift_curves": shift_curves,
    "abnormal_bias": abnormal_bias,
    "efficiency": efficiency,
    "hypotheses": hypotheses,
    "injected_kinds": injected_kinds,
}
ORACLE_SQL: dict[str, str] = {}
__all__ = ["D", "GRIDS", "QUERIES", "full"]
