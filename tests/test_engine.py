from functools import partial

import numpy as np
import pytest
from pyspark.sql import functions as F

from viewgap import cost, detect, metrics, store, threshold, train
from viewgap.baselines.classic import IsolationForest, kmeans_distance, lof, lof_exact, mixture_energy, neighbours, projection_density
from viewgap.functions import sql as registered
from viewgap.nn.vgd import VGD
from viewgap.operators import relational
from viewgap.plans.measures import PUBLISHED
from viewgap.presets import VGDConfig
from viewgap.series import SeriesSpec, build, dense_over_all, pack, split
from viewgap.sources import synth
from viewgap.sources.tables import read

TINY = dict(length=20, dim=6, layers=1, window=3, dtype="float64", batch=4, rate=1e-3)


def wave(spark, n=400, series=("a",)):
    rows = [(s, t, [5 + float(np.sin(t / 4)) + 0.01 * t], int(t % 37 == 0)) for s in series for t in range(n)]
    return spark.createDataFrame(rows, "series_id string, t long, x array<double>, y int")


def test_pack_forms(spark):
    rows = wave(spark, 47)
    sizes = lambda **k: sorted((r.t0, r.n) for r in pack(rows, 20, **k).collect())
    assert sizes() == [(0, 20), (20, 20), (40, 7)] and sizes(tail="drop") == [(0, 20), (20, 20)]
    assert sizes(tail="overlap") == [(0, 20), (20, 20), (27, 20)]
    assert sizes(stride=10) == [(0, 20), (10, 20), (20, 20), (30, 17), (40, 7)]
    got = pack(rows.repartition(5), 20).where("win = 1").first()
    assert [round(v[0], 6) for v in got.x] == [round(5 + float(np.sin(t / 4)) + 0.01 * t, 6) for t in range(20, 40)]
    assert pack(rows.limit(0)).count() == 0 and pack(wave(spark, 1), 20).first().n == 1


@pytest.mark.parametrize(("fill", "wanted"), [("zero", [1, 0, 3]), ("ffill", [1, 1, 3]), ("mean", [1, 2, 3]), ("drop", [1, 3])])
def test_build_fills_gaps(spark, fill, wanted):
    rows = spark.createDataFrame([("a", "2024-01-01 00:10:00", 1.0), ("a", "2024-01-01 02:00:00", 3.0)], "k string, at string, v double").withColumn("at", F.col("at").cast("timestamp"))
    spec = SeriesSpec((("m", "max(v)"),), ("k",), time="at", start="2024-01-01", bucket_seconds=3600, fill=fill)
    assert [r.x[0] for r in build(rows, spec).orderBy("t").collect()] == wanted


def test_build_in_order(spark):
    rows = spark.createDataFrame([("b", 5, 2.0), ("b", 3, None), ("c", 1, 7.0)], "k string, o int, v double")
    got = build(rows, SeriesSpec((("v", "v * 2"),), ("k",), order=("o",), label="o > 4")).orderBy("series_id", "t").collect()
    assert [(r.series_id, r.t, r.x[0], r.y) for r in got] == [("b", 0, 0.0, 0), ("b", 1, 4.0, 1), ("c", 0, 14.0, 0)]
    with pytest.raises(ValueError):
        build(rows, SeriesSpec((("v", "v"),), order=("o",), fill="guess"))


def test_split_shape(spark):
    counts = {r.split: r.n for r in split(wave(spark, 100)).groupBy("split").agg(F.count("*").alias("n")).collect()}
    assert counts == {"train": 40, "validation": 10, "test": 50}


def test_dense_ranks_without_one_task(spark):
    rows = spark.range(0, 1000, 7).withColumnRenamed("id", "k").repartition(6)
    got = {r.k: r.t for r in dense_over_all(rows, "k", 9).collect()}
    assert got == {k: n for n, k in enumerate(range(0, 1000, 7))}


def test_training_modes_agree(spark):
    packed = pack(split(wave(spark, 200)), 20)
    make = partial(VGD, config=VGDConfig(**TINY))
    one, trace = train.fit_local(packed, make, 20)
    two, _ = train.fit_average(packed, make, 20, partitions=1)
    assert np.allclose(one.flat(), two.flat())
    three, sums = train.fit_sync(packed, make, 20, partitions=3)
    assert np.allclose(one.flat(), three.flat(), atol=1e-7) and np.allclose(trace, sums, atol=1e-7)
    four, losses = train.fit_average(packed, make, 20, partitions=4)
    assert np.isfinite(four.flat()).all() and len(losses) == 1


def test_training_takes_all_inputs_without_one_reducer(spark):
    packed = pack(split(wave(spark, 2000)), 20)
    make = partial(VGD, config=VGDConfig(**TINY))
    dealt, parts = train.dealt_inputs(packed, 20, 7)
    assert parts == 7 and dealt.count() == packed.count() and dealt.rdd.getNumPartitions() == 7
    plan = train.sample_inputs(packed, 10)._jdf.queryExecution().executedPlan().toString()
    assert "SinglePartition" not in plan and "TakeOrdered" not in plan
    assert 0 < train.sample_inputs(packed, 50).count() < packed.count() and train.sample_inputs(packed, 50).count() == train.sample_inputs(packed, 50).count()
    assert train.sample_inputs(packed, None) is packed and train.sample_inputs(packed, 10**6).count() == packed.count()
    # more parts than one node of the tree takes: the losses still come back
    model, losses = train.fit_average(packed, make, 20, partitions=40, epochs=2)
    assert len(losses) == 2 and np.isfinite(losses).all() and np.isfinite(model.flat()).all()
    assert train.fit_average(packed.limit(0), make, 20, partitions=2)[1] == []


def test_ids_with_bars_stay_apart(spark):
    rows = spark.createDataFrame([("a|b", t, [float(t)], 0, "train" if t < 5 else "test") for t in range(8)], "series_id string, t long, x array<double>, y int, split string")
    assert {(r.series_id, r.split) for r in detect.pack_by_split(rows, 4).collect()} == {("a|b", "train"), ("a|b", "test")}
    table = spark.createDataFrame([("a|b", "c", 1.0), ("a", "b|c", 2.0), ("a", None, 3.0)], "k1 string, k2 string, v double")
    built = build(table, SeriesSpec(features=(("v", "v"),), keys=("k1", "k2"), order=("v",)))
    assert built.select("series_id").distinct().count() == 3


def test_a_stored_detector_scores_the_stream_like_the_batch(spark):
    from viewgap.plans import streams
    from viewgap.streaming import jobs

    sf = "/root/testdata/sf0.001"
    model, delta, packed = streams.stored_detector(spark, sf)
    rows = jobs.with_rocks(spark, lambda: jobs.replay(spark, jobs.scored(jobs.stream(spark, sf), model, delta))).where("full").collect()
    batch = {(r.series_id, round(r.score, 6)) for r in train.score(packed.where("n = 20"), model, 20).collect()}
    assert rows and {(str(r.user_id), round(r.score, 6)) for r in rows} == batch
    assert all(r.pred == (r.score >= delta) for r in rows) and len({r.event_id for r in rows}) == len(rows)


def test_tree_mean(spark):
    rows = [(k, np.full(3, float(k)).astype("<f8").tobytes(), 1.0 + k % 3) for k in range(100)]
    frame = spark.createDataFrame(rows, "part long, vector binary, weight double")
    w = np.array([1.0 + k % 3 for k in range(100)])
    assert np.allclose(train._tree_mean(frame, 100), (np.arange(100) * w).sum() / w.sum())


def test_scores_and_detection(spark):
    series = split(wave(spark, 300, ("a", "b")))
    c = VGDConfig(**TINY, flagged_bp=1000)
    got = detect.detect(series, c, "local")
    rows = got.collect()
    assert len(rows) == 600 and {r.pred for r in rows} <= {0, 1} and all(r.score >= 0 for r in rows)
    assert all(r.pred == int(r.score >= r.delta) for r in rows)
    held = [r for r in rows if r.split == "validation"]
    assert abs(np.mean([r.pred for r in held]) - 0.1) <= 1 / len(held) + 0.02
    with pytest.raises(ValueError):
        detect.fit(pack(series), c, "nowhere")


def test_model_store(spark, tmp_path):
    model = VGD(2, VGDConfig(**TINY))
    store.save(spark, model, str(tmp_path / "m"))
    assert np.allclose(store.load(spark, str(tmp_path / "m")).flat(), model.flat())


def adjusted(spark, y, pred, long=None):
    rows = spark.createDataFrame([("s", t, a, b) for t, (a, b) in enumerate(zip(y, pred))], "series_id string, t long, y int, pred int")
    got = metrics.point_adjust_long(rows, ["series_id"], long) if long else metrics.point_adjust(rows, ["series_id"])
    return got


@pytest.mark.parametrize("long", [None, 1, 2, 3, 100])
def test_point_adjustment(spark, long):
    y, pred = [0, 1, 1, 1, 0, 0, 1, 1, 0], [1, 0, 1, 0, 0, 0, 0, 0, 0]
    got = adjusted(spark, y, pred, long)
    assert [r.pred for r in got.orderBy("t").collect()] == [1, 1, 1, 1, 0, 0, 0, 0, 0]
    r = metrics.prf(got, ["series_id"]).first()
    assert (r.tp, r.fp, r.fn) == (3, 1, 2) and r.f1 == pytest.approx(66.6667, abs=1e-3)


@pytest.mark.parametrize(("y", "pred", "f1"), [([0, 0], [0, 0], 0), ([1, 1], [0, 1], 100), ([1, 1], [0, 0], 0), ([0, 1], [1, 1], 66.6667)])
def test_prf_edges(spark, y, pred, f1):
    assert metrics.prf(adjusted(spark, y, pred), ["series_id"]).first().f1 == pytest.approx(f1, abs=1e-3)


def test_published_rows_are_recomputed():
    odd = {("SMD", "LOF"), ("SMD", "USAD"), ("PSM", "TranAD"), ("SMD", "no_freq_mask"), ("SMD", "high_freq_mask"), ("SWaT", "random_freq_mask")}
    for d, m, p, r, f1 in PUBLISHED:
        assert (abs(2 * p * r / (p + r) - f1) <= 0.011) == ((d, m) not in odd)


def test_thresholds(spark):
    rows = spark.createDataFrame([("validation", float(k)) for k in range(1, 11)] + [("test", 9.1), ("test", 9.0)], "split string, score double")
    delta = threshold.fit(rows, 1000)
    assert delta.first().delta == pytest.approx(9.1)
    got = {r.score: r.pred for r in threshold.apply(rows, delta).where("split = 'test'").collect()}
    assert got == {9.1: 1, 9.0: 0}
    assert threshold.fit(rows, 1000, "approx").first().delta == 9.0 and threshold.fit(rows, 1000, "kll").first().delta in (9.0, 10.0)
    with pytest.raises(ValueError):
        threshold.fit(rows, 1000, "guess")


def test_lof_matches_plain_python(spark):
    rng = np.random.default_rng(0)
    x = rng.standard_normal((30, 2))
    rows = spark.createDataFrame([("s", t, [float(v) for v in x[t]], 0) for t in range(30)], "series_id string, t long, x array<double>, y int")
    got = {r.t: r.score for r in lof_exact(rows, 4, 100).collect()}
    d = np.round(np.linalg.norm(x[:, None] - x[None], axis=2), 9)
    near = [sorted((d[i, j], j) for j in range(30) if j != i)[:4] for i in range(30)]
    far = [n[-1][0] for n in near]
    lrd = [4 / sum(max(dd, far[j]) for dd, j in near[i]) for i in range(30)]
    assert all(got[i] == pytest.approx(np.mean([lrd[j] for _, j in near[i]]) / lrd[i]) for i in range(30))


def test_lof_over_whole_series_finds_true_neighbours(spark):
    rng = np.random.default_rng(3)
    x = np.concatenate([rng.standard_normal((500, 6)), 4 + 0.3 * rng.standard_normal((300, 6)), [[2.0] * 6, [9.0] * 6], np.full((60, 6), 30.0)])
    rows = spark.createDataFrame([("s", t, [float(v) for v in x[t]], 0) for t in range(len(x))], "series_id string, t long, x array<double>, y int")
    named = rows.withColumn("id", F.struct("series_id", "t"))
    near = {r.id.t: {c.id.t for c in r.near} for r in neighbours(named, named, 10).collect()}
    d = np.round(np.linalg.norm(x[:, None] - x[None], axis=2), 9)
    np.fill_diagonal(d, np.inf)
    # a neighbour as near as the tenth counts, as ties are many
    far = np.sort(d, axis=1)[:, 9]
    assert all(len(near[i]) == 10 for i in range(len(x)))
    assert np.mean([np.mean([d[i, j] <= far[i] for j in near[i]]) for i in range(len(x))]) >= 0.9
    score = {r.t: r.score for r in lof(rows, 10).collect()}
    assert len(score) == len(x) and sorted(score, key=score.get)[-1] == 801 and score[800] > 1.5
    # against training rows only
    train_rows = rows.where("t < 800")
    assert {r.t for r in lof(rows.where("t < 802"), 10, train_rows).orderBy(F.desc("score")).limit(1).collect()} == {801}


def test_mixture_is_a_density(spark):
    rng = np.random.default_rng(1)
    x = np.concatenate([rng.standard_normal((200, 2)), 8 + rng.standard_normal((200, 2)), [[40.0, -40.0]]])
    rows = spark.createDataFrame([("s", t, [float(v) for v in x[t]], 0) for t in range(len(x))], "series_id string, t long, x array<double>, y int")
    got = {r.t: r.score for r in mixture_energy(rows, 2, train=rows.where("t < 400")).collect()}
    assert max(got, key=got.get) == 400 and got[400] > max(v for t, v in got.items() if t != 400) + 1


def test_forest_and_clusters_see_an_outlier(spark):
    rng = np.random.default_rng(0)
    x = np.concatenate([rng.standard_normal((300, 2)), [[9.0, 9.0]]])
    s = IsolationForest(40, 64, 1).build(x[:300]).score(x)
    assert s.argmax() == 300 and IsolationForest.average(2) == 1.0 and (s > 0).all() and (s < 1).all()
    rows = spark.createDataFrame([("s", t, [float(v) for v in x[t]], 0) for t in range(301)], "series_id string, t long, x array<double>, y int")
    assert kmeans_distance(rows, 3).orderBy(F.desc("score")).first().t == 300
    assert projection_density(rows, 1.0).orderBy(F.desc("score")).first().t == 300


def test_injected_kinds(spark):
    base = synth.carrier(spark, 2000)
    for kind in synth.KINDS:
        got = synth.inject(base, kind)
        assert 0.01 < got.agg(F.avg("y")).first()[0] < 0.1
        moved = got.join(base, "t").where("abs(x[0] - v) > 1e-9 and y = 0").count()
        assert moved == 0
    with pytest.raises(ValueError):
        synth.inject(base, "other")


def test_sql_functions(spark):
    registered.register(spark)
    got = spark.sql("SELECT vg_dispersion(array(1D,2D,4D,8D), 4) d, vg_spectrum_mask(array(1D,2D,3D), 0) s, vg_gap(array(1D,0D,0D,0D), array(0D,1D,0D,0D)) g").first()
    assert np.allclose(got.d, [0, 0.166667, 0.666667, 1.916667], atol=1e-6) and np.allclose(got.s, [1, 2, 3]) and got.g == pytest.approx(0.600978364)
    assert [tuple(r) for r in spark.sql("SELECT * FROM vg_windows(10, 5, 4)").collect()] == [(0, 4), (4, 8), (8, 9)]


def test_costs(spark):
    ops = {r.stage: r.ops for r in cost.model(spark, 1000, 2, 100, 10, 16, 3).collect()}
    assert ops["dispersion_loops"] == 20_000 and ops["dispersion_fft"] < ops["dispersion_loops"] < ops["spectrum_direct"]


def test_plans_hold_at_scale(spark):
    from viewgap.masks import time as T
    from viewgap.sources import datasets as D

    sf = "/root/testdata/sf0.001"
    text = lambda df: df._jdf.queryExecution().executedPlan().toString()
    scored = text(T.select(T.dispersion(D.spike_raw(spark, sf), 10), 25))
    assert scored.count("Exchange hashpartitioning") == 1 and "SinglePartition" not in scored
    from viewgap.operators.relational import q_filter_range

    assert "GreaterThanOrEqual(ts" in text(q_filter_range(spark, sf))


@pytest.mark.parametrize("kind", ["csv", "json", "orc"])
def test_roundtrips_write_and_check_every_event(spark, monkeypatch, tmp_path, kind):
    path = f"file://{tmp_path}/out"
    monkeypatch.setattr(relational, "_home", lambda *_: path)
    getattr(relational, f"q_scan_{kind}_roundtrip")(spark, "/root/testdata/sf0.001").collect()
    events = read(spark, "/root/testdata/sf0.001", "events").select("event_id", "event_type", "value", "props")
    back = spark.read.format(kind).option("header", "true").schema("event_id long, event_type string, value double, props string").load(path)
    assert sorted(map(str, back.collect())) == sorted(map(str, events.collect()))
