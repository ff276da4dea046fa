"""Cases from the reviewer's runs on larger and odd tables."""

import threading

import duckdb
import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from viewgap import metrics, train
from viewgap.baselines import classic
from viewgap.baselines.networks import NETWORKS
from viewgap.masks import time as temporal
from viewgap.nn.layers import Maker, attention, block, gru
from viewgap.nn.optim import Adam, gradients
from viewgap.nn.tensor import wrap
from viewgap.nn.vgd import VGD
from viewgap.operators import aggregates
from viewgap.plans import experiments as X
from viewgap.plans import models as M
from viewgap.plans import registry
from viewgap.sources import datasets as D


def _events(duck, path, rows: str) -> str:
    """A folder with an events table of (event_id, ts, user_id, event_type, value, props) rows."""
    duck.execute(
        f"COPY (SELECT CAST(a AS BIGINT) AS event_id, TIMESTAMP '2024-01-01' + to_minutes(CAST(a AS INT)) AS ts, CAST(b AS BIGINT) AS user_id, "
        f"c AS event_type, CAST(d AS DOUBLE) AS value, '{{}}' AS props FROM (VALUES {rows}) v(a, b, c, d)) TO '{path}/events.parquet' (FORMAT parquet)"
    )
    return str(path)


@pytest.fixture
def duck():
    return duckdb.connect()


def test_the_first_of_equal_peaks_is_taken(spark, duck, tmp_path):
    folder = _events(duck, tmp_path, "(1, 1, 'a', 2), (2, 1, 'a', 5), (3, 1, 'a', 5), (4, 1, 'a', NULL), (5, 2, 'a', NULL), (6, 3, 'a', 0), (7, 3, 'a', 0)")
    duck.execute(f"CREATE VIEW events AS SELECT * FROM '{folder}/events.parquet'")
    got = {(r.user_id, r.peak_id, r.peak) for r in aggregates.q_agg_argmax(spark, folder).collect()}
    want = set(duck.execute(aggregates.op.sql["q_agg_argmax"]).fetchall())
    assert got == want == {(1, 2, 5.0), (2, None, None), (3, 6, 0.0)}


def test_cells_of_a_dataset_share_its_inputs(spark, sf, monkeypatch):
    made, scored = [], []
    packed, score = M.packed, train.score
    monkeypatch.setattr(M, "packed", lambda spark, sf_dir, d, length=100: made.append(d) or packed(spark, sf_dir, d, length))
    monkeypatch.setattr(train, "score", lambda rows, *rest: scored.append({r.split for r in rows.select("split").distinct().collect()}) or score(rows, *rest))
    got = X.ablation(spark, sf, {"no_fft": {"engine": "loop"}}, ("server_hourly",))
    assert made == ["server_hourly"] and scored == [set(M.HELD)] * 2
    alone = M.figures(spark, sf, "server_hourly", "VGD").first()
    full = got.where("model = 'full'").first()
    assert (full.f1, full.p, full.r) == (alone.f1, alone.p, alone.r)


def test_steps_of_a_skipping_layer_are_made_together():
    rng = np.random.default_rng(3)
    make = Maker(1, np.float64)
    make.gru("g", 2, 3)
    x = rng.standard_normal((2, 7, 2))
    out = gru(wrap(x), make.params, "g", skip=3)
    p = {k: v.data for k, v in make.params.items()}
    h = np.zeros((2, 7, 3))
    gate = lambda v: 1 / (1 + np.exp(-v))
    for t in range(7):
        before = h[:, t - 3] if t >= 3 else np.zeros((2, 3))
        a, b = x[:, t] @ p["g.x.w"] + p["g.x.b"], before @ p["g.h.w"] + p["g.h.b"]
        r, z = gate(a[:, :3] + b[:, :3]), gate(a[:, 3:6] + b[:, 3:6])
        n = np.tanh(a[:, 6:] + r * b[:, 6:])
        h[:, t] = (1 - z) * n + z * before
    assert np.allclose(out.data, h)
    weight = rng.standard_normal(h.shape)
    (out * weight).sum().backward()
    total = lambda: float((gru(wrap(x), make.params, "g", skip=3).data * weight).sum())
    for name in ("g.h.w", "g.h.b", "g.x.w"):
        data, grad = make.params[name].data, make.params[name].grad
        place = tuple(0 for _ in data.shape)
        data[place] += 1e-6
        high = total()
        data[place] -= 2e-6
        low = total()
        data[place] += 1e-6
        assert (high - low) / 2e-6 == pytest.approx(grad[place], rel=1e-4)
    # one record, however long the input
    assert len(out.inputs) == 3


def test_the_trace_scores_in_tasks_what_the_driver_would(spark, sf, monkeypatch):
    monkeypatch.setattr(M, "TRACE_STEPS", 2)
    c = M.small("spike_carrier")
    rows = M.packed(spark, sf, "spike_carrier").where("split = 'train'")
    x, real = train.read_inputs(rows, c.length)
    y = np.zeros(real.shape, dtype=bool)
    for k, r in enumerate(rows.select("y").orderBy("series_id", "win").collect()):
        y[k, : len(r["y"])] = [bool(v) for v in r["y"]]
    model, want = VGD(x.shape[2], c), []

    def after(step, loss):
        gap = model.score(x, real)
        want.append((step, loss, gap[real & ~y].mean(), gap[real & y].mean()))

    model.fit(x, real, c.seed, after)
    monkeypatch.setattr(VGD, "score", lambda *a: pytest.fail("scored on the driver"))
    got = [tuple(r) for r in M.training_trace(spark, sf).orderBy("step").collect()]
    assert len(got) == len(want) and np.allclose(got, want, rtol=1e-5)


READING = (
    "attention_fixed",
    "block_fixed",
    "position_code",
    "position_code_sql",
    "freq_mask_high",
    "freq_mask_random",
    "operation_counts",
    "pack_tail_overlap",
    "published_f1_audit",
    "q_cross_bins",
    "q_empty_input",
)


@pytest.mark.parametrize("name", READING)
def test_the_query_reads_a_given_table(spark, sf, name):
    assert registry.queries()[name](spark, sf).inputFiles()


def test_every_event_carries_the_injected_kinds(spark, sf):
    got = {r.model: r.tp + r.fn for r in X.injected_kinds(spark, sf).collect()}
    n = spark.read.parquet(f"{sf}/events.parquet").count()
    single = sum((t * 1103515245 + 12345 + 7) % 2147483648 // 65536 % 100 < 5 for t in range(n // 2, n))
    part = sum(t // 25 * 37 % 100 < 5 for t in range(n // 2, n))
    assert got == {"global": single, "contextual": single, "seasonal": part, "trend": part, "shape": part}


def test_efficiency_prepares_its_dataset_once(spark, sf, monkeypatch):
    made, packed = [], M.packed
    monkeypatch.setattr(M, "packed", lambda spark, sf_dir, d, length=100: made.append(d) or packed(spark, sf_dir, d, length))
    got = X.efficiency(spark, sf, "server_hourly", ("VGD", "DCdetector"), inputs=8, repeats=1).collect()
    assert made == ["server_hourly"] and {r.model for r in got} == {"VGD", "DCdetector"}
    alone = M.figures(spark, sf, "server_hourly", "DCdetector", config=M.small("server_hourly")).first()
    assert [r.f1 for r in got if r.model == "DCdetector"] == [alone.f1]


def test_windows_are_summed_over_quick_lengths(monkeypatch):
    lengths, real = [], np.fft.rfft
    monkeypatch.setattr(np.fft, "rfft", lambda a, n=None, axis=-1: lengths.append(n or a.shape[axis]) or real(a, n, axis))
    x = np.random.default_rng(1).exponential(2, (3, 100, 2))
    got = temporal.window_sums(x, 10, "fft")
    # 109 is a prime
    assert set(lengths) == {112}
    assert all(np.allclose(a, b) for a, b in zip(got, temporal.window_sums(x, 10, "loop"), strict=True))


@pytest.mark.parametrize("factor", [1.0, 40.0])
def test_attention_is_one_record_with_and_without_a_shift(factor):
    rng = np.random.default_rng(5)
    make = Maker(2, np.float64)
    make.block("b", 4)
    p = make.params
    x = rng.standard_normal((2, 6, 4)) * factor
    keep = np.arange(6)[None, :] < np.array([[6], [3]])
    weight = rng.standard_normal(x.shape)
    weights, grads = [], []
    for out in (attention(wrap(x), p, "b", keep), attention(wrap(x), p, "b", keep, out_weights=weights)):
        if not grads:
            assert len(out.inputs) == 7
        (out * weight).sum().backward()
        grads.append((out.data, *(g for k, g in gradients(p).items() if k[2] in "qkv")))
    assert all(np.allclose(a, b, atol=1e-9) for a, b in zip(*grads, strict=True))


def test_the_second_decoder_learns_without_records_of_the_rest(monkeypatch):
    x = np.random.default_rng(2).standard_normal((4, 20, 2))
    keep = np.ones((4, 20), bool)
    model, moved = NETWORKS["TranAD"](2, dim=4, batch=4, epochs=1), []
    step = Adam.step

    def seen(self, names=None):
        moved.append({k.split(".")[0] for k, p in self.params.items() if p.grad is not None})
        step(self, names)

    monkeypatch.setattr(Adam, "step", seen)
    model.fit(x, keep)
    assert moved == [{"in", "enc", "d1"}, {"d2"}] and all(p.track for k, p in model.params.items() if not k.startswith("scale"))


def test_cells_with_the_most_work_begin_first(spark, sf, monkeypatch):
    begun, figures = [], M.figures
    monkeypatch.setattr(X, "AT_ONCE", 1)
    monkeypatch.setattr(M, "figures", lambda spark, sf_dir, d, m, bp, c, name, rows: begun.append(c.dim) or figures(spark, sf_dir, d, m, bp, c, name, rows))
    got = X.sensitivity(spark, sf, "dim", (4, 8, 16), "server_hourly")
    assert begun == [16, 8, 4] and [r.value for r in got.collect()] == ["4", "8", "16"]


def test_scores_do_not_depend_on_what_is_scored_beside():
    rng = np.random.default_rng(7)
    x = rng.exponential(2, (6, 100, 3)) + 1
    # one input whose attention needs the shift
    x[4] *= 1e4
    keep = np.ones((6, 100), bool)
    model = VGD(3, M.small("fleet", prep="none"))
    assert np.array_equal(model.score(x, keep), np.concatenate([model.score(x[k : k + 1], keep[k : k + 1]) for k in range(6)]))


def test_attention_takes_maps_without_biases():
    rng = np.random.default_rng(4)
    make = Maker(3, np.float64)
    make.block("b", 4)
    p = make.params
    bare = {k: v for k, v in p.items() if k not in ("b.q.b", "b.k.b", "b.v.b")}
    x, keep = rng.standard_normal((2, 6, 4)), np.arange(6)[None, :] < np.array([[6], [3]])
    for take in (attention, block):
        one, two = take(wrap(x), p, "b", keep), take(wrap(x), bare, "b", keep)
        assert np.allclose(one.data, two.data)
        for out in (one, two):
            (out * x).sum().backward()
    assert np.isfinite(bare["b.q.w"].grad).all()


@pytest.mark.parametrize("name", ["attention_fixed", "block_fixed"])
def test_fixed_weights_need_no_biases(spark, sf, name):
    n = spark.read.parquet(f"{sf}/embeddings.parquet").count()
    got = registry.queries()[name](spark, sf)
    assert got.count() == 4 * n and got.where("v IS NULL OR isnan(v)").isEmpty()


def test_the_trace_takes_all_training_inputs(spark, sf, monkeypatch):
    fit, seen, made = VGD.fit, [], M.small
    monkeypatch.setattr(M, "small", lambda d, **change: made(d, epochs=1, batch=2, sample_cap=2, **change))
    monkeypatch.setattr(VGD, "fit", lambda self, x, *rest: seen.append(len(x)) or fit(self, x, *rest))
    steps = M.training_trace(spark, sf).count()
    n = M.packed(spark, sf, "spike_carrier").where("split = 'train'").count()
    assert n > 2 and seen == [n] and steps == -(-n // 2)


def test_figures_need_no_window_over_a_whole_series(spark, monkeypatch):
    rows = spark.createDataFrame([("s", t, "test", int(t // 7 % 3 == 0), int(t % 5 == 0), 1) for t in range(100)], "series_id string, t long, split string, y int, pred int, g int")
    want = metrics.prf(metrics.point_adjust(rows, ["series_id"]), ["g"]).first()
    monkeypatch.setattr(metrics, "point_adjust", lambda *a: pytest.fail("a series in one task"))
    got = metrics.report(rows, ["g"], ["series_id"]).first()
    assert (got.tp, got.fp, got.fn) == (want.tp, want.fp, want.fn)


@pytest.mark.parametrize("size", [1, 3, 50])
def test_neighbours_are_found_across_batches(size):
    rng = np.random.default_rng(6)
    x, known, k, reach = np.sort(rng.standard_normal(50).round(1)), rng.random(50) < 0.6, 3, 4
    rows = pa.record_batch({"n": np.arange(50), "x": [[v] for v in x], "asks": np.arange(50) % 5 != 0, "known": known})
    parts = [b for b in classic._near_in_order(k, reach)(rows.slice(at, size) for at in range(0, 50, size))]
    merged = pa.Table.from_batches(parts).combine_chunks()
    merged = pa.table({"n": merged["n"], "lists": [[v, v] for v in merged["near"].to_pylist()]}).to_batches()
    got = {r["n"]: list(zip(r["d"], r["who"], strict=True)) for b in classic._merged(k)(iter(merged)) for r in b.to_pylist()}
    near = lambda i: sorted((round(abs(x[i] - x[j]), 9), j) for j in range(max(0, i - reach), min(50, i + reach + 1)) if j != i and known[j])[:k]
    assert {i: near(i) for i in range(50) if i % 5} == {i: [(pytest.approx(d), j) for d, j in c] for i, c in got.items()}


def test_factors_are_made_for_the_wanted_splits_without_a_row_a_pair(spark, sf, monkeypatch):
    asked, lof = [], classic.lof
    monkeypatch.setattr(classic, "lof", lambda rows, **rest: asked.append({r.split for r in rows.select("split").distinct().collect()}) or lof(rows, **rest))
    got = M.scores(spark, sf, "spike_carrier", "LOF", splits=M.HELD)
    alone = M.scores(spark, sf, "spike_carrier", "LOF").where(F.col("split").isin(*M.HELD))
    assert asked == [set(M.HELD), {"train", *M.HELD}]
    assert got.count() == alone.count() and np.allclose(*([r.score for r in a.orderBy("t").collect()] for a in (got, alone)))
    # both signs of a single feature's axis, each walked once
    assert len(classic._directions(1, 4, 7)) == 2 and len(classic._directions(3, 4, 7)) == 4


def test_all_models_of_a_dataset_share_its_observations(spark, sf, monkeypatch):
    loaded, load = [], D.load
    monkeypatch.setattr(D, "load", lambda spark, sf_dir, d: loaded.append(d) or load(spark, sf_dir, d))
    got = X.main_comparison(spark, sf, ("server_hourly",), ("DCdetector", "LOF", "IForest"))
    assert loaded == ["server_hourly"] and [r.model for r in got.collect()] == ["DCdetector", "LOF", "IForest"]
    alone = M.figures(spark, sf, "server_hourly", "LOF").first()
    assert got.where("model = 'LOF'").first() == alone


def test_cells_do_not_wait_for_another_dataset(spark, sf, monkeypatch):
    ended, packed, figures = threading.Event(), M.packed, M.figures
    monkeypatch.setattr(M, "packed", lambda spark, sf_dir, d, length=100: (d != "fleet" or ended.wait(60) or pytest.fail("held up")) and packed(spark, sf_dir, d, length))

    def seen(spark, sf_dir, d, *rest):
        out = figures(spark, sf_dir, d, *rest)
        ended.set()
        return out

    monkeypatch.setattr(M, "figures", seen)
    got = X.main_comparison(spark, sf, ("fleet", "server_hourly"), ("DCdetector",))
    assert [r.dataset for r in got.collect()] == ["fleet", "server_hourly"]
