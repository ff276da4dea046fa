import numpy as np
import pytest

from viewgap.baselines.networks import NETWORKS
from viewgap.nn import layers as L
from viewgap.nn.optim import Adam, gradients
from viewgap.nn.tensor import Tensor, concat, stack, unfold
from viewgap.nn.vgd import VGD, time_positions
from viewgap.presets import MASK_VARIANTS, MODEL_VARIANTS, OTHER_VARIANTS, VGDConfig, preset

TINY = dict(length=12, dim=6, layers=1, window=3, time_pct=30, freq_pct=30, dtype="float64", batch=4)


def numeric(f, a, at, eps=1e-6):
    before, ends = a[at], []
    for sign in (1, -1):
        a[at] = before + sign * eps
        ends.append(f())
    a[at] = before
    return (ends[0] - ends[1]) / (2 * eps)


OPS = {
    "arith": lambda x: ((x * 2 + 1) / (x.square() + 1) - x).sum(),
    "matmul": lambda x: (x @ x.swap()).square().sum(),
    "softmax": lambda x: (x.softmax() * np.arange(4.0)).sum(),
    "log_softmax": lambda x: (x.log_softmax() * np.arange(4.0)).sum(),
    "norm": lambda x: (x.norm() * np.arange(4.0)).square().sum(),
    "acts": lambda x: (x.tanh() + x.sigmoid() + x.gelu() + x.exp() + (x.square() + 1).log()).sum(),
    "power": lambda x: (x.square() + 1).power(0.5).sum(),
    "index": lambda x: (x[np.array([0, 0, 1])] * 3).square().sum() + x[:, 1].sum(),
    "join": lambda x: concat([x, x * 2], axis=0).square().sum() + stack([x, x], 1).square().mean(),
    "unfold": lambda x: unfold(x.reshape(1, 3, 4), 3, 2).square().sum(),
    "where": lambda x: x.where(np.eye(3, 4, dtype=bool), x * 5).square().sum(),
}


@pytest.mark.parametrize("name", OPS)
def test_gradients_of_operations(name):
    x = Tensor(np.random.default_rng(0).standard_normal((3, 4)), track=True)
    OPS[name](x).backward()
    for at in np.ndindex(3, 4):
        assert x.grad[at] == pytest.approx(numeric(lambda: float(OPS[name](x).data), x.data, at), abs=1e-5)


def test_gru_and_attention_gradients():
    make = L.Maker(1, np.float64)
    make.gru("g", 3, 4)
    make.block("b", 4)
    x = Tensor(np.random.default_rng(2).standard_normal((2, 5, 3)))
    keep = np.array([[1, 1, 1, 1, 1], [1, 1, 1, 0, 0]], bool)
    run = lambda: L.block(L.gru(x, make.params, "g", skip=2), make.params, "b", keep, heads=2).square().sum()
    run().backward()
    grads = gradients(make.params)
    rng = np.random.default_rng(0)
    for name, p in make.params.items():
        at = tuple(rng.integers(0, n) for n in p.shape)
        assert grads[name][at] == pytest.approx(numeric(lambda: float(run().data), p.data, at), abs=1e-4), name


def data(b=3, n=2, s=12, seed=0):
    x = np.random.default_rng(seed).exponential(2, (b, s, n)) + 1
    keep = np.ones((b, s), bool)
    keep[-1, 8:] = False
    return np.where(keep[..., None], x, 0), keep


def test_whole_loss_gradient():
    x, keep = data()
    model = VGD(2, VGDConfig(**TINY, adv="off_both"))
    model.loss(x, keep)
    grads = gradients(model.params)
    rng = np.random.default_rng(0)

    def value():
        out = model.loss(x, keep)
        gradients(model.params)
        return out

    for name, p in model.params.items():
        if p.track:
            at = tuple(rng.integers(0, n) for n in p.shape)
            assert grads[name][at] == pytest.approx(numeric(value, p.data, at, 1e-5), abs=1e-5), name


@pytest.mark.parametrize(("adv", "phase", "moves"), [("on", "pull", "spectrum"), ("on", "push", "time"), ("reversed", "pull", "time"), ("off", None, "spectrum")])
def test_stopped_gradients(adv, phase, moves):
    x, keep = data()
    model = VGD(2, VGDConfig(**TINY, adv=adv))
    model.loss(x, keep, 0, phase)
    moved = {k for k, g in gradients(model.params).items() if np.abs(g).max() > 0}
    assert moved and all(k.startswith(moves) for k in moved)


@pytest.mark.parametrize("change", [*MODEL_VARIANTS.values(), *MASK_VARIANTS.values(), *OTHER_VARIANTS.values(), {"heads": 2, "mlp_ratio": 2}, {"temperature": 2.0}])
def test_every_variant_trains_and_scores(change):
    x, keep = data(6)
    model = VGD(2, VGDConfig(**{**TINY, **change}))
    trace = model.fit(x, keep)
    score = model.score(x, keep)
    assert np.isfinite(trace).all() and score.shape == keep.shape and (score >= 0).all() and (score[~keep] == 0).all()
    again = VGD(2, VGDConfig(**{**TINY, **change}))
    again.fit(x, keep)
    assert np.allclose(score, again.score(x, keep))


def test_padding_has_no_influence():
    x, keep = data()
    model = VGD(2, VGDConfig(**TINY))
    one = model.score(x, keep)
    other = x.copy()
    assert np.allclose(model.score(other[-1:], keep[-1:]), one[-1:], atol=1e-8)


def test_kept_positions_keep_their_place():
    x, keep = data(2)
    c = VGDConfig(**{**TINY, "time_encoder": False, "time_decoder": False})
    model = VGD(2, c)
    p = model.time_view(x, keep).data
    masked = time_positions(x, keep, c)
    code = L.position_code(np.arange(12), 6, np.float64)
    plain = x @ model.params["time.in.w"].data + model.params["time.in.b"].data + code
    wanted = np.where(masked[..., None], model.params["time.mask"].data + code, plain)
    assert np.allclose(p[keep], wanted[keep])


def test_gap_is_a_divergence():
    a, b = Tensor(np.array([[1.0, 0, 0, 0]])), Tensor(np.array([[0.0, 1, 0, 0]]))
    assert float(L.symmetric_kl(a, b).data[0]) == pytest.approx(0.600978364) and float(L.symmetric_kl(a, a).data[0]) == 0
    assert np.allclose(L.position_code(np.array([1]), 4), [[0.841471, 0.540302, 0.01, 0.99995]], atol=1e-6)
    weights = []
    make = L.Maker(0)
    make.block("b", 4)
    L.attention(Tensor(np.ones((1, 3, 4), np.float32)), make.params, "b", np.array([[True, True, False]]), out_weights=weights)
    assert np.allclose(weights[0].data.sum(-1), 1) and np.allclose(weights[0].data[..., 2], 0)


def test_adam_first_step_is_the_rate():
    p = {"w": Tensor(np.array([1.0, -2.0]), track=True)}
    p["w"].grad = np.array([0.3, -5.0])
    Adam(p, 0.01).step()
    assert np.allclose(p["w"].data, [0.99, -1.99])


@pytest.mark.parametrize("name", NETWORKS)
def test_baselines_learn_and_see_spikes(name):
    t = np.arange(1200)
    v = 5 + np.sin(2 * np.pi * t / 25) + np.random.default_rng(0).normal(0, 0.05, 1200)
    x = v.reshape(12, 100, 1)
    keep = np.ones((12, 100), bool)
    options = {"dim": 8, "batch": 4, "epochs": 2}
    model = NETWORKS[name](1, **options)
    trace = model.fit(x, keep)
    probe = x[:2].copy()
    probe[0, 50] += 6
    s = model.score(probe, keep[:2])
    assert np.isfinite(trace).all() and np.isfinite(s).all()
    if name not in ("DCdetector", "THOC"):
        assert s[0, 45:56].max() > np.percentile(s[1], 90)
    flat = model.flat()
    other = NETWORKS[name](1, **options)
    other.unflat(flat)
    assert np.allclose(other.score(probe, keep[:2]), s, rtol=1e-4, atol=1e-5)
    with pytest.raises(TypeError):
        NETWORKS[name](1, nonsense=1)


def test_presets():
    assert (preset("server_hourly").time_pct, preset("server_hourly").freq_pct, preset("fleet").flagged_bp) == (65, 10, 45)
    assert preset("spike_carrier").flagged_bp == 500 and VGDConfig().layers == 3 and VGDConfig().dim == 128


@pytest.mark.parametrize("change", [{}, {"chain": True}, {"schedule": "alternate"}, {"time_mask": "random"}])
def test_masks_made_once_train_and_score_as_those_of_each_step(monkeypatch, change):
    """Inputs of many lengths: masks are made for all of them at once, and no bit of a parameter or score moves."""
    from viewgap.masks import spectrum

    rng = np.random.default_rng(5)
    keep = np.arange(30)[None] < rng.integers(1, 31, 90)[:, None]
    x = np.where(keep[..., None], rng.standard_normal((90, 30, 3)), 0.0)
    config, calls, real = VGDConfig(length=30, dim=8, layers=1, batch=8, epochs=3, prep="standard", **change), [], spectrum.low_bins
    monkeypatch.setattr(spectrum, "low_bins", lambda *a: calls.append(len(a[0])) or real(*a))
    one, two = VGD(3, config), VGD(3, config)
    one.fit(x, keep, 1)
    # every input once, and each length in one call, whatever the epochs and batches
    assert sum(calls) == 90 and len(calls) <= 30
    monkeypatch.setattr(two, "made_once", lambda x, keep: ())
    two.fit(x, keep, 1)
    assert (one.flat() == two.flat()).all()
    cuts = [slice(at, at + VGD.together) for at in range(0, 90, VGD.together)]
    assert (one.score(x, keep) == np.concatenate([one._score(x[c], keep[c]) for c in cuts])).all()
