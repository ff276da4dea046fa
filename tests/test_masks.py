import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from viewgap.masks import spectrum as S
from viewgap.masks import time as T

X = np.array([1, 2, 4, 8, 16, 3, 3, 3, 5, 9], float)[None, :, None]


def test_dispersion_golden():
    sample = [np.nan, 0.333333, 1, 2.555556, 5.111111, 4.505376, 5.022222, 6.76, 0.285714, 1.6]
    pop = [0, 0.166667, 0.666667, 1.916667, 3.833333, 3.379032, 3.766667, 5.07, 0.214286, 1.2]
    for engine in ("fft", "loop"):
        assert np.allclose(T.values(X, 4, "vmr_sample", engine)[0], sample, atol=1e-6, equal_nan=True)
        assert np.allclose(T.values(X, 4, "vmr_pop", engine)[0], pop, atol=1e-6)
    masked = T.top_positions(T.values(X, 4, "vmr_pop"), np.ones((1, 10), bool), 30)
    assert np.flatnonzero(masked[0]).tolist() == [4, 6, 7]
    assert T.values(X, 4, "printed_avg")[0, 3] == pytest.approx(9.416667, abs=1e-6)
    assert np.allclose(T.values(X, 1, "printed_avg")[0], 2 * X[0, :, 0]) and np.allclose(T.values(X, 1, "vmr_pop"), 0)


def test_integer_share_is_exact():
    v = np.arange(100.0)[None]
    assert T.top_positions(v, np.ones((1, 100), bool), 29).sum() == 29


@settings(max_examples=40, deadline=None)
@given(st.integers(1, 30), st.integers(1, 4), st.integers(0, 1000), st.sampled_from([s for s in T.STATS if s != "printed_fft"]))
def test_engines_agree(span, features, seed, stat):
    x = np.random.default_rng(seed).exponential(5, (2, 40, features)) + 0.5
    a, b = T.values(x, span, stat, "fft"), T.values(x, span, stat, "loop")
    assert np.allclose(a, b, rtol=1e-8, atol=1e-8, equal_nan=True)


def test_identities_between_statistics():
    x = np.random.default_rng(1).exponential(5, (1, 60, 1)) + 1
    full = slice(9, None)
    assert np.allclose(T.values(x, 10, "vmr_sample")[0, full] * 0.9, T.values(x, 10, "vmr_pop")[0, full])
    for c in (0.1, 7.0):
        for stat in ("vmr_pop", "std", "mean", "printed_avg", "cv"):
            one, two = T.values(x, 10, stat), T.values(c * x, 10, stat)
            keep = np.ones((1, 60), bool)
            assert (T.top_positions(one, keep, 25) == T.top_positions(two, keep, 25)).all()
            assert np.allclose(one, two, equal_nan=True) == (stat == "cv")


def test_edges_and_alignment():
    x = np.random.default_rng(2).exponential(5, (1, 30, 1)) + 1
    ring = T.values(x, 5, "mean", "fft", edge="circular")[0]
    assert ring[0] == pytest.approx(np.roll(x[0, :, 0], 4)[:5].mean()) and np.allclose(ring[4:], T.values(x, 5, "mean")[0, 4:])
    assert np.isnan(T.values(x, 5, "vmr_pop", edge="null")[0, :4]).all()
    assert T.values(x, 5, "mean", align="centred")[0, 10] == pytest.approx(x[0, 8:13, 0].mean())
    assert T.values(np.zeros((1, 8, 1)), 3, "vmr_pop").tolist() == [[0.0] * 8]


def test_engine_choice():
    assert [T.choose_engine(100, w) for w in (1, 10, 20, 60)] == ["frame", "frame", "prefix", "fft"]


Z = np.array([1, 2, 4, 8, 16, 3, 3, 3], float)[None, :, None]


def test_spectrum_golden():
    z, mask = S.low_bins(Z, 25)
    assert np.allclose(np.abs(z[0, :, 0]), [40, 19.619788, 11.661904, 10.911642, 8, 10.911642, 11.661904, 19.619788], atol=1e-6)
    assert np.flatnonzero(mask[0, :, 0]).tolist() == [3, 4]
    rest, _, _ = S.inverse_parts(z, mask, 8)
    assert np.allclose(rest[0, :, 0], [1.34467, 1.887563, 3.228553, 9.789214, 13.65533, 5.112437, 1.771447, 3.210786], atol=1e-5)


@settings(max_examples=30, deadline=None)
@given(st.integers(2, 40), st.integers(0, 99), st.integers(0, 500), st.sampled_from(["full", "half"]), st.sampled_from(["low", "high", "random", "none"]))
def test_spectrum_mask_invariants(n, pct, seed, spectrum, rule):
    x = np.random.default_rng(seed).standard_normal((2, n, 3))
    z, mask = S.low_bins(x, pct, rule, spectrum)
    bins = z.shape[1]
    assert (mask.sum(axis=1) == (0 if rule == "none" else bins * pct // 100)).all()
    rest, re, im = S.inverse_parts(z, mask, n, spectrum)
    if not mask.any():
        assert np.allclose(rest, x)
    m = 0.7 - 0.3j
    full = np.where(mask, m, z)
    wanted = np.fft.ifft(full, axis=1).real if spectrum == "full" else np.fft.irfft(full, n=n, axis=1)
    assert np.allclose(rest + m.real * re + m.imag * im, wanted)


def test_sinusoids_and_constants():
    t = np.arange(100)
    fast = np.sin(2 * np.pi * 40 * t / 100)[None, :, None]
    _, low = S.low_bins(fast, 30, "low")
    _, high = S.low_bins(fast, 30, "high")
    assert not low[0, 40, 0] and high[0, 40, 0] and high[0, 60, 0]
    z, mask = S.low_bins(np.full((1, 50, 1), 3.0), 90)
    assert not mask[0, 0, 0] and np.allclose(S.inverse_parts(z, mask, 50)[0], 3.0)
