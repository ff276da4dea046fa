"""The view-gap detector: two damaged views, two branches, their divergence as score."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np

from viewgap.masks import spectrum as spectral
from viewgap.masks import time as temporal
from viewgap.nn.detector import Detector
from viewgap.nn.layers import Maker, block, linear, position_code, symmetric_kl
from viewgap.nn.optim import Adam
from viewgap.nn.tensor import Tensor, turned, wrap
from viewgap.presets import VGDConfig


def gather_steps(x: Tensor, index: np.ndarray, valid: np.ndarray) -> Tensor:
    """Steps of axis 1 by ``index`` (batch, m); each valid entry names a step of its own."""
    a = x.data
    rows = np.arange(len(a))[:, None]
    b, t = np.nonzero(valid)

    def flow(g):
        out = np.zeros_like(a)
        out[b, index[b, t]] = g[b, t]
        return (out,)

    return Tensor(a[rows, index], (x,), flow)


def time_positions(x: np.ndarray, keep: np.ndarray, c: VGDConfig) -> np.ndarray:
    """The time mask of packed inputs."""
    if c.time_mask == "none" or c.time_pct == 0:
        return np.zeros(keep.shape, dtype=bool)
    if c.time_mask == "random":
        t = np.arange(x.shape[1])[None, :] + np.round(np.abs(x).sum(axis=(1, 2)) * 1e3).astype(np.int64)[:, None] % 9973
        value = ((t * 2654435761 + c.seed) % 4294967296).astype(float)
    else:
        value = np.zeros(keep.shape)
        span = c.window + 1 if c.stat == "vmr_inclusive" else c.window
        for n in np.unique(keep.sum(axis=1)):
            rows = keep.sum(axis=1) == n
            if n:
                value[rows, :n] = temporal.values(x[rows, :n], span, c.stat, c.engine, c.edge)
    return temporal.top_positions(value, keep, c.time_pct)


def spectrum_parts(x: np.ndarray, keep: np.ndarray, c: VGDConfig) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """The series without its masked bins, and its responses to the learned constant's two parts."""
    out = [np.zeros_like(x) for _ in range(3)]
    rule = c.freq_mask if c.freq_pct else "none"
    counts = keep.sum(axis=1)
    for n in np.unique(counts):
        rows = counts == n
        if not n:
            continue
        z, mask = spectral.low_bins(x[rows, :n], c.freq_pct, rule, c.spectrum, c.seed)
        for target, part in zip(out, spectral.inverse_parts(z, mask, int(n), c.spectrum), strict=True):
            target[rows, :n] = part
    return out[0], out[1], out[2]


class VGD(Detector):
    """Both branches and their training; see ``VGDConfig`` for every option."""

    #: Inputs scored at once.
    together = 32
    #: Inputs that are sorted by length for their masks, as each length needs calls of its own, and features of those whose masks are made at once.
    block = 512
    masked_at_once = 1024

    def __init__(self, n_features: int, config: VGDConfig):
        c, self.c, self.n = config, config, n_features
        self.epochs, self.batch, self.rate = c.epochs, c.batch, c.rate
        make = Maker(c.seed, np.dtype(c.dtype))
        make.linear("time.in", n_features, c.dim)
        make.vector("time.mask", c.dim)
        make.vector("spectrum.re", n_features)
        make.vector("spectrum.im", n_features)
        make.linear("spectrum.in", n_features, c.dim)
        for stack in ("time.enc", "time.dec", "spectrum.dec"):
            for k in range(c.layers):
                make.block(f"{stack}.{k}", c.dim, c.mlp_ratio)
        make.linear("time.head", c.dim, n_features)
        make.linear("spectrum.head", c.dim, n_features)
        self.params = make.params
        # not trained, but saved and averaged with the rest
        self.params["prep.m"], self.params["prep.s"] = Tensor(np.zeros(n_features)), Tensor(np.ones(n_features))

    def prepare(self, x: np.ndarray, keep: np.ndarray) -> None:
        if self.c.prep == "standard":
            real = x[keep]
            self.params["prep.m"].data, self.params["prep.s"].data = real.mean(axis=0), real.std(axis=0) + 1e-8

    def inputs(self, x: np.ndarray, keep: np.ndarray) -> np.ndarray:
        if self.c.prep == "standard":
            x = np.where(keep[..., None], (x - self.params["prep.m"].data) / self.params["prep.s"].data, 0.0)
        elif self.c.prep == "moving_trend":
            n, s1, _ = temporal.window_sums(x, 25, align="centred")
            x = np.where(keep[..., None], x - s1 / n, 0.0)
        return x

    def _cast(self, a: np.ndarray) -> np.ndarray:
        return a.astype(self.c.dtype)

    def _stack(self, x: Tensor, name: str, keep: np.ndarray) -> Tensor:
        for k in range(self.c.layers):
            x = block(x, self.params, f"{name}.{k}", keep, self.c.heads)
        return x

    def time_view(self, x: np.ndarray, keep: np.ndarray, masked: np.ndarray | None = None) -> Tensor:
        c, p = self.c, self.params
        masked = time_positions(x, keep, c) if masked is None else masked
        shown = keep & ~masked
        most = max(1, int(shown.sum(axis=1).max()))
        order = np.argsort(~shown, axis=1, kind="stable")[:, :most]
        valid = np.take_along_axis(shown, order, axis=1)
        code = position_code(np.arange(x.shape[1]), c.dim, c.dtype)
        part = np.take_along_axis(x, order[..., None], axis=1)
        u = linear(wrap(self._cast(part)), p, "time.in") + code[order]
        if c.time_encoder:
            u = self._stack(u, "time.enc", valid)
        place = np.zeros(shown.shape, dtype=np.int64)
        b, m = np.nonzero(valid)
        place[b, order[b, m]] = m
        whole = gather_steps(u, place, shown).where(shown[..., None], p["time.mask"] + code)
        return self._stack(whole, "time.dec", keep) if c.time_decoder else whole

    def spectrum_split(self, x: np.ndarray, keep: np.ndarray) -> tuple[np.ndarray, ...]:
        if self.c.chain:
            x = np.where(time_positions(x, keep, self.c)[..., None], 0.0, x)
        return tuple(map(self._cast, spectrum_parts(x, keep, self.c)))

    def spectrum_view(self, x: np.ndarray, keep: np.ndarray, split: tuple[np.ndarray, ...] | None = None) -> Tensor:
        c, p = self.c, self.params
        rest, by_re, by_im = self.spectrum_split(x, keep) if split is None else split
        series = wrap(rest) + wrap(by_re) * p["spectrum.re"] + wrap(by_im) * p["spectrum.im"]
        f = linear(series, p, "spectrum.in") + position_code(np.arange(x.shape[1]), c.dim, c.dtype)
        return self._stack(f, "spectrum.dec", keep) if c.spectrum_decoder else f

    def masks(self, x: np.ndarray, keep: np.ndarray) -> tuple[np.ndarray, ...]:
        """The time mask and the parts of the spectrum of prepared inputs, as both views take them."""
        masked, split = np.zeros(keep.shape, dtype=bool), [np.zeros(x.shape, self.c.dtype) for _ in range(3)]
        order = np.argsort(keep.sum(axis=1), kind="stable")
        step = max(16, self.masked_at_once // x.shape[2])
        for at in range(0, len(order), step):
            some = order[at : at + step]
            masked[some] = time_positions(x[some], keep[some], self.c)
            for whole, part in zip(split, self.spectrum_split(x[some], keep[some]), strict=True):
                whole[some] = part
        return masked, *split

    def made_once(self, x: np.ndarray, keep: np.ndarray) -> tuple[np.ndarray, ...]:
        if not self.contrasts:
            return ()
        # inputs are prepared block by block, so that a part is not held twice
        whole = (np.zeros(keep.shape, dtype=bool), *(np.zeros(x.shape, self.c.dtype) for _ in range(3)))
        for at in range(0, len(x), 4 * self.block):
            some = slice(at, at + 4 * self.block)
            for a, part in zip(whole, self.masks(self.inputs(x[some], keep[some]), keep[some]), strict=True):
                a[some] = part
        return whole

    def _errors(self, x: np.ndarray, keep: np.ndarray) -> Tensor:
        """Squared error of the views' reconstructions, per step."""
        target, total = wrap(self._cast(x)), None
        views = {"both": ("time", "spectrum"), "time": ("time",), "spectrum": ("spectrum",)}[self.c.views]
        for name in views:
            view = self.time_view(x, keep) if name == "time" else self.spectrum_view(x, keep)
            error = (linear(view, self.params, f"{name}.head") - target).square().mean(axis=-1)
            total = error if total is None else total + error
        return total * (1 / len(views))

    @property
    def contrasts(self) -> bool:
        return self.c.views == "both" and self.c.score == "gap"

    def _mean(self, gap: Tensor, keep: np.ndarray) -> Tensor:
        weight = self._cast(keep / max(1, keep.sum()))
        return (gap * weight).sum()

    def loss(self, x: np.ndarray, keep: np.ndarray, epoch: int = 0, phase: str | None = None, made: tuple[np.ndarray, ...] = ()) -> float:
        """Gradients of one batch; ``made`` are its masks, if they are known.

        In the pulling stage the time view is a constant, in the pushing stage
        the spectrum view is; ``reversed`` swaps the two.
        """
        x = self.inputs(x, keep)
        if not self.contrasts:
            out = self._mean(self._errors(x, keep), keep)
            out.backward()
            return float(out.data)
        c = self.c
        off = c.adv == "off"
        pull, push = (0.0 if phase == "push" and not off else 1.0), (0.0 if phase == "pull" or off else -1.0)
        # one divergence serves both stages: it flows forward into the view it pulls and backward into the one it pushes
        by_time, by_spectrum = (1.0, 1.0) if c.adv == "off_both" else (pull, push) if c.adv == "reversed" else (push, pull)
        masked, split = (made[0], made[1:]) if made else (None, None)
        p, f = turned(self.time_view(x, keep, masked), by_time), turned(self.spectrum_view(x, keep, split), by_spectrum)
        total = self._mean(symmetric_kl(p, f, c.temperature), keep)
        total.backward()
        return float(total.data)

    def train_step(self, x: np.ndarray, keep: np.ndarray, adam: Adam, epoch: int, *made: np.ndarray) -> float:
        if self.c.schedule == "alternate" and self.contrasts and self.c.adv in ("on", "reversed"):
            for phase in ("pull", "push"):
                value = self.loss(x, keep, epoch, phase, made)
                adam.step()
            return value
        return super().train_step(x, keep, adam, epoch, *made)

    def score(self, x: np.ndarray, keep: np.ndarray) -> np.ndarray:
        # an input's scores do not depend on others, and few at once stay in the processor's cache
        out = np.zeros(keep.shape)
        for low in range(0, len(x), self.block):
            block = slice(low, low + self.block)
            z = self.inputs(x[block], keep[block])
            masked, *split = self.masks(z, keep[block]) if self.contrasts else (None,)
            for at in range(0, len(z), self.together):
                some = slice(at, at + self.together)
                made = (masked[some], tuple(a[some] for a in split)) if self.contrasts else ()
                out[block][some] = self._score(x[block][some], keep[block][some], z[some], *made)
        return out

    def scores_after(self, x: np.ndarray, keep: np.ndarray, steps: list[np.ndarray]) -> Iterator[np.ndarray]:
        """Scores of few inputs by the parameters of one step after the other; what they do not change is made once.

        The steps are those of one training, so the features' scale is that of the first.
        """
        self.unflat(steps[0])
        z = self.inputs(x, keep)
        masked, split = (time_positions(z, keep, self.c), self.spectrum_split(z, keep)) if self.contrasts else (None, None)
        for vector in steps:
            self.unflat(vector)
            yield self._score(x, keep, z, masked, split)

    def _score(self, x: np.ndarray, keep: np.ndarray, z: np.ndarray | None = None, masked: np.ndarray | None = None, split: tuple[np.ndarray, ...] | None = None) -> np.ndarray:
        x = self.inputs(x, keep) if z is None else z
        tracked = [p for p in self.params.values() if p.track]
        for p in tracked:
            p.track = False
        try:
            out = symmetric_kl(self.time_view(x, keep, masked), self.spectrum_view(x, keep, split), self.c.temperature) if self.contrasts else self._errors(x, keep)
        finally:
            for p in tracked:
                p.track = True
        return np.where(keep, out.data.astype(float), 0.0)
