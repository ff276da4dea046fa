"""Neural baselines as detectors over packed inputs.

Common reductions: hidden sizes are options with small defaults, features are
standardised by the training data, and Adam runs for a few epochs.
"""

from __future__ import annotations

import numpy as np

from viewgap.nn.detector import Detector
from viewgap.nn.layers import Maker, bce, block, conv, gru, layer_norm, linear, position_code, symmetric_kl
from viewgap.nn.optim import Adam
from viewgap.nn.tensor import Tensor, concat, fitted, row_dot, stack, wrap


class Scaled(Detector):
    """Standardises features; keeps the scale among its parameters."""

    rate = 2e-3
    epochs = 3

    def __init__(self, n_features: int, dim: int = 16, seed: int = 0, **options):
        self.n, self.dim, self.seed = n_features, dim, seed
        for k, v in options.items():
            if not hasattr(type(self), k):
                raise TypeError(f"{type(self).__name__} has no option {k}")
            setattr(self, k, v)
        make = Maker(seed)
        self.build(make)
        self.params = make.params
        self.params["scale.m"], self.params["scale.s"] = Tensor(np.zeros(n_features)), Tensor(np.ones(n_features))

    def build(self, make: Maker) -> None:
        raise NotImplementedError

    def prepare(self, x: np.ndarray, keep: np.ndarray) -> None:
        real = x[keep]
        self.params["scale.m"].data, self.params["scale.s"].data = real.mean(axis=0), real.std(axis=0) + 1e-6

    def inputs(self, x: np.ndarray, keep: np.ndarray) -> np.ndarray:
        z = (x - self.params["scale.m"].data) / self.params["scale.s"].data
        return np.where(keep[..., None], np.clip(z, -10, 10), 0.0).astype(np.float32)

    def mean(self, value: Tensor, keep: np.ndarray) -> Tensor:
        return (value * (keep / max(1, keep.sum())).astype(np.float32)).sum()

    def step_scores(self, z: np.ndarray, keep: np.ndarray) -> Tensor:
        """Per-step training errors, which are also the scores unless overridden."""
        raise NotImplementedError

    def loss(self, x: np.ndarray, keep: np.ndarray, epoch: int = 0) -> float:
        out = self.mean(self.step_scores(self.inputs(x, keep), keep), keep)
        out.backward()
        return float(out.data)

    def score(self, x: np.ndarray, keep: np.ndarray) -> np.ndarray:
        return np.where(keep, self.step_scores(self.inputs(x, keep), keep).data.astype(float), 0.0)

    def named(self, *prefixes: str) -> set[str]:
        return {k for k in self.params if k.startswith(prefixes)}

    def clear(self) -> None:
        for p in self.params.values():
            p.grad = None


def error(a: Tensor, b) -> Tensor:
    return (a - b).square().mean(axis=-1)


class DSVDD(Scaled):
    """One-class: distance of a bias-free perceptron's output to a fixed centre."""

    def build(self, make):
        for name, i, o in (("a", self.n, 2 * self.dim), ("b", 2 * self.dim, self.dim)):
            make.linear(name, i, o, bias=False)
        make.params["centre"] = Tensor(np.zeros(self.dim, dtype=np.float32))

    def latent(self, z):
        h = linear(wrap(z), self.params, "a")
        return linear(h.relu() - (-h).relu() * 0.1, self.params, "b")

    def prepare(self, x, keep):
        super().prepare(x, keep)
        self.params["centre"].data = self.latent(self.inputs(x, keep)).data[keep].mean(axis=0)

    def step_scores(self, z, keep):
        return (self.latent(z) - self.params["centre"]).square().sum(axis=-1)


class THOC(Scaled):
    """Dilated recurrent layers, soft clusters per scale, cosine distance to their centres.

    Reduced: centres of a scale are drawn from its first latents and stay; three scales.
    """

    dilations = (1, 2, 4)
    centres = 4

    def build(self, make):
        size = self.n
        for k, _ in enumerate(self.dilations):
            make.gru(f"rnn{k}", size, self.dim)
            make.params[f"centre{k}"] = Tensor(np.eye(self.centres, self.dim, dtype=np.float32))
            size = self.dim

    def scales(self, z):
        x, out = wrap(z), []
        for k, d in enumerate(self.dilations):
            x = gru(x, self.params, f"rnn{k}", skip=d)
            out.append(x)
        return out

    def prepare(self, x, keep):
        super().prepare(x, keep)
        for k, h in enumerate(self.scales(self.inputs(x[:64], keep[:64]))):
            flat = h.data[keep[:64]]
            pick = np.linspace(0, len(flat) - 1, self.centres).astype(int)
            self.params[f"centre{k}"].data = flat[np.argsort(flat[:, 0])[pick]]

    def step_scores(self, z, keep):
        total = None
        for k, h in enumerate(self.scales(z)):
            c = self.params[f"centre{k}"].data
            unit = c / (np.linalg.norm(c, axis=1, keepdims=True) + 1e-6)
            size = (h.square().sum(axis=-1, keepdims=True) + 1e-6).power(0.5)
            cosine = (h / size) @ wrap(unit.T)
            part = ((cosine * 5.0).softmax() * (1.0 - cosine)).sum(axis=-1)
            total = part if total is None else total + part
        return total


class OmniAno(Scaled):
    """Recurrent variational autoencoder with a planar flow on the latent; score: negative log likelihood.

    Reduced: one recurrent layer each way, one flow step.
    """

    latent = 4

    def build(self, make):
        make.gru("enc", self.n, self.dim)
        make.linear("mu", self.dim, self.latent)
        make.linear("sd", self.dim, self.latent)
        make.vector("flow.u", self.latent, scale=0.1)
        make.vector("flow.w", self.latent, scale=0.1)
        make.gru("dec", self.latent, self.dim)
        make.linear("out", self.dim, self.n)
        make.linear("spread", self.dim, self.n)

    def parts(self, z, noise):
        p = self.params
        h = gru(wrap(z), p, "enc")
        mu, log_sd = linear(h, p, "mu"), linear(h, p, "sd").tanh()
        code = mu + log_sd.exp() * noise
        code = code + p["flow.u"] * ((code * p["flow.w"]).sum(axis=-1, keepdims=True)).tanh()
        back = gru(code, p, "dec")
        out, spread = linear(back, p, "out"), linear(back, p, "spread").tanh()
        nll = ((out - z).square() * (spread * -2.0).exp() * 0.5 + spread).mean(axis=-1)
        kl = (mu.square() + (log_sd * 2.0).exp() - log_sd * 2.0 - 1.0).mean(axis=-1) * 0.5
        return nll, kl

    def loss(self, x, keep, epoch=0):
        z = self.inputs(x, keep)
        rng = np.random.default_rng(self.seed + int(abs(float(z.sum())) * 1000) % 100_000)
        nll, kl = self.parts(z, rng.standard_normal((*keep.shape, self.latent)).astype(np.float32))
        out = self.mean(nll + kl * 0.05, keep)
        out.backward()
        return float(out.data)

    def step_scores(self, z, keep):
        return self.parts(z, np.zeros((1, 1, self.latent), np.float32))[0]


class TimesNet(Scaled):
    """Folds an input by its strongest periods and reconstructs by two-dimensional convolution.

    Reduced: periods are those of the batch's mean spectrum; the convolution is 3 by 3 as three rows of width 3.
    """

    periods = 2

    def build(self, make):
        make.linear("in", self.n, self.dim)
        make.linear("c1", 9 * self.dim, self.dim)
        make.linear("out", self.dim, self.n)

    def step_scores(self, z, keep):
        p, (b, s, _) = self.params, z.shape
        x = linear(wrap(z), p, "in")
        strength = np.abs(np.fft.rfft(z, axis=1)).mean(axis=(0, 2))
        strength[0] = 0
        top = np.argsort(-strength, kind="stable")[: self.periods]
        weights, total = strength[top] / max(strength[top].sum(), 1e-9), x
        for f, w in zip(top, weights, strict=True):
            period = max(2, s // max(1, int(f)))
            rows = -(-s // period)
            short = rows * period - s
            padded = concat([x, wrap(np.zeros((b, short, self.dim), np.float32))], axis=1) if short else x
            grid = padded.reshape(b * rows, period, self.dim)
            from viewgap.nn.tensor import unfold

            wide = unfold(grid, 3).reshape(b, rows, period * 3 * self.dim)
            tall = unfold(wide, 3).reshape(b, rows, 3, period, 3 * self.dim).swap(2, 3).reshape(b, rows * period, 9 * self.dim)
            total = total + linear(tall, p, "c1").gelu()[:, :s] * float(w)
        return error(linear(total, p, "out"), z)


class GPT4TS(Scaled):
    """Reconstruction through a frozen transformer trunk with trained norms and maps.

    A proxy: no language-model weights exist here, so the trunk is random; only the scheme is the same.
    """

    proxy = True
    trunk = 2

    def build(self, make):
        make.linear("in", self.n, self.dim)
        for k in range(self.trunk):
            make.block(f"trunk.{k}", self.dim)
        make.linear("out", self.dim, self.n)

    def step_scores(self, z, keep):
        x = linear(wrap(z), self.params, "in") + position_code(np.arange(z.shape[1]), self.dim)
        for k in range(self.trunk):
            x = block(x, self.params, f"trunk.{k}", keep)
        return error(linear(x, self.params, "out"), z)

    def train_step(self, x, keep, adam: Adam, epoch):
        value = self.loss(x, keep, epoch)
        adam.step({k for k in self.params if not k.startswith("trunk") or ".n1." in k or ".n2." in k})
        return value


class USAD(Scaled):
    """One encoder and two decoders over whole windows; the second learns to tell the first's output."""

    window = 10
    alpha = 0.5

    def build(self, make):
        wide = self.n * self.window
        make.linear("enc", wide, 2 * self.dim)
        make.linear("code", 2 * self.dim, self.dim)
        for d in ("d1", "d2"):
            make.linear(f"{d}.a", self.dim, 2 * self.dim)
            make.linear(f"{d}.b", 2 * self.dim, wide)

    def windows(self, z):
        padded = np.pad(z, ((0, 0), (self.window - 1, 0), (0, 0)), mode="edge")
        return np.concatenate([padded[:, k : k + z.shape[1]] for k in range(self.window)], axis=-1)

    def encode(self, w):
        return linear(linear(w, self.params, "enc").relu(), self.params, "code").relu()

    def decode(self, code, d):
        return linear(linear(code, self.params, f"{d}.a").relu(), self.params, f"{d}.b")

    def train_step(self, x, keep, adam, epoch):
        w = wrap(self.windows(self.inputs(x, keep)))
        n = epoch + 1
        one = self.decode(self.encode(w), "d1")
        again = self.decode(self.encode(one), "d2")
        first = self.mean(error(one, w) * (1 / n) + error(again, w) * (1 - 1 / n), keep)
        first.backward()
        adam.step(self.named("enc", "code", "d1"))
        one = self.decode(self.encode(w), "d1").detach()
        again = self.decode(self.encode(one), "d2")
        second = self.mean(error(self.decode(self.encode(w), "d2"), w) * (1 / n) - error(again, w) * (1 - 1 / n) * 0.5, keep)
        second.backward()
        adam.step(self.named("enc", "code", "d2"))
        return float(first.data)

    def step_scores(self, z, keep):
        w = wrap(self.windows(z))
        one = self.decode(self.encode(w), "d1")
        return error(one, w) * self.alpha + error(self.decode(self.encode(one), "d2"), w) * (1 - self.alpha)


class BeatGAN(Scaled):
    """Convolutional autoencoder with a discriminator's features matched."""

    width = 5
    match = 0.1

    def build(self, make):
        make.linear("g.a", self.width * self.n, self.dim)
        make.linear("g.b", self.width * self.dim, max(2, self.dim // 2))
        make.linear("g.c", self.width * max(2, self.dim // 2), self.n)
        make.linear("d.a", self.width * self.n, self.dim)
        make.linear("d.b", self.dim, 1)

    def rebuild(self, x):
        p = self.params
        h = conv(conv(x, p, "g.a", self.width).relu(), p, "g.b", self.width).relu()
        return conv(h, p, "g.c", self.width)

    def judge(self, x):
        h = conv(x, self.params, "d.a", self.width).relu()
        return h, linear(h, self.params, "d.b")

    def train_step(self, x, keep, adam, epoch):
        z = wrap(self.inputs(x, keep))
        fake = self.rebuild(z).detach()
        (bce(self.judge(z)[1], 1.0) + bce(self.judge(fake)[1], 0.0)).backward()
        adam.step(self.named("d."))
        out = self.rebuild(z)
        value = self.mean(error(out, z) + error(self.judge(out)[0], self.judge(z)[0].detach()) * self.match, keep)
        value.backward()
        adam.step(self.named("g."))
        return float(value.data)

    def step_scores(self, z, keep):
        return error(self.rebuild(wrap(z)), z)


class DAEMON(BeatGAN):
    """Autoencoder with two discriminators, one on the output and one on the latent against a normal prior."""

    prior = 0.05

    def build(self, make):
        super().build(make)
        self.code = max(2, self.dim // 2)
        make.linear("e.a", self.code, self.dim)
        make.linear("e.b", self.dim, 1)

    def latent(self, x):
        return conv(conv(x, self.params, "g.a", self.width).relu(), self.params, "g.b", self.width)

    def rebuild(self, x):
        return conv(self.latent(x), self.params, "g.c", self.width)

    def judge_code(self, h):
        return linear(linear(h, self.params, "e.a").relu(), self.params, "e.b")

    def train_step(self, x, keep, adam, epoch):
        z = wrap(self.inputs(x, keep))
        code = self.latent(z).detach()
        rng = np.random.default_rng(self.seed + adam.n)
        prior = wrap(rng.standard_normal(code.shape).astype(np.float32))
        fake = self.rebuild(z).detach()
        (bce(self.judge(z)[1], 1.0) + bce(self.judge(fake)[1], 0.0) + bce(self.judge_code(prior), 1.0) + bce(self.judge_code(code), 0.0)).backward()
        adam.step(self.named("d.", "e."))
        out = self.rebuild(z)
        value = self.mean(error(out, z), keep) + bce(self.judge(out)[1], 1.0) * self.match + bce(self.judge_code(self.latent(z)), 1.0) * self.prior
        value.backward()
        adam.step(self.named("g."))
        return float(value.data)


class TranAD(Scaled):
    """Transformer with two decoders; the second pass is conditioned on the first one's error."""

    def build(self, make):
        make.linear("in", 2 * self.n, self.dim)
        make.block("enc", self.dim)
        for d in ("d1", "d2"):
            make.block(d, self.dim)
            make.linear(f"{d}.out", self.dim, self.n)

    def run(self, z, focus, d, keep):
        x = linear(concat([wrap(z), focus]), self.params, "in") + position_code(np.arange(z.shape[1]), self.dim)
        return linear(block(block(x, self.params, "enc", keep), self.params, d, keep), self.params, f"{d}.out")

    def passes(self, z, keep):
        one = self.run(z, wrap(np.zeros_like(z)), "d1", keep)
        two = self.run(z, (one - z).square(), "d2", keep)
        return one, two

    def train_step(self, x, keep, adam, epoch):
        z, n = self.inputs(x, keep), epoch + 1
        # the first epoch gives the second pass no weight
        one = self.run(z, wrap(np.zeros_like(z)), "d1", keep)
        first = error(one, z) * (1 / n)
        if n > 1:
            first = first + error(self.run(z, (one - z).square(), "d2", keep), z) * (1 - 1 / n)
        value = self.mean(first, keep)
        value.backward()
        adam.step(self.named("in", "enc", "d1"))
        # only the second decoder moves now, so all before it is constant and both errors are of one pass
        held = self.named("in", "enc", "d1")
        for k in held:
            self.params[k].track = False
        try:
            error_two = error(self.passes(z, keep)[1], z)
        finally:
            for k in held:
                self.params[k].track = True
        self.mean(error_two * (1 / n - (1 - 1 / n) * 0.1), keep).backward()
        adam.step(self.named("d2"))
        return float(value.data)

    def step_scores(self, z, keep):
        one, two = self.passes(z, keep)
        return (error(one, z) + error(two, z)) * 0.5


class AnoTran(Scaled):
    """Reconstruction weighed by how far learned attention is from a Gaussian one around each step.

    Reduced: one layer; the prior's width is learned per layer rather than per step.
    """

    weight = 0.1

    def build(self, make):
        make.linear("in", self.n, self.dim)
        make.block("b", self.dim)
        make.linear("out", self.dim, self.n)
        make.params["prior.width"] = Tensor(np.array([1.0], dtype=np.float32), track=True)

    def parts(self, z, keep):
        weights: list[Tensor] = []
        x = linear(wrap(z), self.params, "in") + position_code(np.arange(z.shape[1]), self.dim)
        x = block(x, self.params, "b", keep, out_weights=weights)
        far = (np.arange(z.shape[1])[:, None] - np.arange(z.shape[1])[None, :]).astype(np.float32) ** 2
        prior = (wrap(-far / 2.0) * (self.params["prior.width"].square() + 0.05).power(-1.0)).softmax()
        return error(linear(x, self.params, "out"), z), weights[0], prior

    @staticmethod
    def gap(a: Tensor, b: Tensor) -> Tensor:
        x, y, eps = a.data, b.data, np.float32(1e-6)
        apart, far = x - y, np.log(x + eps) - np.log(y + eps)

        def flow(g):
            g = g[..., None]
            return (far + apart / (x + eps)) * g if a.track else None, fitted((far + apart / (y + eps)) * -g, y.shape) if b.track else None

        return Tensor(row_dot(apart, far)[..., 0], (a, b), flow)

    def train_step(self, x, keep, adam, epoch):
        z = self.inputs(x, keep)
        err, series, prior = self.parts(z, keep)
        (self.mean(err, keep) + self.mean(self.gap(series.detach(), prior), keep) * self.weight).backward()
        adam.step()
        err, series, prior = self.parts(z, keep)
        value = self.mean(err, keep) - self.mean(self.gap(series, prior.detach()), keep) * self.weight
        value.backward()
        adam.step()
        return float(value.data)

    def step_scores(self, z, keep):
        err, series, prior = self.parts(z, keep)
        apart = np.where(keep, -self.gap(series, prior).data, -np.inf)
        e = np.exp(apart - apart.max(axis=1, keepdims=True))
        return wrap(err.data * e / e.sum(axis=1, keepdims=True))


class DCdetector(Scaled):
    """Two attentions over patches, within and across, pulled together; their gap is the score.

    Reduced: features are embedded jointly instead of channel by channel; one layer.
    """

    patch = 5

    def build(self, make):
        make.linear("in", self.n, self.dim)
        make.block("within", self.dim)
        make.block("across", self.dim)

    def views(self, z, keep):
        b, s, _ = z.shape
        size = self.patch
        m = -(-s // size)
        x = linear(wrap(z), self.params, "in") + position_code(np.arange(s), self.dim)
        if m * size != s:
            x = concat([x, wrap(np.zeros((b, m * size - s, self.dim), np.float32))], axis=1)
        grid = x.reshape(b, m, size, self.dim)
        within = block(grid.reshape(b * m, size, self.dim), self.params, "within").reshape(b, m * size, self.dim)
        across = block(grid.swap(1, 2).reshape(b * size, m, self.dim), self.params, "across")
        across = across.reshape(b, size, m, self.dim).swap(1, 2).reshape(b, m * size, self.dim)
        return within[:, :s], across[:, :s]

    def step_scores(self, z, keep):
        one, two = self.views(z, keep)
        return symmetric_kl(one, two)

    def loss(self, x, keep, epoch=0):
        one, two = self.views(self.inputs(x, keep), keep)
        out = self.mean(symmetric_kl(one, two.detach()) + symmetric_kl(two, one.detach()), keep)
        out.backward()
        return float(out.data)


class DAGMM(Scaled):
    """Autoencoder whose latent and errors are judged by a Gaussian mixture's energy.

    Reduced: the mixture is fitted by expectation maximisation after the autoencoder, not jointly.
    """

    latent = 2
    mixture = 3

    def build(self, make):
        make.linear("a", self.n, self.dim)
        make.linear("b", self.dim, self.latent)
        make.linear("c", self.latent, self.dim)
        make.linear("d", self.dim, self.n)
        k, d = self.mixture, self.latent + 2
        make.params["mix.w"] = Tensor(np.full(k, 1.0 / k))
        make.params["mix.m"] = Tensor(np.random.default_rng(self.seed).standard_normal((k, d)))
        make.params["mix.s"] = Tensor(np.ones((k, d)))

    def run(self, z):
        p = self.params
        code = linear(linear(wrap(z), p, "a").tanh(), p, "b")
        return code, linear(linear(code, p, "c").tanh(), p, "d")

    def described(self, z):
        code, out = self.run(z)
        far = np.linalg.norm(out.data - z, axis=-1) / (np.linalg.norm(z, axis=-1) + 1e-6)
        cosine = (out.data * z).sum(-1) / (np.linalg.norm(out.data, axis=-1) * np.linalg.norm(z, axis=-1) + 1e-6)
        return np.concatenate([code.data, np.minimum(far, 10)[..., None], cosine[..., None]], axis=-1).astype(float)

    def step_errors(self, z):
        return error(self.run(z)[1], z)

    def loss(self, x, keep, epoch=0):
        out = self.mean(self.step_errors(self.inputs(x, keep)), keep)
        out.backward()
        return float(out.data)

    def fit(self, x, keep, seed=0):
        trace = super().fit(x, keep, seed)
        f = self.described(self.inputs(x, keep))[keep]
        w, m, s = (self.params[k].data.copy() for k in ("mix.w", "mix.m", "mix.s"))
        order = np.argsort(f[:, 0], kind="stable")
        m = f[order[np.linspace(0, len(f) - 1, self.mixture).astype(int)]]
        s = np.repeat(f.var(axis=0, keepdims=True) + 1e-4, self.mixture, 0)
        for _ in range(20):
            log = self._log(f, w, m, s)
            r = np.exp(log - log.max(axis=1, keepdims=True))
            r /= r.sum(axis=1, keepdims=True)
            n = r.sum(axis=0) + 1e-9
            w, m = n / n.sum(), (r.T @ f) / n[:, None]
            s = (r.T @ (f * f)) / n[:, None] - m * m + 1e-4
        for k, v in (("mix.w", w), ("mix.m", m), ("mix.s", s)):
            self.params[k].data = v
        return trace

    @staticmethod
    def _log(f, w, m, s):
        return np.log(w + 1e-12) - 0.5 * (((f[:, None] - m) ** 2 / s) + np.log(2 * np.pi * s)).sum(axis=2)

    def step_scores(self, z, keep):
        f = self.described(z)
        log = self._log(f.reshape(-1, f.shape[-1]), *(self.params[k].data for k in ("mix.w", "mix.m", "mix.s")))
        top = log.max(axis=1)
        return wrap(-(top + np.log(np.exp(log - top[:, None]).sum(axis=1))).reshape(f.shape[:2]))


NETWORKS = {
    "DAGMM": DAGMM, "DSVDD": DSVDD, "THOC": THOC, "OmniAno": OmniAno, "TimesNet": TimesNet, "GPT4TS": GPT4TS,
    "USAD": USAD, "BeatGAN": BeatGAN, "DAEMON": DAEMON, "TranAD": TranAD, "AnoTran": AnoTran, "DCdetector": DCdetector,
}
__all__ = ["NETWORKS", "Scaled", "layer_norm", "stack", *NETWORKS]
