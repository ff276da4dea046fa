"""Layers as functions of a parameter dictionary; names carry their place by prefix."""

from __future__ import annotations

from functools import lru_cache

import numpy as np

from viewgap.nn.tensor import Tensor, affine, attend, attend_self, concat, normed, recurrent, row_dot, row_sum, unfold, wrap

Params = dict[str, Tensor]


class Maker:
    """Draws initial parameters into one dictionary, in a reproducible order."""

    def __init__(self, seed: int, dtype=np.float32):
        self.rng, self.dtype, self.params = np.random.default_rng(seed), dtype, {}

    def _put(self, name: str, value: np.ndarray) -> None:
        self.params[name] = Tensor(value.astype(self.dtype), track=True)

    def linear(self, name: str, n_in: int, n_out: int, bias: bool = True) -> None:
        self._put(f"{name}.w", self.rng.standard_normal((n_in, n_out)) / np.sqrt(n_in))
        if bias:
            self._put(f"{name}.b", np.zeros(n_out))

    def vector(self, name: str, *shape: int, scale: float = 0.02) -> None:
        self._put(name, self.rng.standard_normal(shape) * scale)

    def norm(self, name: str, n: int) -> None:
        self._put(f"{name}.g", np.ones(n))
        self._put(f"{name}.b", np.zeros(n))

    def block(self, name: str, dim: int, mlp_ratio: int = 1) -> None:
        for part in ("q", "k", "v"):
            self.linear(f"{name}.{part}", dim, dim)
        self.norm(f"{name}.n1", dim)
        self.norm(f"{name}.n2", dim)
        self.linear(f"{name}.m1", dim, dim * mlp_ratio)
        self.linear(f"{name}.m2", dim * mlp_ratio, dim)

    def gru(self, name: str, n_in: int, hidden: int) -> None:
        self.linear(f"{name}.x", n_in, 3 * hidden)
        self.linear(f"{name}.h", hidden, 3 * hidden)


def linear(x: Tensor, p: Params, name: str) -> Tensor:
    return affine(x, p[f"{name}.w"], p[f"{name}.b"]) if f"{name}.b" in p else x @ p[f"{name}.w"]


def layer_norm(x: Tensor, p: Params, name: str) -> Tensor:
    return normed(x, p[f"{name}.g"], p[f"{name}.b"])


def position_code(steps: np.ndarray, dim: int, dtype=np.float32) -> np.ndarray:
    """Sinusoids of the positions: sine in even dimensions, cosine in odd ones, at shared frequencies."""
    steps = np.asarray(steps, dtype=np.float64)
    return _code(steps.tobytes(), steps.shape, dim, np.dtype(dtype))


@lru_cache(64)
def _code(steps: bytes, shape: tuple[int, ...], dim: int, dtype: np.dtype) -> np.ndarray:
    i = np.arange(dim)
    rate = 10000.0 ** (-(i - i % 2) / dim)
    angle = np.frombuffer(steps).reshape(shape)[..., None] * rate
    out = np.where(i % 2 == 0, np.sin(angle), np.cos(angle)).astype(dtype)
    out.flags.writeable = False
    return out


def attention(x: Tensor, p: Params, name: str, keep: np.ndarray | None = None, heads: int = 1, out_weights: list | None = None) -> Tensor:
    """Self-attention over axis 1; ``keep`` (batch, steps) excludes padded keys."""
    b, s, d = x.shape
    mask = None
    if keep is not None and not keep.all():
        mask = np.where(keep, 0.0, -1e9).astype(x.data.dtype)
        mask = mask[:, None, :] if heads == 1 else mask[:, None, None, :]
    maps = [p.get(f"{name}.{part}.{kind}") for part in ("q", "k", "v") for kind in ("w", "b")]
    # maps may come without a bias, as in ``linear``
    if heads == 1 and out_weights is None and None not in maps:
        return attend_self(x, maps, mask)
    q, k, v = (linear(x, p, f"{name}.{part}") for part in ("q", "k", "v"))
    if heads > 1:
        split = lambda t: t.reshape(b, s, heads, d // heads).swap(1, 2)
        q, k, v = split(q), split(k), split(v)
    if out_weights is None:
        mixed = attend(q, k, v, mask)
    else:
        score = (q @ k.swap()) * (1 / np.sqrt(d // heads))
        out_weights.append((score if mask is None else score + mask).softmax())
        mixed = out_weights[-1] @ v
    return mixed.swap(1, 2).reshape(b, s, d) if heads > 1 else mixed


def block(x: Tensor, p: Params, name: str, keep: np.ndarray | None = None, heads: int = 1, out_weights: list | None = None) -> Tensor:
    """Attention and a two-layer perceptron, each with a residual and a norm after it."""
    x = layer_norm(x + attention(x, p, name, keep, heads, out_weights), p, f"{name}.n1")
    inner = linear(linear(x, p, f"{name}.m1").gelu(), p, f"{name}.m2")
    return layer_norm(x + inner, p, f"{name}.n2")


def conv(x: Tensor, p: Params, name: str, width: int, dilation: int = 1) -> Tensor:
    return linear(unfold(x, width, dilation), p, name)


def gru(x: Tensor, p: Params, name: str, skip: int = 1, reverse: bool = False) -> Tensor:
    """Hidden states of a gated recurrent layer; ``skip`` is its dilation."""
    return recurrent(linear(x, p, f"{name}.x"), p[f"{name}.h.w"], p[f"{name}.h.b"], skip)


def bce(logit: Tensor, target: float) -> Tensor:
    """Mean logistic loss against a constant target."""
    p = logit.sigmoid()
    eps = 1e-7
    return -((p + eps).log() * target + (1.0 + eps - p).log() * (1 - target)).mean()


def symmetric_kl(p: Tensor, f: Tensor, temperature: float = 1.0) -> Tensor:
    """KL both ways between the softmax of two views, per position."""
    rate = p.data.dtype.type(1 / temperature)

    def logs(a):
        a = a * rate
        a = a - a.max(axis=-1, keepdims=True)
        e = np.exp(a)
        total = row_sum(e)
        return a - np.log(total), e / total

    (lp, ep), (lf, ef) = logs(p.data), logs(f.data)
    far = lp - lf
    out = row_dot(ep - ef, far)[..., 0]

    def flow(g):
        # the gradient of each side's divergence by its own logits, the other side at hand
        g = g[..., None] * rate
        one = ep * (far - row_dot(ep, far)) + ep - ef if p.track else None
        two = ef * (row_dot(ef, far) - far) + ef - ep if f.track else None
        return None if one is None else one * g, None if two is None else two * g

    return Tensor(out, (p, f), flow)


__all__ = ["Maker", "Params", "attention", "bce", "block", "concat", "conv", "gru", "layer_norm", "linear", "position_code", "symmetric_kl"]
