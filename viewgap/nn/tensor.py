"""Reverse-mode differentiation over numpy arrays.

Every operation records how its gradient flows to its inputs; ``backward``
walks the record once. Constants carry no record, so a detached branch costs
its forward pass only.
"""

from __future__ import annotations

import ctypes
from collections.abc import Callable, Sequence

import numpy as np


def reuse_memory() -> None:
    """Let this process keep freed arrays' memory, where its C library has the switch.

    Otherwise each large temporary array comes from the system page by page.
    """
    try:
        tune = ctypes.CDLL(None).mallopt
    except (AttributeError, OSError, TypeError):
        return
    trim, mapped = -1, -3
    tune(mapped, 1 << 25)
    tune(trim, 1 << 28)


def fitted(grad: np.ndarray, shape: tuple[int, ...]) -> np.ndarray:
    """Sum ``grad`` back to ``shape`` where broadcasting widened it."""
    while grad.ndim > len(shape):
        grad = grad.sum(axis=0)
    for axis, n in enumerate(shape):
        if n == 1 and grad.shape[axis] != 1:
            grad = grad.sum(axis=axis, keepdims=True)
    return grad


class Tensor:
    __slots__ = ("data", "grad", "inputs", "flow", "track")

    def __init__(self, data, inputs: Sequence["Tensor"] = (), flow: Callable | None = None, track: bool = False):
        self.data = data if isinstance(data, np.ndarray) else np.asarray(data)
        self.inputs = [x for x in inputs]
        self.track = track or any(x.track for x in inputs)
        self.flow = flow if self.track else None
        self.grad: np.ndarray | None = None

    shape = property(lambda self: self.data.shape)

    def detach(self) -> "Tensor":
        return Tensor(self.data)

    def backward(self) -> None:
        """Gradients of this scalar with respect to all tracked tensors below."""
        order, seen, stack = [], set(), [(self, False)]
        while stack:
            node, done = stack.pop()
            if done:
                order.append(node)
            elif id(node) not in seen and node.track:
                seen.add(id(node))
                stack.append((node, True))
                stack.extend((x, False) for x in node.inputs if x.track)
        self.grad = np.ones_like(self.data)
        for node in reversed(order):
            if node.flow is None or node.grad is None:
                continue
            for x, g in zip(node.inputs, node.flow(node.grad), strict=True):
                if x.track and g is not None:
                    x.grad = g if x.grad is None else x.grad + g
            node.grad = None if node.inputs else node.grad

    def __add__(self, other):
        other = wrap(other)
        return Tensor(self.data + other.data, (self, other), lambda g: (fitted(g, self.shape), fitted(g, other.shape)))

    def __mul__(self, other):
        other = wrap(other)
        a, b = self.data, other.data
        return Tensor(a * b, (self, other), lambda g: (fitted(g * b, a.shape), fitted(g * a, b.shape)))

    def __matmul__(self, other):
        a, b = self.data, other.data

        def flow(g):
            da = g @ np.swapaxes(b, -1, -2) if self.track else None
            if not other.track:
                db = None
            elif b.ndim == 2 and a.ndim > 2:
                db = a.reshape(-1, a.shape[-1]).T @ g.reshape(-1, g.shape[-1])
            else:
                db = fitted(np.swapaxes(a, -1, -2) @ g, b.shape)
            return (None if da is None else fitted(da, a.shape)), db

        return Tensor(a @ b, (self, other), flow)

    __radd__ = __add__
    __rmul__ = __mul__

    def __neg__(self):
        return self * -1.0

    def __sub__(self, other):
        other = wrap(other)
        return Tensor(self.data - other.data, (self, other), lambda g: (fitted(g, self.shape), fitted(-g, other.shape)))

    def __rsub__(self, other):
        return wrap(other) - self

    def __truediv__(self, other):
        other = wrap(other)
        return self * other.power(-1.0)

    def power(self, p: float):
        a = self.data
        return Tensor(a**p, (self,), lambda g: (g * p * a ** (p - 1),))

    def square(self):
        a = self.data
        return Tensor(a * a, (self,), lambda g: (2 * g * a,))

    def sum(self, axis=None, keepdims=False):
        shape = self.shape

        def flow(g):
            if axis is not None and not keepdims:
                g = np.expand_dims(g, axis)
            return (np.broadcast_to(g, shape).astype(self.data.dtype, copy=False),)

        return Tensor(self.data.sum(axis=axis, keepdims=keepdims), (self,), flow)

    def mean(self, axis=None, keepdims=False):
        out = self.sum(axis, keepdims)
        return out * (out.data.size / self.data.size)

    def reshape(self, *shape):
        old = self.shape
        return Tensor(self.data.reshape(*shape), (self,), lambda g: (g.reshape(old),))

    def swap(self, a: int = -1, b: int = -2):
        return Tensor(np.swapaxes(self.data, a, b), (self,), lambda g: (np.swapaxes(g, a, b),))

    def exp(self):
        out = np.exp(self.data)
        return Tensor(out, (self,), lambda g: (g * out,))

    def log(self):
        a = self.data
        return Tensor(np.log(a), (self,), lambda g: (g / a,))

    def tanh(self):
        out = np.tanh(self.data)
        return Tensor(out, (self,), lambda g: (g * (1 - out * out),))

    def sigmoid(self):
        out = 1 / (1 + np.exp(-np.clip(self.data, -60, 60)))
        return Tensor(out, (self,), lambda g: (g * out * (1 - out),))

    def relu(self):
        on = self.data > 0
        return Tensor(self.data * on, (self,), lambda g: (g * on,))

    def gelu(self):
        a = self.data
        # products, as general powers cost many times more
        square = a * a
        inner = np.tanh(0.7978845608 * a * (1 + 0.044715 * square))

        def flow(g):
            slope = 0.5 * (1 + inner) + 0.5 * a * (1 - inner * inner) * 0.7978845608 * (1 + 3 * 0.044715 * square)
            return (g * slope,)

        return Tensor(0.5 * a * (1 + inner), (self,), flow)

    def softmax(self):
        out = np.exp(self.data - self.data.max(axis=-1, keepdims=True))
        out /= row_sum(out)
        return Tensor(out, (self,), lambda g: (out * (g - row_dot(g, out)),))

    def log_softmax(self):
        shifted = self.data - self.data.max(axis=-1, keepdims=True)
        out = shifted - np.log(np.exp(shifted).sum(axis=-1, keepdims=True))
        return Tensor(out, (self,), lambda g: (g - np.exp(out) * g.sum(axis=-1, keepdims=True),))

    def norm(self, eps: float = 1e-5):
        """Zero mean and unit variance over the last axis."""
        a = self.data
        centred = a - a.mean(axis=-1, keepdims=True)
        scale = 1 / np.sqrt((centred**2).mean(axis=-1, keepdims=True) + eps)
        out = centred * scale

        def flow(g):
            return (scale * (g - g.mean(axis=-1, keepdims=True) - out * (g * out).mean(axis=-1, keepdims=True)),)

        return Tensor(out, (self,), flow)

    def __getitem__(self, key):
        a = self.data

        def flow(g):
            out = np.zeros_like(a)
            simple = all(isinstance(k, (int, slice, type(None), type(Ellipsis))) for k in (key if isinstance(key, tuple) else (key,)))
            if simple:
                out[key] = g
            else:
                np.add.at(out, key, g)
            return (out,)

        return Tensor(a[key], (self,), flow)

    def where(self, on: np.ndarray, other: "Tensor") -> "Tensor":
        """This tensor where ``on``, ``other`` elsewhere."""
        other = wrap(other)
        out = np.where(on, self.data, other.data)
        return Tensor(out, (self, other), lambda g: (fitted(np.where(on, g, 0), self.shape), fitted(np.where(on, 0, g), other.shape)))


def wrap(x) -> Tensor:
    return x if isinstance(x, Tensor) else Tensor(np.asarray(x))


def concat(parts: Sequence[Tensor], axis: int = -1) -> Tensor:
    cuts = np.cumsum([p.shape[axis] for p in parts])[:-1]
    return Tensor(np.concatenate([p.data for p in parts], axis=axis), parts, lambda g: tuple(np.split(g, cuts, axis=axis)))


def stack(parts: Sequence[Tensor], axis: int = 0) -> Tensor:
    return Tensor(np.stack([p.data for p in parts], axis=axis), parts, lambda g: tuple(np.moveaxis(g, axis, 0)))


def turned(x: Tensor, factor: float) -> Tensor:
    """The same values; what flows back is multiplied by ``factor``, and nothing flows for 0."""
    return x.detach() if factor == 0 else x if factor == 1 else Tensor(x.data, (x,), lambda g: (g * factor,))


def linear_map(x: Tensor, forward: Callable[[np.ndarray], np.ndarray], transposed: Callable[[np.ndarray], np.ndarray]) -> Tensor:
    """A fixed linear map of an array and its transpose for the gradient."""
    return Tensor(forward(x.data), (x,), lambda g: (transposed(g),))


def _flat(a: np.ndarray) -> np.ndarray:
    return a.reshape(-1, a.shape[-1])


def _total(rows: np.ndarray) -> np.ndarray:
    """Sums over the rows of a matrix, by a product as short rows are slow to reduce."""
    return np.ones(len(rows), rows.dtype) @ rows


def row_sum(a: np.ndarray) -> np.ndarray:
    """Sums over the last axis, which stays with one place."""
    return a @ np.ones((a.shape[-1], 1), a.dtype)


def row_dot(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Products of the last axes of two arrays, which stay with one place."""
    return np.einsum("...i,...i->...", a, b)[..., None]


def affine(x: Tensor, w: Tensor, b: Tensor) -> Tensor:
    """``x @ w + b`` for a matrix and a vector, as one record."""
    a = x.data
    # forward products go input by input, so that no score depends on what is scored beside it
    out = a @ w.data
    out += b.data

    def flow(g):
        rows = _flat(g)
        return (rows @ w.data.T).reshape(a.shape) if x.track else None, _flat(a).T @ rows if w.track else None, _total(rows) if b.track else None

    return Tensor(out, (x, w, b), flow)


#: Scores below this in size need no shift before the exponential.
SMALL_SCORE = 30.0


def _small(q: np.ndarray, k: np.ndarray, mask: np.ndarray | None) -> np.ndarray:
    """Inputs in which no product of a query and a key is large and every row has a key; other inputs have no say."""
    top = lambda a: row_dot(a, a).max(axis=(-2, -1), keepdims=True)
    small = top(q) * top(k) <= SMALL_SCORE**2
    return small if mask is None else small & ~(mask < 0).all(axis=-1, keepdims=True)


def _attended(q: np.ndarray, k: np.ndarray, v: np.ndarray, mask: np.ndarray | None) -> tuple[np.ndarray, Callable]:
    """Softmax attention of arrays, and what flows back to each of them; only the exponentials are kept."""
    scale = q.dtype.type(1 / np.sqrt(q.shape[-1]))
    scaled = q * scale
    w = scaled @ np.swapaxes(k, -1, -2)
    if mask is not None:
        w += mask
    small = _small(scaled, k, mask)
    if not small.all():
        w -= np.where(small, w.dtype.type(0), w.max(axis=-1, keepdims=True))
    np.exp(w, out=w)
    # rows are normalised after the product, where they are short
    share = 1 / row_sum(w)
    out = w @ v
    out *= share

    def flow(g):
        g = g * share
        d = g @ np.swapaxes(v, -1, -2)
        # the weights' mean of d is the product of g with the output
        d -= row_dot(g, out)
        d *= w
        return d @ k * scale, np.swapaxes(d, -1, -2) @ scaled, np.swapaxes(w, -1, -2) @ g

    return out, flow


def attend(q: Tensor, k: Tensor, v: Tensor, mask: np.ndarray | None = None) -> Tensor:
    """Softmax attention over the last but one axis, as one record."""
    out, flow = _attended(q.data, k.data, v.data, mask)
    return Tensor(out, (q, k, v), flow)


def attend_self(x: Tensor, maps: Sequence[Tensor], mask: np.ndarray | None = None) -> Tensor:
    """``attend`` of three affine maps of ``x``, as one record; ``maps`` are a matrix and a vector each."""
    a, n = x.data, maps[0].shape[1]
    w, b = np.concatenate([m.data for m in maps[::2]], axis=1), np.concatenate([m.data for m in maps[1::2]])
    z = a @ w
    z += b
    cuts = [np.s_[..., at : at + n] for at in (0, n, 2 * n)]
    out, back = _attended(*(z[c] for c in cuts), mask)

    def flow(g):
        dz = np.empty_like(z)
        for c, part in zip(cuts, back(g), strict=True):
            dz[c] = part
        rows = _flat(dz)
        dw, db = _flat(a).T @ rows, _total(rows)
        return (rows @ w.T).reshape(a.shape) if x.track else None, *(d[c] for c in cuts for d in (dw, db))

    return Tensor(out, (x, *maps), flow)


def normed(x: Tensor, gain: Tensor, bias: Tensor, eps: float = 1e-5) -> Tensor:
    """``norm`` of the last axis, stretched and moved, as one record."""
    a = x.data
    share = a.dtype.type(1 / a.shape[-1])
    n = a - row_sum(a) * share
    scale = 1 / np.sqrt(row_dot(n, n) * share + a.dtype.type(eps))
    n *= scale
    out = n * gain.data
    out += bias.data

    def flow(g):
        h = g * gain.data
        dx = n * (row_dot(h, n) * -share)
        dx += h
        dx -= row_sum(h) * share
        dx *= scale
        return dx, _total(_flat(g * n)), _total(_flat(g))

    return Tensor(out, (x, gain, bias), flow)


def recurrent(gates: Tensor, w: Tensor, b: Tensor, skip: int = 1) -> Tensor:
    """Hidden states (batch, steps, hidden) of a gated recurrent layer from its input's gates, as one record.

    A state follows from the one ``skip`` steps before, so ``skip`` steps are made at once.
    """
    x, (size, steps, _), n = gates.data, gates.shape, w.shape[0]
    h, r, z, c, inner = (np.empty((size, steps, n), x.dtype) for _ in range(5))
    before = np.zeros((size, steps, n), x.dtype)
    gate = lambda v: 1 / (1 + np.exp(-np.clip(v, -60, 60)))
    for t in range(0, steps, skip):
        on = slice(t, min(t + skip, steps))
        if t:
            before[:, on] = h[:, t - skip : t - skip + on.stop - t]
        gh = before[:, on] @ w.data + b.data
        both = gate(x[:, on, : 2 * n] + gh[..., : 2 * n])
        r[:, on], z[:, on], inner[:, on] = both[..., :n], both[..., n:], gh[..., 2 * n :]
        c[:, on] = np.tanh(x[:, on, 2 * n :] + r[:, on] * inner[:, on])
        h[:, on] = c[:, on] + z[:, on] * (before[:, on] - c[:, on])

    def flow(g):
        dh, dx, dg = np.array(g, dtype=x.dtype), np.empty_like(x), np.empty_like(x)
        for t in range((steps - 1) // skip * skip, -1, -skip):
            on = slice(t, min(t + skip, steps))
            d, at_r, at_z, at_c = dh[:, on], r[:, on], z[:, on], c[:, on]
            to_c = d * (1 - at_z) * (1 - at_c * at_c)
            dx[:, on, :n] = dg[:, on, :n] = to_c * inner[:, on] * at_r * (1 - at_r)
            dx[:, on, n : 2 * n] = dg[:, on, n : 2 * n] = d * (before[:, on] - at_c) * at_z * (1 - at_z)
            dx[:, on, 2 * n :], dg[:, on, 2 * n :] = to_c, to_c * at_r
            if t:
                dh[:, t - skip : t - skip + on.stop - t] += d * at_z + dg[:, on] @ w.data.T
        return dx, _flat(before).T @ _flat(dg), _flat(dg).sum(axis=0)

    return Tensor(h, (gates, w, b), flow)


def unfold(x: Tensor, width: int, dilation: int = 1) -> Tensor:
    """Same-length windows along axis 1: (batch, steps, channels) to (batch, steps, width * channels)."""
    a = x.data
    b, s, c = a.shape
    left = (width - 1) * dilation // 2
    right = (width - 1) * dilation - left
    padded = np.pad(a, ((0, 0), (left, right), (0, 0)))
    out = np.concatenate([padded[:, k * dilation : k * dilation + s] for k in range(width)], axis=-1)

    def flow(g):
        back = np.zeros_like(padded)
        for k in range(width):
            back[:, k * dilation : k * dilation + s] += g[..., k * c : (k + 1) * c]
        return (back[:, left : left + s],)

    return Tensor(out, (x,), flow)
