"""Adam over a parameter dictionary."""

from __future__ import annotations

import numpy as np

from viewgap.nn.tensor import Tensor


class Adam:
    def __init__(self, params: dict[str, Tensor], rate: float = 1e-4, beta1: float = 0.9, beta2: float = 0.999, eps: float = 1e-8):
        self.params, self.rate, self.b1, self.b2, self.eps, self.n = params, rate, beta1, beta2, eps, 0
        self.m = {k: np.zeros_like(v.data) for k, v in params.items()}
        self.v = {k: np.zeros_like(v.data) for k, v in params.items()}
        self._moved: tuple[str, ...] = ()

    def _moments(self, names: tuple[str, ...]) -> None:
        """Lay the moments of ``names`` side by side; the entries by name become views of them."""
        if names != self._moved:
            self._moved, self._flat = names, []
            for part in (self.m, self.v):
                self._flat.append(np.concatenate([part[k].ravel() for k in names]))
                self._views(self._flat[-1], names, part.__setitem__)

    def _views(self, flat: np.ndarray, names: tuple[str, ...], put) -> None:
        at = 0
        for k in names:
            data = self.params[k].data
            put(k, flat[at : at + data.size].reshape(data.shape))
            at += data.size

    def step(self, names: set[str] | None = None) -> None:
        """Apply the gradients at hand, of ``names`` only if given, and clear all."""
        self.n += 1
        found = {}
        for k, p in self.params.items():
            g, p.grad = p.grad, None
            if g is not None and (names is None or k in names):
                found[k] = g
        if not found:
            return
        # all parameters are one vector here, as a network has many small ones
        moved = tuple(found)
        self._moments(moved)
        m, v = self._flat
        g = np.concatenate([part.ravel() for part in found.values()])
        m *= self.b1
        m += (1 - self.b1) * g
        v *= self.b2
        v += (1 - self.b2) * g * g
        far = np.sqrt(v / (1 - self.b2**self.n))
        far += self.eps
        change = m / (1 - self.b1**self.n)
        change *= self.rate
        change /= far
        data = np.concatenate([self.params[k].data.ravel() for k in moved]) - change

        def put(k, value):
            self.params[k].data = value.astype(self.params[k].data.dtype, copy=False)

        self._views(data, moved, put)


def gradients(params: dict[str, Tensor]) -> dict[str, np.ndarray]:
    """The gradients at hand, cleared; zeros where there are none."""
    out = {}
    for k, p in params.items():
        out[k] = np.zeros_like(p.data) if p.grad is None else p.grad
        p.grad = None
    return out
