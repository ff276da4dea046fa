"""What every trained detector offers: arrays in, scores out, parameters as bytes.

``x`` is (inputs, steps, features), ``keep`` marks the steps that are real.
"""

from __future__ import annotations

from abc import ABC, abstractmethod
from collections.abc import Callable

import numpy as np

from viewgap.nn.layers import Params
from viewgap.nn.optim import Adam


class Detector(ABC):
    """Base of the networks. Subclasses set ``params`` and implement ``loss`` and ``score``."""

    params: Params
    epochs: int = 1
    batch: int = 64
    rate: float = 1e-4

    @abstractmethod
    def score(self, x: np.ndarray, keep: np.ndarray) -> np.ndarray:
        """(inputs, steps) scores; higher is more anomalous."""

    def loss(self, x: np.ndarray, keep: np.ndarray, epoch: int = 0) -> float:
        """Run one batch forward and backward; gradients stay in the parameters."""
        raise NotImplementedError

    def prepare(self, x: np.ndarray, keep: np.ndarray) -> None:
        """Whatever must be known before the first step, such as centres."""

    def made_once(self, x: np.ndarray, keep: np.ndarray) -> tuple[np.ndarray, ...]:
        """Arrays by input that no step changes; each step is given its inputs' rows of them."""
        return ()

    def train_step(self, x: np.ndarray, keep: np.ndarray, adam: Adam, epoch: int, *made: np.ndarray) -> float:
        value = self.loss(x, keep, epoch, made=made) if made else self.loss(x, keep, epoch)
        adam.step()
        return value

    def fit(self, x: np.ndarray, keep: np.ndarray, seed: int = 0, after: Callable[[int, float], None] | None = None) -> list[float]:
        """Adam over shuffled batches; the loss of every step, which ``after`` is told of as it comes."""
        self.prepare(x, keep)
        adam, rng, trace, made = Adam(self.params, self.rate), np.random.default_rng(seed), [], self.made_once(x, keep)
        for epoch in range(self.epochs):
            order = rng.permutation(len(x))
            for at in range(0, len(order), self.batch):
                pick = order[at : at + self.batch]
                trace.append(self.train_step(x[pick], keep[pick], adam, epoch, *(a[pick] for a in made)))
                if after is not None:
                    after(len(trace) - 1, trace[-1])
        return trace

    def state(self) -> dict[str, np.ndarray]:
        return {k: v.data for k, v in self.params.items()}

    def load(self, state: dict[str, np.ndarray]) -> None:
        for k, v in state.items():
            self.params[k].data = v

    def flat(self) -> np.ndarray:
        """All parameters in one vector, by name."""
        return np.concatenate([self.params[k].data.ravel() for k in sorted(self.params)])

    def unflat(self, vector: np.ndarray) -> None:
        at = 0
        for k in sorted(self.params):
            p = self.params[k]
            p.data = vector[at : at + p.data.size].reshape(p.data.shape).astype(p.data.dtype)
            at += p.data.size
