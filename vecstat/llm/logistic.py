"""A small weighted logistic fit for the driver: Newton steps with an L2 penalty on scaled features."""

from __future__ import annotations

import numpy as np


class Logistic:
    def __init__(self, x: np.ndarray, y: np.ndarray, weights: np.ndarray | None = None, l2: float = 1e-2, steps: int = 40):
        self.mean, self.scale = x.mean(0), x.std(0) + 1e-9
        a, w = self._design(x), np.ones(len(y)) if weights is None else weights
        self.beta = np.zeros(a.shape[1])
        ridge = l2 * np.eye(len(self.beta))
        ridge[0, 0] = 1e-6
        for _ in range(steps):
            p = self._logit(a)
            step = np.linalg.solve((a * (w * p * (1 - p))[:, None]).T @ a + ridge, a.T @ (w * (p - y)) + ridge @ self.beta)
            self.beta -= step
            if np.abs(step).max() < 1e-8:
                break

    def _design(self, x: np.ndarray) -> np.ndarray:
        return np.c_[np.ones(len(x)), np.clip((x - self.mean) / self.scale, -8, 8)]

    def _logit(self, a: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(a @ self.beta, -40, 40)))

    def __call__(self, x: np.ndarray) -> np.ndarray:
        return self._logit(self._design(x))


def prior_weights(y: np.ndarray, share_of_ones: float) -> np.ndarray:
    """Weights that give a sample the class shares of the whole."""
    ones = y.mean()
    return np.where(y == 1, share_of_ones / max(ones, 1e-9), (1 - share_of_ones) / max(1 - ones, 1e-9))
