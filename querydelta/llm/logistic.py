"""Logistic regression by iterated least squares on a bounded, given sample."""

from __future__ import annotations

import numpy as np


def fit(x: np.ndarray, y: np.ndarray, ridge: float = 1.0, steps: int = 30) -> np.ndarray:
    """Weights, the intercept last; the intercept isn't shrunk.  With no rows or one class, the
    intercept alone holds a smoothed rate."""
    n, k = x.shape
    x = np.hstack([x, np.ones((n, 1))])
    w = np.zeros(k + 1)
    rate = (y.sum() + 0.5) / (n + 1.0)
    w[-1] = np.log(rate / (1 - rate))
    if n == 0 or y.min() == y.max():
        return w
    penalty = np.full(k + 1, ridge)
    penalty[-1] = 1e-6
    for _ in range(steps):
        p = sigmoid(x @ w)
        curve = np.maximum(p * (1 - p), 1e-6)
        step = np.linalg.solve((x * curve[:, None]).T @ x + np.diag(penalty), x.T @ (y - p) - penalty * w)
        w += step * min(1.0, 4.0 / max(1e-9, np.abs(step).max()))
        if np.abs(step).max() < 1e-6:
            break
    return w


def sigmoid(z: np.ndarray) -> np.ndarray:
    return 1.0 / (1.0 + np.exp(-np.clip(z, -40, 40)))


def loss(x: np.ndarray, y: np.ndarray, w: np.ndarray) -> float:
    """Mean negative log-likelihood."""
    if not len(x):
        return 0.0
    p = np.clip(sigmoid(x @ w[:-1] + w[-1]), 1e-12, 1 - 1e-12)
    return float(-(y * np.log(p) + (1 - y) * np.log(1 - p)).mean())
