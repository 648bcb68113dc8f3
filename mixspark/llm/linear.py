"""Small linear models fitted at the driver on bounded samples: logistic regression by Newton steps."""

from __future__ import annotations

import numpy as np


def sigmoid(z: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(z, -40, 40)))


def logistic(x: np.ndarray, y: np.ndarray, *, ridge: float = 1.0, intercept: bool = True, rounds: int = 25) -> np.ndarray:
    """Weights (the intercept last) that maximise the penalised likelihood; a constant model where y has one class."""
    x = np.hstack([x, np.ones((len(x), 1))]) if intercept else x
    w = np.zeros(x.shape[1])
    if not len(y):
        return w
    if intercept and (y.min() == y.max()):
        w[-1] = 12.0 if y.max() else -12.0
        return w
    penalty = np.full(x.shape[1], ridge)
    if intercept:
        penalty[-1] = 1e-6
    for _ in range(rounds):
        p = sigmoid(x @ w)
        step = np.linalg.solve((x.T * np.maximum(p * (1 - p), 1e-9)) @ x + np.diag(penalty), x.T @ (y - p) - penalty * w)
        size = np.abs(step).max()
        w += step * min(1.0, 4.0 / max(size, 1e-12))
        if size < 1e-7:
            break
    return w


def predict(x: np.ndarray, w: np.ndarray) -> np.ndarray:
    return sigmoid(x @ w[:-1] + w[-1])
