"""Small dense linear models in numpy, for bounded training samples on the driver."""

from __future__ import annotations

import numpy as np


def logistic(x: np.ndarray, y: np.ndarray, weight: np.ndarray | None = None, ridge: float = 1.0, rounds: int = 25) -> np.ndarray:
    """Coefficients (last: intercept) of ridge logistic regression by damped Newton steps; the intercept is free."""
    xb = np.c_[x, np.ones(len(x))]
    w, c = np.zeros(xb.shape[1]), np.ones(len(x)) if weight is None else weight
    pen = np.full(xb.shape[1], ridge)
    pen[-1] = 1e-6
    for _ in range(rounds):
        p = sigmoid(xb @ w)
        grad = xb.T @ (c * (p - y)) + pen * w
        h = (xb * (c * np.maximum(p * (1 - p), 1e-5))[:, None]).T @ xb + np.diag(pen)
        step = np.linalg.solve(h, grad)
        w -= step * min(1.0, 5.0 / max(np.abs(step).max(), 1e-12))
        if np.abs(step).max() < 1e-6:
            break
    return w


def hinge_svm(x: np.ndarray, y: np.ndarray, ridge: float = 1.0, rounds: int = 30) -> np.ndarray:
    """Coefficients (last: intercept) of a linear SVM with squared hinge loss, classes weighted to balance; ``y`` is 0 or 1."""
    xb, s = np.c_[x, np.ones(len(x))], 2.0 * y - 1
    c = np.where(y > 0, 0.5 / max(y.mean(), 1e-9), 0.5 / max(1 - y.mean(), 1e-9))
    w, pen = np.zeros(xb.shape[1]), np.full(xb.shape[1], ridge)
    pen[-1] = 1e-6
    for _ in range(rounds):
        active = s * (xb @ w) < 1
        if not active.any():
            break
        xa, ca = xb[active], c[active]
        new = np.linalg.solve((xa * ca[:, None]).T @ xa + np.diag(pen), xa.T @ (ca * s[active]))
        if np.abs(new - w).max() < 1e-8:
            break
        w = new
    return w


def raw(x: np.ndarray, w: np.ndarray) -> np.ndarray:
    return x @ w[:-1] + w[-1]


def sigmoid(z: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(z, -60, 60)))


def folds(n: int, k: int = 5) -> np.ndarray:
    return np.arange(n) % k


class Scale:
    """Column means and deviations of a training sample."""

    def __init__(self, x: np.ndarray):
        self.mean, dev = x.mean(axis=0), x.std(axis=0)
        self.dev = np.where(dev > 1e-9, dev, 1.0)

    def __call__(self, x: np.ndarray) -> np.ndarray:
        return np.clip((x - self.mean) / self.dev, -8, 8)
