"""Logistic regression on a bounded sample, in numpy."""

from __future__ import annotations

import numpy as np


def sigmoid(z: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(z, -35, 35)))


def fit_logistic(x: np.ndarray, y: np.ndarray, l2: float = 1e-3, steps: int = 150, balance: bool = True) -> np.ndarray:
    """Weights, the last one the intercept, by accelerated gradient steps. With one class alone only the intercept is set; with no rows, to no."""
    x = np.ascontiguousarray(x, np.float32)
    return _fit(lambda v: x @ v, lambda u: x.T @ u, x.shape[1], y, l2, steps, balance)


def fit_sparse(row: np.ndarray, column: np.ndarray, value: np.ndarray, columns: int, y: np.ndarray, l2: float = 1e-3, steps: int = 150) -> np.ndarray:
    """The same of a matrix given by its entries (row, column, value), which is never held whole; entries of one place add up."""
    value = value.astype(np.float32)
    times = lambda v: np.bincount(row, value * v[column], minlength=len(y)).astype(np.float32)
    back = lambda u: np.bincount(column, value * u[row], minlength=columns).astype(np.float32)
    return _fit(times, back, columns, y, l2, steps, True)


def _fit(times, back, d: int, y: np.ndarray, l2: float, steps: int, balance: bool) -> np.ndarray:
    n = len(y)
    if n == 0 or y.min() == y.max():
        w = np.zeros(d + 1, np.float32)
        w[-1] = 4 if n and y[0] else -4
        return w
    weight = np.where(y > 0, 0.5 / y.mean(), 0.5 / (1 - y.mean())) if balance else np.ones(n)
    weight = (weight / n).astype(np.float32)
    # The largest curvature, by power iteration, sets the step.
    v = np.ones(d + 1, np.float32) / np.sqrt(d + 1)
    for _ in range(12):
        u = weight * (times(v[:-1]) + v[-1])
        v = np.append(back(u), u.sum())
        top = float(np.linalg.norm(v)) or 1.0
        v = v / top
    rate = 1 / (0.25 * top * 1.1 + l2)
    w = np.zeros(d + 1, np.float32)
    ahead = w
    for k in range(steps):
        g = weight * (sigmoid(times(ahead[:-1]) + ahead[-1]) - y).astype(np.float32)
        grad = np.append(back(g) + l2 * ahead[:-1], g.sum())
        new = ahead - rate * grad
        ahead = new + (k / (k + 3)) * (new - w)
        w = new.astype(np.float32)
    return w


def predict(w: np.ndarray, x: np.ndarray) -> np.ndarray:
    return sigmoid(x @ w[:-1] + w[-1])
