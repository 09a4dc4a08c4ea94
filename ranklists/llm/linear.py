"""Logistic regression on the driver over a bounded sample, with numpy."""
from __future__ import annotations

import numpy as np


def sigmoid(z: np.ndarray) -> np.ndarray:
    return 1.0 / (1.0 + np.exp(-np.clip(z, -35.0, 35.0)))


def fit_dense(x: np.ndarray, y: np.ndarray, ridge: float = 1.0, steps: int = 25) -> np.ndarray:
    """Newton steps; returns weights with the intercept last. Without both classes the
    intercept alone carries the smoothed rate."""
    x = np.column_stack([x, np.ones(len(x))])
    w = np.zeros(x.shape[1])
    if len(y) == 0 or y.min() == y.max():
        w[-1] = np.log((y.sum() + 0.5) / (len(y) - y.sum() + 0.5))
        return w
    penalty = np.full(x.shape[1], ridge)
    penalty[-1] = 1e-6
    for _ in range(steps):
        p = sigmoid(x @ w)
        grad = x.T @ (p - y) + penalty * w
        hess = (x * (p * (1 - p))[:, None]).T @ x + np.diag(penalty)
        step = np.linalg.solve(hess, grad)
        w -= step
        if np.abs(step).max() < 1e-8:
            break
    return w


def fit_sparse(rows: np.ndarray, cols: np.ndarray, n: int, d: int, extra: np.ndarray, y: np.ndarray,
               ridge: float = 0.1, steps: int = 300, rate: float = 0.3) -> tuple[np.ndarray, np.ndarray, float]:
    """Binary features as (row, column) pairs beside dense ``extra`` columns; full-gradient
    steps with per-weight rates. Returns sparse weights, extra weights, intercept."""
    w, v, b = np.zeros(d), np.zeros(extra.shape[1]), 0.0
    gw, gv, gb = np.full(d, 1e-8), np.full(extra.shape[1], 1e-8), 1e-8
    if n == 0:
        return w, v, b
    if y.min() == y.max():
        return w, v, float(np.log((y.sum() + 0.5) / (n - y.sum() + 0.5)))
    for _ in range(steps):
        z = np.bincount(rows, w[cols], n) + extra @ v + b
        e = (sigmoid(z) - y) / n
        dw = np.bincount(cols, e[rows], d) + ridge * w / n
        dv, db = extra.T @ e + ridge * v / n, e.sum()
        gw += dw * dw
        gv += dv * dv
        gb += db * db
        w -= rate * dw / np.sqrt(gw)
        v -= rate * dv / np.sqrt(gv)
        b -= rate * db / np.sqrt(gb)
    return w, v, float(b)
