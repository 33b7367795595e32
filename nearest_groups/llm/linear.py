"""Logistic regression on the driver over a bounded sample of feature rows."""

from __future__ import annotations

import numpy as np


#: Rows that a Newton step takes at a time, so the driver holds no second copy of the sample.
BLOCK = 1000


def fit(x: np.ndarray, y: np.ndarray, ridge: float = 1e-2, rounds: int = 30) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Weights (intercept first), means and deviations of the columns, by Newton steps. y may be soft, in 0..1."""
    blocks = range(0, len(x), BLOCK)
    mean = x.mean(0)
    dev = np.sqrt(sum(((x[i : i + BLOCK] - mean) ** 2).sum(0, dtype=float) for i in blocks) / len(x)).astype(mean.dtype) + 1e-9
    w = np.zeros(x.shape[1] + 1)
    for _ in range(rounds):
        square, slope = ridge * np.eye(len(w)), ridge * w
        for i in blocks:
            part = (x[i : i + BLOCK] - mean) / dev
            z = np.c_[np.ones(len(part)), part]
            p = 1 / (1 + np.exp(-np.clip(z @ w, -30, 30)))
            square += (z * (p * (1 - p))[:, None]).T @ z
            slope += z.T @ (p - y[i : i + BLOCK])
        step = np.linalg.solve(square, slope)
        w -= step
        if np.abs(step).max() < 1e-9:
            break
    return w, mean, dev


def predict(x: np.ndarray, model: tuple[np.ndarray, np.ndarray, np.ndarray]) -> np.ndarray:
    w, mean, dev = model
    return 1 / (1 + np.exp(-np.clip(w[0] + ((x - mean) / dev) @ w[1:], -30, 30)))
