"""Small dense and sparse linear models, fitted on bounded samples on the driver."""

from __future__ import annotations

import numpy as np


def sigmoid(z):
    return 1.0 / (1.0 + np.exp(-np.clip(z, -35, 35)))


def fit_logistic(x: np.ndarray, y: np.ndarray, ridge: float = 1.0, steps: int = 25, many: np.ndarray | None = None) -> np.ndarray:
    """Weights (bias last) of a ridge-regularised logistic model, by Newton steps on the whole matrix; ``many`` rows are alike."""
    many = np.ones(len(x)) if many is None else many
    x = np.hstack([x, np.ones((len(x), 1))])
    penalty = np.full(x.shape[1], ridge)
    penalty[-1] = 1e-6
    w = np.zeros(x.shape[1])
    for _ in range(steps):
        p = sigmoid(x @ w)
        slope = x.T @ (many * (p - y)) + penalty * w
        bend = (x * (many * (p * (1 - p)) + 1e-9)[:, None]).T @ x + np.diag(penalty)
        move = np.linalg.solve(bend, slope)
        w -= move
        if np.abs(move).max() < 1e-6:
            break
    return w


def predict(w: np.ndarray, x: np.ndarray) -> np.ndarray:
    return sigmoid(x @ w[:-1] + w[-1])
