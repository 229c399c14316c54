"""Logistic regression, calibration and small measures in numpy; models are small, samples bounded by their callers."""

from __future__ import annotations

import numpy as np


def sigmoid(x: np.ndarray) -> np.ndarray:
    return 1.0 / (1.0 + np.exp(-np.clip(x, -40, 40)))


def fit_logistic(x: np.ndarray, y: np.ndarray, ridge: float = 1.0, weight: np.ndarray | None = None, steps: int = 200) -> tuple[np.ndarray, float]:
    """Weights and bias for targets in [0, 1], by gradient steps with momentum on the penalized mean loss."""
    n, d = x.shape
    if not n:
        return np.zeros(d), 0.0
    kind = x.dtype  # all products stay in it: mixing kinds would copy x in each step
    weight = np.ones(n, kind) if weight is None else weight.astype(kind)
    y = y.astype(kind)
    total = max(1e-9, float(weight.sum()))
    w, b, vw, vb = np.zeros(d, kind), 0.0, np.zeros(d, kind), 0.0
    share = float(np.clip((weight * y).sum() / total, 1e-4, 1 - 1e-4))
    b = float(np.log(share / (1 - share)))
    rate = 4.0 / max(1.0, float(np.einsum('ij,ij->', x, x) / n) + 1.0)
    for _ in range(steps):
        error = ((sigmoid(x @ w + kind.type(b)) - y) * weight / kind.type(total)).astype(kind)
        vw = (0.9 * vw - rate * (error @ x + kind.type(ridge / n) * w)).astype(kind)
        vb = 0.9 * vb - rate * float(error.sum())
        w, b = w + vw, b + vb
    return w, b


def fit_platt(score: np.ndarray, y: np.ndarray, weight: np.ndarray | None = None) -> tuple[float, float]:
    """Slope and offset that turn scores into log-odds, by Newton steps on smoothed targets."""
    positive, negative = float(y.sum()), float(len(y) - y.sum())
    if not positive or not negative:
        return 1.0, 0.0
    target = np.where(y > 0.5, (positive + 1) / (positive + 2), 1 / (negative + 2))
    weight = np.ones(len(y)) if weight is None else weight
    centre, scale = float(np.mean(score)), float(np.std(score)) or 1.0
    z = (score - centre) / scale

    def loss(a: float, b: float) -> float:
        x = a * z + b
        return float((weight * (np.logaddexp(0, x) - target * x)).sum()) + 5e-4 * (a * a + b * b)

    a, b = 1.0, float(np.log(positive / negative))
    for _ in range(60):
        p = sigmoid(a * z + b)
        g = weight * (p - target)
        h = weight * np.maximum(p * (1 - p), 1e-6)
        grad = np.array([(g * z).sum() + 1e-3 * a, g.sum() + 1e-3 * b])
        hess = np.array([[(h * z * z).sum() + 1e-3, (h * z).sum()], [(h * z).sum(), h.sum() + 1e-3]])
        step, now, size = np.linalg.solve(hess, grad), loss(a, b), 1.0
        while size > 1e-6 and loss(a - size * step[0], b - size * step[1]) > now:
            size /= 2  # a full step may overshoot where classes hardly overlap
        a, b = a - size * step[0], b - size * step[1]
        if size * np.abs(step).max() < 1e-7:
            break
    return a / scale, b - a * centre / scale


def auc(score: np.ndarray, y: np.ndarray) -> float:
    """Area under the ROC curve, ties counting half."""
    values, inverse, counts = np.unique(score, return_inverse=True, return_counts=True)
    middle = np.cumsum(counts) - (counts - 1) / 2
    ranks = middle[inverse]
    p = y > 0.5
    n, m = int(p.sum()), int((~p).sum())
    return float((ranks[p].sum() - n * (n + 1) / 2) / (n * m)) if n and m else float("nan")
