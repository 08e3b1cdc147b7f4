"""Follow-the-regularised-leader with elastic-net penalties, for sparse rows.

Small training sets only (a bounded, documented sample), so it runs on the driver.
"""

from __future__ import annotations

import numpy as np


class Ftrl:
    """Per-coordinate FTRL-proximal for one or more output columns.

    ``kind`` "softmax" couples the columns (multinomial regression); "sigmoid" trains
    each on its own. The weights are a closed function of the accumulators z and n:
    zero where |z| <= l1, else shrunk by l2 and the root of n.
    """

    def __init__(self, width: int, columns: int, kind: str = "softmax", alpha: float = 0.3, beta: float = 1.0, l1: float = 0.5, l2: float = 0.5):
        self.kind, self.alpha, self.beta, self.l1, self.l2 = kind, alpha, beta, l1, l2
        self.z, self.n = np.zeros((width, columns)), np.zeros((width, columns))

    def weights(self, at=slice(None)) -> np.ndarray:
        z, n = self.z[at], self.n[at]
        shrunk = np.sign(z) * self.l1 - z
        return np.where(np.abs(z) <= self.l1, 0.0, shrunk / ((self.beta + np.sqrt(n)) / self.alpha + self.l2))

    def step(self, at: np.ndarray, x: np.ndarray, target: np.ndarray) -> None:
        w = self.weights(at)
        g = x[:, None] * (activate(x @ w, self.kind) - target)[None, :]
        n = self.n[at]
        grown = n + g * g
        self.z[at] += g - (np.sqrt(grown) - np.sqrt(n)) / self.alpha * w
        self.n[at] = grown

    def fit(self, rows: list[tuple[np.ndarray, np.ndarray]], targets: np.ndarray, epochs: int, seed: int = 7) -> Ftrl:
        order = np.random.default_rng(seed)
        for _ in range(epochs):
            for i in order.permutation(len(rows)):
                self.step(*rows[i], targets[i])
        return self


def activate(scores: np.ndarray, kind: str) -> np.ndarray:
    if kind == "softmax":
        e = np.exp(scores - scores.max(-1, keepdims=True))
        return e / e.sum(-1, keepdims=True)
    return 1 / (1 + np.exp(-np.clip(scores, -40, 40)))


def temperature(logits: np.ndarray, label: np.ndarray) -> float:
    """Temperature that minimises the loss of held-back rows, by golden section."""

    def loss(log_t: float) -> float:
        p = activate(logits / np.exp(log_t), "softmax")
        return -np.log(np.maximum(p[np.arange(len(label)), label], 1e-12)).mean()

    if not len(label):
        return 1.0
    low, high, golden = -3.0, 3.0, (5**0.5 - 1) / 2
    for _ in range(40):
        a, b = high - golden * (high - low), low + golden * (high - low)
        low, high = (low, b) if loss(a) < loss(b) else (a, high)
    return float(np.exp((low + high) / 2))
