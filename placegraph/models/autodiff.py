"""Reverse-mode differentiation over numpy arrays: just what the encoders need."""

from __future__ import annotations

import numpy as np


def _fit(g: np.ndarray, shape: tuple) -> np.ndarray:
    """Sum a gradient over the axes along which its value was spread."""
    while g.ndim > len(shape):
        g = g.sum(0)
    for i, n in enumerate(shape):
        if n == 1 and g.shape[i] != 1:
            g = g.sum(i, keepdims=True)
    return g


class Tensor:
    def __init__(self, value, parents=(), back=None):
        self.value = np.asarray(value, dtype=np.float64)
        self.parents, self.back, self.grad = parents, back, None

    @property
    def shape(self):
        return self.value.shape

    def __add__(self, o):
        o = lift(o)
        return Tensor(self.value + o.value, (self, o), lambda g: (_fit(g, self.shape), _fit(g, o.shape)))

    __radd__ = __add__

    def __neg__(self):
        return self * -1.0

    def __sub__(self, o):
        return self + -lift(o)

    def __mul__(self, o):
        o = lift(o)
        return Tensor(self.value * o.value, (self, o), lambda g: (_fit(g * o.value, self.shape), _fit(g * self.value, o.shape)))

    __rmul__ = __mul__

    def __matmul__(self, o):
        o = lift(o)

        def back(g):
            right = np.swapaxes(o.value, -1, -2)
            left = np.swapaxes(self.value, -1, -2)
            return _fit(g @ right, self.shape), _fit(left @ g, o.shape)

        return Tensor(self.value @ o.value, (self, o), back)

    def swap(self):
        return Tensor(np.swapaxes(self.value, -1, -2), (self,), lambda g: (np.swapaxes(g, -1, -2),))

    def tanh(self):
        y = np.tanh(self.value)
        return Tensor(y, (self,), lambda g: (g * (1 - y * y),))

    def relu(self):
        return Tensor(np.maximum(self.value, 0), (self,), lambda g: (g * (self.value > 0),))

    def sigmoid(self):
        y = 1 / (1 + np.exp(-np.clip(self.value, -60, 60)))
        return Tensor(y, (self,), lambda g: (g * y * (1 - y),))

    def sqrt(self):
        y = np.sqrt(self.value)
        return Tensor(y, (self,), lambda g: (g / (2 * np.maximum(y, 1e-12)),))

    def softmax(self, axis=-1):
        e = np.exp(self.value - self.value.max(axis, keepdims=True))
        y = e / e.sum(axis, keepdims=True)
        return Tensor(y, (self,), lambda g: (y * (g - (g * y).sum(axis, keepdims=True)),))

    def sum(self, axis, keepdims=False):
        def back(g):
            return (np.broadcast_to(g if keepdims else np.expand_dims(g, axis), self.shape),)

        return Tensor(self.value.sum(axis, keepdims=keepdims), (self,), back)

    def max(self, axis):
        y = self.value.max(axis, keepdims=True)
        hit = self.value == y
        return Tensor(y.squeeze(axis), (self,), lambda g: (np.expand_dims(g, axis) * hit / hit.sum(axis, keepdims=True),))

    def reshape(self, *shape):
        return Tensor(self.value.reshape(shape), (self,), lambda g: (g.reshape(self.shape),))

    def __getitem__(self, at):
        def back(g):
            out = np.zeros_like(self.value)
            np.add.at(out, at, g)
            return (out,)

        return Tensor(self.value[at], (self,), back)

    def backward(self) -> None:
        order, seen = [], set()

        def visit(t):
            stack = [(t, False)]
            while stack:
                node, done = stack.pop()
                if done:
                    order.append(node)
                elif id(node) not in seen:
                    seen.add(id(node))
                    stack.append((node, True))
                    stack += [(p, False) for p in node.parents]

        visit(self)
        self.grad = np.ones_like(self.value)
        for node in reversed(order):
            if node.back is None or node.grad is None:
                continue
            for parent, g in zip(node.parents, node.back(node.grad), strict=True):
                parent.grad = g if parent.grad is None else parent.grad + g


def lift(x) -> Tensor:
    return x if isinstance(x, Tensor) else Tensor(x)


def concat(parts, axis=-1) -> Tensor:
    parts = [lift(p) for p in parts]
    cuts = np.cumsum([p.shape[axis] for p in parts])[:-1]
    return Tensor(np.concatenate([p.value for p in parts], axis), tuple(parts), lambda g: tuple(np.split(g, cuts, axis)))


def cross_entropy(logits: Tensor, label: np.ndarray, weight: np.ndarray | None = None) -> Tensor:
    """Summed loss over rows, optionally weighted by row."""
    weight = np.ones(len(label)) if weight is None else weight
    e = np.exp(logits.value - logits.value.max(-1, keepdims=True))
    p = e / e.sum(-1, keepdims=True)
    rows = np.arange(len(label))
    loss = -(weight * np.log(np.maximum(p[rows, label], 1e-300))).sum()

    def back(g):
        d = p.copy()
        d[rows, label] -= 1
        return (g * d * weight[:, None],)

    return Tensor(loss, (logits,), back)
