"""Reverse-mode differentiation over NumPy arrays: as much as the neural matchers need.

A :class:`Tensor` keeps its value, what it was made of and how a gradient goes
back to that. ``backward`` walks the graph once, last made first. Values are in
double precision, so that gradients can be held against finite differences.
"""

from __future__ import annotations

from collections.abc import Callable

import numpy as np


def _shaped(grad: np.ndarray, shape: tuple[int, ...]) -> np.ndarray:
    """The gradient of a value that was broadcast to ``grad``'s shape."""
    while grad.ndim > len(shape):
        grad = grad.sum(axis=0)
    for k, n in enumerate(shape):
        if n == 1 and grad.shape[k] != 1:
            grad = grad.sum(axis=k, keepdims=True)
    return grad


class Tensor:
    __slots__ = ("value", "grad", "parents")

    def __init__(self, value, parents: tuple[tuple[Tensor, Callable], ...] = ()):
        self.value, self.grad, self.parents = np.asarray(value, float), None, parents

    def __add__(self, other) -> Tensor:
        other = other if isinstance(other, Tensor) else Tensor(other)
        return Tensor(self.value + other.value, ((self, lambda g: g), (other, lambda g: g)))

    def __sub__(self, other: Tensor) -> Tensor:
        return Tensor(self.value - other.value, ((self, lambda g: g), (other, lambda g: -g)))

    def __mul__(self, other) -> Tensor:
        other = other if isinstance(other, Tensor) else Tensor(other)
        return Tensor(self.value * other.value, ((self, lambda g: g * other.value), (other, lambda g: g * self.value)))

    def __matmul__(self, other: Tensor) -> Tensor:
        turned = lambda x: np.swapaxes(x, -1, -2)

        def right(g):
            if other.value.ndim == 2 and g.ndim > 2:
                return self.value.reshape(-1, self.value.shape[-1]).T @ g.reshape(-1, g.shape[-1])
            return turned(self.value) @ g

        return Tensor(self.value @ other.value, ((self, lambda g: g @ turned(other.value)), (other, right)))

    def __getitem__(self, at) -> Tensor:
        def back(g):
            out = np.zeros_like(self.value)
            out[at] = g
            return out

        return Tensor(self.value[at], ((self, back),))

    def turned(self) -> Tensor:
        return Tensor(np.swapaxes(self.value, -1, -2), ((self, lambda g: np.swapaxes(g, -1, -2)),))

    def abs(self) -> Tensor:
        return Tensor(np.abs(self.value), ((self, lambda g: g * np.sign(self.value)),))

    def relu(self) -> Tensor:
        return Tensor(np.maximum(self.value, 0), ((self, lambda g: g * (self.value > 0)),))

    def tanh(self) -> Tensor:
        y = np.tanh(self.value)
        return Tensor(y, ((self, lambda g: g * (1 - y * y)),))

    def sigmoid(self) -> Tensor:
        y = 1 / (1 + np.exp(-np.clip(self.value, -60, 60)))
        return Tensor(y, ((self, lambda g: g * y * (1 - y)),))

    def sum(self, axis: int) -> Tensor:
        return Tensor(self.value.sum(axis=axis), ((self, lambda g: np.broadcast_to(np.expand_dims(g, axis), self.value.shape)),))

    def softmax(self, mask: np.ndarray) -> Tensor:
        """Along the last axis, over the places where ``mask`` is 1; all zero where it is 0 throughout."""
        z = np.where(mask > 0, self.value, -np.inf)
        top = z.max(axis=-1, keepdims=True)
        e = np.exp(z - np.where(np.isfinite(top), top, 0)) * (mask > 0)
        y = e / np.maximum(e.sum(axis=-1, keepdims=True), 1e-300)
        return Tensor(y, ((self, lambda g: y * (g - (g * y).sum(axis=-1, keepdims=True))),))

    def rows(self, at: np.ndarray) -> Tensor:
        """The entries ``at`` of the first axis, an integer array of any shape."""

        def back(g):
            out = np.zeros_like(self.value)
            np.add.at(out, at, g)
            return out

        return Tensor(self.value[at], ((self, back),))

    def means(self, at: np.ndarray, starts: np.ndarray) -> Tensor:
        """Mean of the rows ``at[starts[k]:starts[k + 1]]`` for each k; none may be empty."""
        sizes = np.diff(np.append(starts, len(at)))[:, None]

        def back(g):
            out = np.zeros_like(self.value)
            np.add.at(out, at, np.repeat(g / sizes, sizes[:, 0], axis=0))
            return out

        return Tensor(np.add.reduceat(self.value[at], starts, axis=0) / sizes, ((self, back),))

    def backward(self) -> None:
        order, seen, stack = [], set(), [(self, False)]
        while stack:
            node, done = stack.pop()
            if done:
                order.append(node)
            elif id(node) not in seen:
                seen.add(id(node))
                stack += [(node, True), *((p, False) for p, _ in node.parents)]
        self.grad = np.ones_like(self.value)
        for node in reversed(order):
            for parent, back in node.parents:
                g = _shaped(back(node.grad), parent.value.shape)
                parent.grad = g if parent.grad is None else parent.grad + g
            if node.parents:
                node.grad = None


def joined(parts: list[Tensor]) -> Tensor:
    """Side by side along the last axis."""
    ends = np.cumsum([p.value.shape[-1] for p in parts])
    spans = [slice(a, b) for a, b in zip([0, *ends[:-1]], ends)]
    return Tensor(np.concatenate([p.value for p in parts], axis=-1), tuple((p, lambda g, s=s: g[..., s]) for p, s in zip(parts, spans)))


def stacked(parts: list[Tensor]) -> Tensor:
    """Along a new second axis."""
    return Tensor(np.stack([p.value for p in parts], axis=1), tuple((p, lambda g, k=k: g[:, k]) for k, p in enumerate(parts)))


def cross_entropy(logits: Tensor, truth: np.ndarray, weights: np.ndarray) -> Tensor:
    """Weighted mean of the logistic loss."""
    z, total = logits.value, weights.sum()
    loss = np.maximum(z, 0) - z * truth + np.log1p(np.exp(-np.abs(z)))
    return Tensor((loss * weights).sum() / total, ((logits, lambda g: g * weights * (1 / (1 + np.exp(-np.clip(z, -60, 60))) - truth) / total),))


class Adam:
    def __init__(self, params: list[Tensor], rate: float = 3e-3):
        self.params, self.rate, self.turn = params, rate, 0
        self.first, self.second = ([np.zeros_like(p.value) for p in params] for _ in range(2))

    def step(self) -> None:
        self.turn += 1
        for p, m, v in zip(self.params, self.first, self.second):
            if p.grad is None:
                continue
            m += 0.1 * (p.grad - m)
            v += 0.001 * (p.grad * p.grad - v)
            p.value = p.value - self.rate * (m / (1 - 0.9**self.turn)) / (np.sqrt(v / (1 - 0.999**self.turn)) + 1e-8)
            p.grad = None
