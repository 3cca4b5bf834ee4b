"""A small reverse-mode differentiator over numpy arrays.

Every function takes arrays or ``Var`` nodes; without a ``Var`` among its arguments
it is plain numpy, so one forward definition serves scoring and training.
"""

from __future__ import annotations

import numpy as np


class Var:
    __slots__ = ("value", "grad", "parents")

    def __init__(self, value, parents=()):
        self.value, self.grad, self.parents = np.asarray(value, dtype=np.float64), None, parents

    __array_priority__ = 100

    def __add__(self, other):
        return add(self, other)

    __radd__ = __add__

    def __mul__(self, other):
        return mul(self, other)

    __rmul__ = __mul__

    def __sub__(self, other):
        return add(self, mul(other, -1.0))

    def __rsub__(self, other):
        return add(other, mul(self, -1.0))


def _v(x):
    return x.value if isinstance(x, Var) else x


def _node(value, *links):
    """links: (argument, function from output gradient to the argument's gradient)."""
    kept = [(a, g) for a, g in links if isinstance(a, Var)]
    return Var(value, kept) if kept else value


def _fit(grad, shape):
    """Sum a broadcast gradient back to the shape of its argument."""
    while grad.ndim > len(shape):
        grad = grad.sum(axis=0)
    for i, n in enumerate(shape):
        if n == 1 and grad.shape[i] != 1:
            grad = grad.sum(axis=i, keepdims=True)
    return grad


def add(a, b):
    x, y = _v(a), _v(b)
    return _node(x + y, (a, lambda g: _fit(g, np.shape(x))), (b, lambda g: _fit(g, np.shape(y))))


def mul(a, b):
    x, y = _v(a), _v(b)
    return _node(x * y, (a, lambda g: _fit(g * y, np.shape(x))), (b, lambda g: _fit(g * x, np.shape(y))))


def matmul(a, b):
    x, y = _v(a), _v(b)
    return _node(x @ y, (a, lambda g: g @ np.swapaxes(y, -1, -2)), (b, lambda g: _fit(np.swapaxes(x, -1, -2) @ g, np.shape(y))))


def relu(a):
    x = _v(a)
    return _node(np.maximum(x, 0.0), (a, lambda g: g * (x > 0)))


def tanh(a):
    y = np.tanh(_v(a))
    return _node(y, (a, lambda g: g * (1 - y * y)))


def sigmoid_value(x):
    return 0.5 * (1.0 + np.tanh(0.5 * x))


def softplus(a):
    x = _v(a)
    return _node(np.maximum(x, 0.0) + np.log1p(np.exp(-np.abs(x))), (a, lambda g: g * sigmoid_value(x)))


def absolute(a):
    x = _v(a)
    return _node(np.abs(x), (a, lambda g: g * np.sign(x)))


def total(a, axis=None):
    x = _v(a)

    def back(g):
        return np.broadcast_to(g if axis is None else np.expand_dims(g, axis), np.shape(x))

    return _node(x.sum(axis=axis), (a, back))


def norm(a, axis=-1, floor=1e-12):
    """Euclidean norm along an axis."""
    x = _v(a)
    y = np.sqrt((x * x).sum(axis=axis) + floor)
    return _node(y, (a, lambda g: np.expand_dims(g / y, axis) * x))


def gather(a, rows):
    x = _v(a)

    def back(g):
        out = np.zeros_like(x)
        np.add.at(out, rows, g)
        return out

    return _node(x[rows], (a, back))


def reshape(a, *shape):
    x = _v(a)
    return _node(np.reshape(x, shape), (a, lambda g: np.reshape(g, np.shape(x))))


def transpose(a, *axes):
    x = _v(a)
    return _node(np.transpose(x, axes), (a, lambda g: np.transpose(g, np.argsort(axes))))


def concat(parts, axis=-1):
    values = [_v(p) for p in parts]
    at = np.cumsum([v.shape[axis] for v in values])[:-1]
    return _node(
        np.concatenate(values, axis=axis),
        *[(p, lambda g, i=i: np.split(g, at, axis=axis)[i]) for i, p in enumerate(parts)],
    )


def maximum(parts):
    """Component-wise maximum of equally shaped arguments; ties go to the first."""
    values = np.stack([_v(p) for p in parts])
    who = values.argmax(axis=0)
    return _node(values.max(axis=0), *[(p, lambda g, i=i: g * (who == i)) for i, p in enumerate(parts)])


def backward(out: Var) -> None:
    """Fill ``grad`` of every node that ``out`` (a scalar) depends on."""
    order, seen, stack = [], set(), [(out, False)]
    while stack:
        node, ready = stack.pop()
        if ready:
            order.append(node)
        elif id(node) not in seen:
            seen.add(id(node))
            stack.append((node, True))
            stack.extend((p, False) for p, _ in node.parents)
    out.grad = np.ones_like(out.value)
    for node in reversed(order):
        for parent, back in node.parents:
            g = back(node.grad)
            parent.grad = g if parent.grad is None else parent.grad + g
