"""Reverse-mode gradients over NumPy arrays, for the forward passes that run inside Arrow batches."""

from __future__ import annotations

from collections.abc import Callable

import numpy as np


def _unbroadcast(g: np.ndarray, shape: tuple[int, ...]) -> np.ndarray:
    while g.ndim > len(shape):
        g = g.sum(0)
    for k, n in enumerate(shape):
        if n == 1 and g.shape[k] != 1:
            g = g.sum(k, keepdims=True)
    return g


def _sum(x: np.ndarray, axis, keepdims: bool) -> np.ndarray:
    """NumPy's sum; over a short list of vectors, added one by one in the same order, which is faster."""
    if axis not in (-2, x.ndim - 2) or keepdims or x.ndim < 3 or not 0 < x.shape[-2] <= 32:
        return x.sum(axis, keepdims=keepdims)
    out = x[..., 0, :].copy()
    for k in range(1, x.shape[-2]):
        out += x[..., k, :]
    return out


class Tensor:
    """An array, what it came from, and after ``backward`` its gradient."""

    def __init__(self, data, parents: tuple = (), pull: Callable | None = None):
        self.data = np.asarray(data, np.float64)
        self.parents, self.pull, self.grad = parents, pull, None

    @property
    def shape(self):
        return self.data.shape

    def backward(self) -> None:
        order, seen, stack = [], set(), [(self, False)]
        while stack:
            t, done = stack.pop()
            if done:
                order.append(t)
            elif id(t) not in seen:
                seen.add(id(t))
                stack.append((t, True))
                stack += [(p, False) for p in t.parents]
        self.grad = np.ones_like(self.data)
        for t in reversed(order):
            if t.pull is not None and t.grad is not None:
                for p, g in zip(t.parents, t.pull(t.grad), strict=True):
                    if g is not None:
                        g = _unbroadcast(g, p.data.shape)
                        p.grad = g if p.grad is None else p.grad + g

    # what is no tensor has no gradient, which would be summed over all places that it was spread to
    def __add__(self, o):
        if not isinstance(o, Tensor):
            return Tensor(self.data + np.asarray(o), (self,), lambda g: (g,))
        return Tensor(self.data + o.data, (self, o), lambda g: (g, g))

    def __mul__(self, o):
        if not isinstance(o, Tensor):
            return Tensor(self.data * (o := np.asarray(o)), (self,), lambda g: (g * o,))
        return Tensor(self.data * o.data, (self, o), lambda g: (g * o.data, g * self.data))

    def __sub__(self, o):
        return self + (o * -1.0 if isinstance(o, Tensor) else -np.asarray(o))

    def __truediv__(self, o):
        if not isinstance(o, Tensor):
            return Tensor(self.data / (o := np.asarray(o)), (self,), lambda g: (g / o,))
        return Tensor(self.data / o.data, (self, o), lambda g: (g / o.data, -g * self.data / o.data**2))

    __radd__, __rmul__ = __add__, __mul__

    def __rsub__(self, o):
        return lift(o) - self

    def __neg__(self):
        return self * -1.0

    def __matmul__(self, o):
        def pull(g):
            return g @ np.swapaxes(o.data, -1, -2), (np.swapaxes(self.data, -1, -2) @ g) if o.data.ndim > 2 else self.data.reshape(-1, self.data.shape[-1]).T @ g.reshape(-1, g.shape[-1])

        return Tensor(self.data @ o.data, (self, o), pull)

    def sum(self, axis=None, keepdims=False):
        def pull(g):
            return (np.broadcast_to(g if keepdims or axis is None else np.expand_dims(g, axis), self.data.shape),)

        return Tensor(_sum(self.data, axis, keepdims), (self,), pull)

    def mean(self, axis=None, keepdims=False):
        n = self.data.size if axis is None else self.data.shape[axis]
        return self.sum(axis, keepdims) * (1.0 / max(n, 1))

    def reshape(self, *shape):
        return Tensor(self.data.reshape(*shape), (self,), lambda g: (g.reshape(self.data.shape),))

    def take(self, index):
        """Rows by an integer array of any shape."""

        def pull(g):
            return (_row_sums(index.ravel(), g.reshape(-1, self.data.shape[1]), len(self.data)),)

        return Tensor(self.data[index], (self,), pull)

    def swap(self):
        return Tensor(np.swapaxes(self.data, -1, -2), (self,), lambda g: (np.swapaxes(g, -1, -2),))


def _row_sums(at: np.ndarray, rows: np.ndarray, n: int) -> np.ndarray:
    """Sums of the rows that go to each of n places."""
    return np.stack([np.bincount(at, rows[:, d], n) for d in range(rows.shape[1])], 1)


class Bag:
    """Rows of a table in lists of any length, of which only the mean is taken, so that nothing is padded: the row of
    each place, and the list that it belongs to."""

    def __init__(self, table: Tensor, at: np.ndarray, owner: np.ndarray, n: int):
        self.table, self.at, self.owner, self.n = table, at, owner, n

    def mean(self) -> Tensor:
        size = np.maximum(np.bincount(self.owner, minlength=self.n), 1)[:, None]
        v = self.table.data

        def sums(places: np.ndarray, of: np.ndarray, rows: np.ndarray, n: int) -> np.ndarray:
            return np.stack([np.bincount(places, rows[of, d], n) for d in range(rows.shape[1])], 1)

        return Tensor(sums(self.owner, self.at, v, self.n) / size, (self.table,), lambda g: (sums(self.at, self.owner, g / size, len(v)),))


def lift(x) -> Tensor:
    return x if isinstance(x, Tensor) else Tensor(x)


def _map(x: Tensor, y: np.ndarray, slope: np.ndarray) -> Tensor:
    return Tensor(y, (x,), lambda g: (g * slope,))


def relu(x: Tensor) -> Tensor:
    return _map(x, np.maximum(x.data, 0), (x.data > 0).astype(float))


def leaky(x: Tensor, a: float = 0.2) -> Tensor:
    s = np.where(x.data > 0, 1.0, a)
    return _map(x, x.data * s, s)


def sigmoid(x: Tensor) -> Tensor:
    s = 1 / (1 + np.exp(-np.clip(x.data, -60, 60)))
    return _map(x, s, s * (1 - s))


def log(x: Tensor) -> Tensor:
    return _map(x, np.log(x.data), 1 / x.data)


def softplus(x: Tensor) -> Tensor:
    return _map(x, np.logaddexp(0, x.data), 1 / (1 + np.exp(-np.clip(x.data, -60, 60))))


def softmax(x: Tensor) -> Tensor:
    e = np.exp(x.data - x.data.max(-1, keepdims=True))
    p = e / e.sum(-1, keepdims=True)
    return Tensor(p, (x,), lambda g: (p * (g - (g * p).sum(-1, keepdims=True)),))


def logsumexp(x: Tensor) -> Tensor:
    m = x.data.max(-1, keepdims=True)
    e = np.exp(x.data - m)
    s = e.sum(-1, keepdims=True)
    return Tensor((np.log(s) + m)[..., 0], (x,), lambda g: (g[..., None] * e / s,))


def concat(xs: list[Tensor]) -> Tensor:
    cuts = np.cumsum([x.data.shape[-1] for x in xs])[:-1]
    return Tensor(np.concatenate([x.data for x in xs], -1), tuple(xs), lambda g: tuple(np.split(g, cuts, -1)))


def unit(x: Tensor, eps: float = 1e-8) -> Tensor:
    """Vectors of length one along the last axis."""
    n = np.sqrt((x.data**2).sum(-1, keepdims=True) + eps)
    y = x.data / n
    return Tensor(y, (x,), lambda g: ((g - y * (g * y).sum(-1, keepdims=True)) / n,))


def mlp(x: Tensor, dense: dict[str, Tensor], name: str, layers: int) -> Tensor:
    for k in range(layers):
        x = x @ dense[f"{name}.w{k}"] + dense[f"{name}.b{k}"]
        if k < layers - 1:
            x = relu(x)
    return x


def mlp_init(rng: np.random.Generator, name: str, sizes: list[int]) -> dict[str, np.ndarray]:
    out = {}
    for k, (a, b) in enumerate(zip(sizes[:-1], sizes[1:], strict=True)):
        out[f"{name}.w{k}"] = rng.normal(0, np.sqrt(2 / (a + b)), (a, b))
        out[f"{name}.b{k}"] = np.zeros(b)
    return out


def bce(z: Tensor, y: np.ndarray, weight: np.ndarray | None = None) -> Tensor:
    """Logistic loss on logits, mean over the batch."""
    loss = softplus(z) - z * y
    return (loss * weight).mean() if weight is not None else loss.mean()


def fm(fields: Tensor) -> Tensor:
    """Second-order interactions of field vectors (batch, fields, dim) by the square of their sum."""
    s = fields.sum(1)
    return ((s * s).sum(-1) - (fields * fields).sum(-1).sum(-1)) * 0.5
