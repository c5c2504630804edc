"""Optimizers of the parameter table. A row's state travels with it, and only rows with a gradient move.

A step works on matrices: one row of the table, or one number of a dense parameter, for each row of the matrix.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np


@dataclass(frozen=True)
class SGD:
    """Steps against the gradient; no state."""

    lr: float = 0.1

    def width(self, dim: int) -> int:
        return 0

    def start(self, n: int, dim: int) -> np.ndarray:
        return np.zeros((n, self.width(dim)))

    def step(self, vec: np.ndarray, state: np.ndarray, grad: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        return vec - self.lr * grad, state


@dataclass(frozen=True)
class Adagrad(SGD):
    """Steps shrink with the mean squared gradients that a row has had: one number of state."""

    first: float = 1e-2

    def width(self, dim: int) -> int:
        return 1

    def start(self, n: int, dim: int) -> np.ndarray:
        return np.full((n, 1), self.first)

    def step(self, vec: np.ndarray, state: np.ndarray, grad: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        state = state + (grad * grad).mean(1, keepdims=True)
        return vec - self.lr * grad / np.sqrt(state), state


@dataclass(frozen=True)
class Adam(SGD):
    """Steps along running means of the gradient and its square, corrected for their start. The count of steps is a
    row's own, as rows move at different times."""

    b1: float = 0.9
    b2: float = 0.999
    eps: float = 1e-8

    def width(self, dim: int) -> int:
        return 2 * dim + 1

    def step(self, vec: np.ndarray, state: np.ndarray, grad: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        d = vec.shape[1]
        m = self.b1 * state[:, :d] + (1 - self.b1) * grad
        v = self.b2 * state[:, d : 2 * d] + (1 - self.b2) * grad * grad
        t = state[:, 2 * d :] + 1
        vec = vec - self.lr * (m / (1 - self.b1**t)) / (np.sqrt(v / (1 - self.b2**t)) + self.eps)
        return vec, np.concatenate([m, v, t], 1)


OPTIMIZERS = {"sgd": SGD, "adagrad": Adagrad, "adam": Adam}
