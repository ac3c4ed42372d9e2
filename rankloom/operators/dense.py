"""Learners over dense matrices with a label of -1 or 1, one against the rest: the rank-one dual
learner, its trace-norm and unconstrained kin, and the greedy primal scheme. Kernels for one
group of rows; matrices are small (8 x 8 here), so a spectral step is exact."""

from __future__ import annotations

import numpy as np

from . import spectra


def online(xs: np.ndarray, ys: np.ndarray, method: str, epochs: int = 1, c: float = 1.0, lam: float = 1.0) -> tuple[np.ndarray, int]:
    """(W, mistakes). Each mistake adds c * y * X to the accumulator; W is its leading pair
    (rank1), its singular values less ``lam`` (trace_norm), or the accumulator itself (free)."""
    g, w, wrong = np.zeros(xs.shape[1:]), np.zeros(xs.shape[1:]), 0
    for _ in range(epochs):
        for x, y in zip(xs, ys, strict=True):
            if y * float((w * x).sum()) > 0:
                continue
            wrong += 1
            g += c * y * x
            if method == "rank1":
                gain, u, v, _ = spectra.leading_pair(g)
                w = gain * np.outer(u, v)
            elif method == "trace_norm":
                w = spectra.shrink(g, lam)
            elif method == "free":
                w = g
            else:
                raise ValueError(f"unknown method {method!r}")
    return w, wrong


def greedy(xs: np.ndarray, ys: np.ndarray, steps: int = 4, rate: float = 0.1, c: float = 1.0) -> tuple[np.ndarray, int]:
    """Primal scheme: each step takes the leading pair of the whole batch's hinge gradient and
    adds it to W, whose rank grows by one a step at most. (W, margin violations at the end)."""
    w = np.zeros(xs.shape[1:])
    for _ in range(steps):
        short = ys * np.einsum("nij,ij->n", xs, w) < 1
        if not short.any():
            break
        gain, u, v, _ = spectra.leading_pair(c * np.einsum("n,nij->ij", ys[short], xs[short]))
        w = w + rate * gain * np.outer(u, v)
    return w, int((ys * np.einsum("nij,ij->n", xs, w) < 1).sum())


METHODS = ("rank1", "trace_norm", "free", "greedy")


def fit(xs: np.ndarray, ys: np.ndarray, method: str, epochs: int = 1) -> tuple[np.ndarray, int]:
    return greedy(xs, ys, steps=max(1, 4 * epochs)) if method == "greedy" else online(xs, ys, method, epochs)
