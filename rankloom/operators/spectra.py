"""Dense spectral mathematics: norms, leading pairs, bounds. Small matrices only; the Spark
operators apply these to blocks, which have as many rows as there are labels."""

from __future__ import annotations

import numpy as np


def leading_pair(m: np.ndarray) -> tuple[float, np.ndarray, np.ndarray, bool]:
    """(sigma1, u, v, whether sigma1 exceeds sigma2), by full SVD."""
    u, s, vt = np.linalg.svd(m)
    gap = len(s) < 2 or s[0] - s[1] > 1e-9 * max(s[0], 1.0)
    return float(s[0]), u[:, 0], vt[0], bool(gap and s[0] > 0)


def power(m: np.ndarray, init: str | np.ndarray = "constant", steps: int = 4, side: str = "both", tol: float = 0.0, seed: int = 0) -> tuple[np.ndarray, np.ndarray, float, int]:
    """Unit-norm power iteration from the right vector. side "both" alternates left <- M right and
    right <- M' left; "left" iterates M M' on the left vector, "right" M' M on the right one (each
    Gram matrix on the side whose dimension it has)."""
    rows, cols = m.shape
    if isinstance(init, np.ndarray):
        v = init / np.linalg.norm(init)
    elif init == "random":
        v = np.random.default_rng(seed).normal(size=cols)
        v /= np.linalg.norm(v)
    else:
        v = np.ones(cols) / np.sqrt(cols)
    unit = lambda x: x / max(np.linalg.norm(x), 1e-300)
    u, done = unit(m @ v), 0
    for _ in range(steps):
        old = v
        if side == "left":
            u = unit(m @ (m.T @ u))
            v = unit(m.T @ u)
        elif side == "right":
            v = unit(m.T @ (m @ v))
            u = unit(m @ v)
        else:
            u = unit(m @ v)
            v = unit(m.T @ u)
        done += 1
        if tol and np.linalg.norm(v - old) < tol:
            break
    return u, v, float(u @ m @ v), done


def subspace(m: np.ndarray, k: int, steps: int = 50, seed: int = 0) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Leading k triples by orthogonal iteration."""
    v = np.linalg.qr(np.random.default_rng(seed).normal(size=(m.shape[1], k)))[0]
    for _ in range(steps):
        u = np.linalg.qr(m @ v)[0]
        v = np.linalg.qr(m.T @ u)[0]
    a, s, bt = np.linalg.svd(u.T @ m @ v)
    return u @ a, s, v @ bt.T


def schatten(m: np.ndarray, p: float) -> float:
    s = np.linalg.svd(m, compute_uv=False)
    return float(s.max()) if np.isinf(p) else float((s**p).sum() ** (1 / p))


def ky_fan(m: np.ndarray, k: int) -> float:
    return float(np.linalg.svd(m, compute_uv=False)[:k].sum())


def conjugate(m: np.ndarray, k: int = 1) -> float:
    """Half the sum of the k largest squared singular values: the conjugate of half the squared
    Frobenius norm under a rank limit of k."""
    return float((np.linalg.svd(m, compute_uv=False)[:k] ** 2).sum() / 2)


def conjugate_gradient(m: np.ndarray, k: int = 1) -> np.ndarray:
    u, s, vt = np.linalg.svd(m, full_matrices=False)
    return (u[:, :k] * s[:k]) @ vt[:k]


def schatten_gradient(m: np.ndarray, p: float) -> np.ndarray:
    """Gradient of half the squared Schatten-p norm, finite p >= 2."""
    u, s, vt = np.linalg.svd(m, full_matrices=False)
    norm = max(float((s**p).sum() ** (1 / p)), 1e-300)
    return (u * (s ** (p - 1) * norm ** (2 - p))) @ vt


def sigma_hessian(m: np.ndarray, d: int = 0) -> np.ndarray:
    """Second derivative of the d-th singular value over the row-major entries of m."""
    u, s, vt = np.linalg.svd(m)
    v, (rows, cols), k = vt.T, m.shape, min(m.shape)
    sd, out = s[d], np.zeros((m.size, m.size))
    for i in range(rows):
        for j in range(cols):
            if i == d and j == d:
                continue
            if i == d:
                if j >= k:
                    e = np.outer(u[:, d], v[:, j]).ravel()
                    out += np.outer(e, e) / sd
                continue
            if j == d:
                if i >= k:
                    e = np.outer(u[:, i], v[:, d]).ravel()
                    out += np.outer(e, e) / sd
                continue
    for i in range(k):
        if i == d:
            continue
        a, b = np.outer(u[:, d], v[:, i]).ravel(), np.outer(u[:, i], v[:, d]).ravel()
        w = sd**2 - s[i] ** 2
        out += (sd * (np.outer(a, a) + np.outer(b, b)) + s[i] * (np.outer(a, b) + np.outer(b, a))) / w
    return out


def worst_ratio(g: np.ndarray, e: np.ndarray, grid: int = 21) -> float:
    """Largest ratio of the two leading singular values on the way from g to g + e."""
    ratio = 0.0
    for t in np.linspace(0, 1, grid):
        s = np.linalg.svd(g + t * e, compute_uv=False)
        ratio = max(ratio, s[1] / s[0] if len(s) > 1 and s[0] > 0 else 0.0)
    return float(ratio)


def second_order_bound(g: np.ndarray, e: np.ndarray, grid: int = 21) -> tuple[float, float, bool]:
    """(value of half sigma1 squared at g + e, upper bound, premise): the bound is the value and
    linear term at g plus 2 l |e|^2 / (1 - ratio), the ratio of the two leading singular values at
    its worst on the way from g to g + e; l is the smaller side."""
    f = lambda x: conjugate(x)
    ratio = worst_ratio(g, e, grid)
    ok = ratio < 1 - 1e-9
    linear = float((conjugate_gradient(g) * e).sum())
    bound = f(g) + linear + 2 * min(g.shape) * float((e**2).sum()) / (1 - ratio) if ok else float("inf")
    return f(g + e), bound, ok


def ratio_bound(ds: list[np.ndarray], margin: float) -> tuple[float | None, bool]:
    """(M2 - margin) / margin over mistake matrices, M1 = max sigma1, M2 = max (sigma1 + sigma2);
    None unless M2 > margin > M2 / 2 and M1 > M2 / 2."""
    sv = [np.linalg.svd(d, compute_uv=False) for d in ds]
    m1, m2 = max(s[0] for s in sv), max(s[:2].sum() for s in sv)
    ok = m2 > margin > m2 / 2 and m1 > m2 / 2
    return ((m2 - margin) / margin if ok else None), bool(ok)


def regret_bound(u_sq: float, c: float, n: int, l: int, d_sq: list[float], ratios: list[float | None]) -> float:
    """|U|^2 / (2 c N) + 2 l c / N * sum |D|^2 / (1 - ratio); infinite where a ratio has no premise."""
    total = 0.0
    for d, r in zip(d_sq, ratios, strict=True):
        if r is None or r >= 1:
            return float("inf")
        total += d / (1 - r)
    return u_sq / (2 * c * n) + 2 * l * c / n * total


def trace_norm_margin(ds: list[np.ndarray], iterations: int = 2000, rate: float = 0.05) -> tuple[float, float]:
    """(trace norm, margin) of a small-trace-norm matrix with all inner products >= 1, by projected
    subgradient ascent of the margin over the unit trace-norm ball; margin = 1 / trace norm."""
    w = sum(ds) / len(ds)
    w /= max(np.linalg.svd(w, compute_uv=False).sum(), 1e-300)
    best, kept = -np.inf, w
    for i in range(iterations):
        inner = [float((w * d).sum()) for d in ds]
        j = int(np.argmin(inner))
        if inner[j] > best:
            best, kept = inner[j], w
        u, s, vt = np.linalg.svd(w + rate / np.sqrt(i + 1) * ds[j], full_matrices=False)
        if s.sum() > 1:
            order = np.cumsum(s) - 1
            k = np.flatnonzero(s - order / np.arange(1, len(s) + 1) > 0).max()
            s = np.maximum(s - order[k] / (k + 1), 0)
        w = (u * s) @ vt
    return (1 / best if best > 0 else float("inf")), best


def shrink(m: np.ndarray, lam: float) -> np.ndarray:
    """Singular-value soft threshold (trace-norm proximal step)."""
    u, s, vt = np.linalg.svd(m, full_matrices=False)
    return (u * np.maximum(s - lam, 0)) @ vt


def smoothness_bound(g: np.ndarray, e: np.ndarray, p: float) -> tuple[float, float]:
    """(half the squared Schatten-p norm at g + e, its bound by strong smoothness): value and
    linear term at g plus |e|^2 / (2 (q - 1)) in the dual norm q, finite p >= 2."""
    q = p / (p - 1)
    linear = float((schatten_gradient(g, p) * e).sum())
    return schatten(g + e, p) ** 2 / 2, schatten(g, p) ** 2 / 2 + linear + schatten(e, q) ** 2 / (2 * (q - 1))


def closed_regret_bound(u_sq: float, c: float, n: int, ds: list[np.ndarray], margin: float) -> float | None:
    """The regret bound without ratios: |U|^2 / (2 c N) + 2 c (l M1)^2 margin / (2 margin - M2), with
    M1 and M2 as in ``ratio_bound``; None without its premises."""
    _, ok = ratio_bound(ds, margin)
    if not ok:
        return None
    sv = [np.linalg.svd(d, compute_uv=False) for d in ds]
    m1, m2, side = max(s[0] for s in sv), max(s[:2].sum() for s in sv), min(ds[0].shape)
    return float(u_sq / (2 * c * n) + 2 * c * (side * m1) ** 2 * margin / (2 * margin - m2))
