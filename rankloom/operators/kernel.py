"""Sequential numpy kernels that run inside one Python worker (or a test).

Sequences are (keys, gold): keys is an (n, a) array of feature-key numbers, -1 where no template
fires; gold an (n,) array of label numbers. Weights are blocks of s labels by s + 1 previous
labels, of which the last is the start of the sequence. Ties go to the smallest label number,
at each back-pointer and at the end.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field

import numpy as np

from .packed import Sequences

GAIN_FLOOR = 20.0


def viterbi(pots: np.ndarray, mask: np.ndarray | None = None) -> np.ndarray:
    """Best path of potentials (n, s, s + 1); mask (s, s + 1) of allowed (current, previous)."""
    n, s, _ = pots.shape
    if mask is not None:
        pots = np.where(mask[None], pots, -np.inf)
    if s == 4:
        return _viterbi_four(pots.tolist())
    score, back = pots[0, :, s].copy(), np.zeros((n, s), dtype=np.int64)
    for i in range(1, n):
        total = pots[i, :, :s] + score[None, :]
        back[i] = total.argmax(axis=1)
        score = total[np.arange(s), back[i]]
    path = np.empty(n, dtype=np.int64)
    path[-1] = score.argmax()
    for i in range(n - 1, 0, -1):
        path[i - 1] = back[i, path[i]]
    return path


def _viterbi_four(pots: list) -> np.ndarray:
    """The same for four labels over plain numbers, as an array call costs more than so few sums."""
    p, q, r, t = (row[4] for row in pots[0])
    back = []
    for rows in pots[1:]:
        best, where = [], []
        for a, b, c, d, _ in rows:
            a += p
            b += q
            c += r
            d += t
            i = 0
            if b > a:
                a, i = b, 1
            if c > a:
                a, i = c, 2
            if d > a:
                a, i = d, 3
            best.append(a)
            where.append(i)
        p, q, r, t = best
        back.append(where)
    label = [p, q, r, t].index(max(p, q, r, t))
    path = [label]
    for where in reversed(back):
        label = where[label]
        path.append(label)
    return np.array(path[::-1], dtype=np.int64)


def forward_backward(pots: np.ndarray) -> tuple[float, np.ndarray]:
    """log partition function and pair probabilities (n, s, s + 1)."""
    n, s, _ = pots.shape
    fwd, bwd = np.empty((n, s)), np.zeros((n, s))
    fwd[0] = pots[0, :, s]
    for i in range(1, n):
        z = pots[i, :, :s] + fwd[i - 1][None, :]
        m = z.max(axis=1)
        fwd[i] = m + np.log(np.exp(z - m[:, None]).sum(axis=1))
    for i in range(n - 2, -1, -1):
        z = pots[i + 1, :, :s] + bwd[i + 1][:, None]
        m = z.max(axis=0)
        bwd[i] = m + np.log(np.exp(z - m[None, :]).sum(axis=0))
    top = fwd[-1].max()
    log_z = top + np.log(np.exp(fwd[-1] - top).sum())
    prob = np.zeros_like(pots)
    prob[0, :, s] = np.exp(fwd[0] + bwd[0] - log_z)
    if n > 1:
        prob[1:, :, :s] = np.exp(pots[1:, :, :s] + fwd[:-1, None, :] + bwd[1:, :, None] - log_z)
    return float(log_z), prob


def pair_counts(keys: np.ndarray, path: np.ndarray, s: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(key, current, previous) of every firing template."""
    prev = np.concatenate([[s], path[:-1]])
    hit = keys >= 0
    rep = hit.sum(axis=1)
    return keys[hit], np.repeat(path, rep), np.repeat(prev, rep)


def mistake_blocks(keys: np.ndarray, gold: np.ndarray, pred: np.ndarray, s: int) -> tuple[np.ndarray, np.ndarray]:
    """Active keys and their blocks of the matrix gold minus predicted. Positions where the paths
    agree on both labels cancel out and aren't looked at."""
    before_gold, before_pred = np.concatenate([[s], gold[:-1]]), np.concatenate([[s], pred[:-1]])
    wrong = (gold != pred) | (before_gold != before_pred)
    keys = keys[wrong]
    hit = keys >= 0
    active, at = np.unique(keys[hit], return_inverse=True)
    rep, cells = hit.sum(axis=1), s * (s + 1)
    base, size = at * cells, len(active) * cells
    of = lambda cur, prev: base + np.repeat(cur[wrong] * (s + 1) + prev[wrong], rep)
    d = (np.bincount(of(gold, before_gold), minlength=size) - np.bincount(of(pred, before_pred), minlength=size)).astype(float).reshape(-1, s, s + 1)
    alive = d.reshape(len(active), -1).any(axis=1)
    return active[alive], d[alive]


class Scaled:
    """A vector held as scale x rows, so that normalising it costs nothing; its squared norm is
    kept along."""

    def __init__(self, rows: np.ndarray, averaged: bool = False):
        self.rows, self.scale, self.sq = rows, 1.0, float((rows**2).sum())
        # a weighted sum over time: weights so far, and what each change of a row missed of them
        self.seen, self.missed = 0.0, np.zeros_like(rows) if averaged else None
        self.total = np.zeros_like(rows) if averaged else None

    def __getitem__(self, k):
        return self.rows[k] * self.scale

    def add(self, k: np.ndarray, delta: np.ndarray) -> None:
        old = self.rows[k]
        new = old + delta / self.scale
        self.sq += self.scale**2 * float((new**2).sum() - (old**2).sum())
        if self.missed is not None:
            self.missed[k] += self.seen * (new - old)
        self.rows[k] = new

    def note(self, weight: float) -> None:
        """Count the vector as it is now into the weighted sum, whatever its length."""
        self.seen += weight * self.scale

    def summed(self) -> np.ndarray:
        return self.total + self.seen * self.rows - self.missed

    def unit(self) -> float:
        norm = np.sqrt(max(self.sq, 1e-300))
        self.scale /= norm
        self.sq = 1.0
        if not 1e-3 < self.scale < 1e3:  # seldom: rows of ordinary size again
            if self.missed is not None:
                self.total, self.seen, self.missed = self.summed(), 0.0, np.zeros_like(self.rows)
            self.rows, self.scale = self.dense(), 1.0
        return float(norm)

    def dense(self) -> np.ndarray:
        return self.rows * self.scale


def delta_step(g_blocks: np.ndarray, d: np.ndarray, p0: np.ndarray, q0: np.ndarray, gain: float, c: float = 1.0, steps: int = 4) -> tuple[np.ndarray, np.ndarray, list[float]]:
    """Corrections of the active left and right factors. g_blocks already holds c * d; division
    by the previous gain stands in for a norm over all blocks."""
    base_p = c * np.einsum("kij,kj->ki", d, q0)
    base_q = c * np.einsum("kij,ki->kj", d, p0)
    dp, dq, moved = np.zeros_like(p0), np.zeros_like(q0), []
    for _ in range(steps):
        new_p = (base_p + np.einsum("kij,kj->ki", g_blocks, dq)) / gain
        new_q = (base_q + np.einsum("kij,ki->kj", g_blocks, new_p)) / gain
        moved.append(float(np.sqrt(((new_p - dp) ** 2).sum() + ((new_q - dq) ** 2).sum())))
        dp, dq = new_p, new_q
    return dp, dq, moved


def block_sigmas(blocks: np.ndarray) -> np.ndarray:
    """Largest singular value of each block, from the small Gram matrix."""
    if not len(blocks):
        return np.zeros(0)
    return np.sqrt(np.maximum(np.linalg.eigvalsh(blocks @ blocks.transpose(0, 2, 1))[:, -1], 0))


@dataclass
class Settings:
    epochs: int = 20
    c: float = 1.0
    steps: int = 4
    spectral: str = "delta"  # or exact: the leading pair of the block-diagonal accumulator
    gain: str = "block_max"  # or ratio, rayleigh, fixed
    gain_floor: float = GAIN_FLOOR
    cold: str = "floor"
    refresh_every: int = 0
    zero_order: bool = False
    first_order: bool = True
    average: bool = False
    average_weight: str = "unit"  # or gain: snapshots carry the root of their gain
    score_scale: str = "gain"
    rate: float = 1.0
    log: bool = True  # rounds and trace take a few hundred bytes a round; mistakes are counted either way
    watch: Callable[[int, list[float]], None] | None = None  # round, how far its inner steps moved


@dataclass
class Fit:
    """What a run leaves: parameters and a log of its rounds."""

    left: np.ndarray | None = None
    right: np.ndarray | None = None
    weights: np.ndarray | None = None  # free blocks (perceptron, CRF)
    zero: np.ndarray | None = None
    g: np.ndarray | None = None
    gain: float = 1.0
    scale: float = 1.0
    rounds: list[tuple] = field(default_factory=list)  # epoch, round, mistake, loss, gain, entries touched
    trace: list[tuple] = field(default_factory=list)  # round, step, moved
    curve: list[tuple] = field(default_factory=list)  # epoch, label error rate in training
    mistakes: int = 0

    def potentials(self, keys: np.ndarray) -> np.ndarray:
        safe = np.where(keys >= 0, keys, 0)
        on = (keys >= 0)[:, :, None]
        n = len(keys)
        if self.weights is not None:
            out = (self.weights[safe] * on[..., None]).sum(axis=1)
        elif self.left is not None:
            out = self.scale * np.einsum("nai,naj->nij", self.left[safe] * on, self.right[safe])
        else:
            s = self.zero.shape[1]
            out = np.zeros((n, s, s + 1))
        if self.zero is not None:
            out = out + (self.zero[safe] * on).sum(axis=1)[:, :, None]
        return out

    def decode(self, keys: np.ndarray, mask: np.ndarray | None = None) -> np.ndarray:
        return viterbi(self.potentials(keys), mask)


def constant_factors(n_keys: int, s: int) -> tuple[np.ndarray, np.ndarray]:
    left, right = np.ones((n_keys, s)), np.ones((n_keys, s + 1))
    return left / np.sqrt(left.size), right / np.sqrt(right.size)


def fit_rank1(data: list[tuple[np.ndarray, np.ndarray]], n_keys: int, s: int, o: Settings, start: Fit | None = None) -> Fit:
    """The rank-one dual learner: on every mistake add c times its matrix to the accumulator and
    refresh the leading pair, warm-started; ``start`` gives factors, accumulator and gain to go on from."""
    l0, r0 = constant_factors(n_keys, s) if start is None else (start.left.copy(), start.right.copy())
    p, q = Scaled(l0, o.average), Scaled(r0, o.average)
    g = np.zeros((n_keys, s, s + 1))
    sigma, top_sigma, top_key, gain, t = np.zeros(n_keys), 0.0, 0, o.gain_floor, 0
    if start is not None and n_keys:
        g, sigma, gain = start.g.copy(), block_sigmas(start.g), max(start.gain, o.gain_floor)
        top_sigma, top_key = float(sigma.max()), int(sigma.argmax())
    zero = np.zeros((n_keys, s)) if o.zero_order else None
    fit = Fit(zero=zero)
    sums, n_sums = [np.zeros_like(l0), np.zeros_like(r0)], 0
    zero_missed = np.zeros((n_keys, s))

    def swap(left: np.ndarray, right: np.ndarray) -> tuple[Scaled, Scaled]:
        """New vectors as a whole; the sums of the old ones are kept."""
        if o.average:
            sums[0] += p.summed()
            sums[1] += q.summed()
            if float((sums[0] * left).sum()) < 0:  # (-p, -q) is the same model
                left, right = -left, -right
        return Scaled(left, o.average), Scaled(right, o.average)

    for epoch in range(1, o.epochs + 1):
        wrong = total = 0
        for keys, gold in data:
            t += 1
            fit.left, fit.right, fit.scale = p.rows, q.rows, p.scale * q.scale * (gain if o.score_scale == "gain" else 1.0)
            pots = fit.potentials(keys)
            pred = viterbi(pots)
            wrong, total = wrong + int((pred != gold).sum()), total + len(gold)
            loss, touched = 0.0, 0
            if (pred != gold).any():
                idx = np.arange(len(gold))
                before = lambda y: np.concatenate([[s], y[:-1]])
                margin = pots[idx, gold, before(gold)].sum() - pots[idx, pred, before(pred)].sum()
                loss = max(0.0, 1.0 - float(margin))
                k, d = mistake_blocks(keys, gold, pred, s)
                g[k] += o.c * d
                touched = len(k) * (2 * s + 1)
                if zero is not None:
                    hit = keys >= 0
                    rep = hit.sum(axis=1)
                    for path, sign in ((gold, o.c), (pred, -o.c)):
                        np.add.at(zero, (keys[hit], np.repeat(path, rep)), sign)
                        np.add.at(zero_missed, (keys[hit], np.repeat(path, rep)), sign * n_sums)
                if len(k):
                    sigma[k] = new = block_sigmas(g[k])
                    if new.max() >= top_sigma:
                        top_sigma, top_key = float(new.max()), int(k[new.argmax()])
                    elif sigma[top_key] < top_sigma:  # the largest went down: look for the next
                        top_sigma, top_key = float(sigma.max()), int(sigma.argmax())
                    if o.spectral == "exact":
                        top = int(sigma.argmax())
                        u, sv, vt = np.linalg.svd(g[top])
                        sign = 1.0 if u[:, 0].sum() >= 0 else -1.0
                        left, right = np.zeros_like(l0), np.zeros_like(r0)
                        left[top], right[top] = sign * u[:, 0], sign * vt[0]
                        p, q = swap(left, right)
                        gain = float(sv[0])
                    else:
                        dp, dq, moved = delta_step(g[k], d, p[k], q[k], max(gain, o.gain_floor if o.gain != "fixed" else gain), o.c, o.steps)
                        if o.log:
                            fit.trace += [(t, i + 1, m) for i, m in enumerate(moved)]
                        if o.watch:
                            o.watch(t, moved)
                        p.add(k, dp)
                        q.add(k, dq)
                        np_, nq = p.unit(), q.unit()
                        if o.refresh_every and t % o.refresh_every == 0:
                            left, right = p.dense(), q.dense()
                            for _ in range(o.steps):
                                left = np.einsum("kij,kj->ki", g, right)
                                left /= max(np.linalg.norm(left), 1e-300)
                                right = np.einsum("kij,ki->kj", g, left)
                                right /= max(np.linalg.norm(right), 1e-300)
                            p, q = swap(left, right)
                        if o.gain == "block_max":
                            gain = top_sigma
                        elif o.gain == "ratio":
                            gain = gain * nq / np_
                        elif o.gain == "rayleigh":
                            gain = float(np.einsum("ki,kij,kj->", p.dense(), g, q.dense()))
                        gain = max(gain, o.gain_floor)
            if o.average:
                root = float(np.sqrt(gain)) if o.average_weight == "gain" else 1.0
                p.note(root)
                q.note(root)
                n_sums += 1
            fit.mistakes += int(loss > 0)
            if o.log:
                fit.rounds.append((epoch, t, int(loss > 0), loss, gain, touched))
        fit.curve.append((epoch, wrong / max(total, 1)))
    if o.average and n_sums:
        fit.left, fit.right = (sums[0] + p.summed()) / n_sums, (sums[1] + q.summed()) / n_sums
        fit.zero = None if zero is None else zero - zero_missed / n_sums
    else:
        fit.left, fit.right = p.dense(), q.dense()
    carried = o.average and n_sums and o.average_weight == "gain"
    fit.g, fit.gain, fit.scale = g, gain, gain if o.score_scale == "gain" and not carried else 1.0
    return fit


def fit_perceptron(data, n_keys: int, s: int, o: Settings) -> Fit:
    """Structured perceptron: add gold minus predicted counts; optionally averaged (by the usual
    trick of summing each update times the rounds that it misses)."""
    w = np.zeros((n_keys, s, s + 1)) if o.first_order else None
    z = np.zeros((n_keys, s)) if o.zero_order or not o.first_order else None
    missed_w, missed_z = (np.zeros_like(w) if w is not None else None), (np.zeros_like(z) if z is not None else None)
    fit, t = Fit(weights=w, zero=z), 0
    if w is None:
        fit.weights = None
    for epoch in range(1, o.epochs + 1):
        wrong = total = 0
        for keys, gold in data:
            pred = fit.decode(keys)
            bad = int((pred != gold).sum())
            wrong, total = wrong + bad, total + len(gold)
            touched = 0
            if bad:
                if w is not None:
                    k, d = mistake_blocks(keys, gold, pred, s)
                    w[k] += o.rate * d
                    missed_w[k] += t * o.rate * d
                    touched = d.size
                if z is not None:
                    hit = keys >= 0
                    rep = hit.sum(axis=1)
                    for path, sign in ((gold, o.rate), (pred, -o.rate)):
                        np.add.at(z, (keys[hit], np.repeat(path, rep)), sign)
                        np.add.at(missed_z, (keys[hit], np.repeat(path, rep)), sign * t)
            t += 1
            fit.mistakes += int(bad > 0)
            if o.log:
                fit.rounds.append((epoch, t, int(bad > 0), float(bad > 0), 1.0, touched))
        fit.curve.append((epoch, wrong / max(total, 1)))
    if o.average and t:
        fit.weights = None if w is None else w - missed_w / t
        fit.zero = None if z is None else z - missed_z / t
    return fit


def half_step(data, fixed: np.ndarray, s: int, side: str, o: Settings, start: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray | None]:
    """A linear structured SVM in one factor (and the zero-order part, if set) while the other is
    fixed, scaled to unit length as the regulariser weighs the product: online dual ascent with
    clipped steps, averaged over its rounds if set. (factor, zero-order part)."""
    fixed = fixed / max(np.linalg.norm(fixed), 1e-12)
    free = np.zeros((len(fixed), s if side == "left" else s + 1)) if start is None else start.copy()
    zero = np.zeros((len(fixed), s)) if o.zero_order else None
    missed, missed_z, t = np.zeros_like(free), np.zeros((len(fixed), s)), 0
    alpha = np.zeros(len(data))
    stale = start is not None  # the dual variables of a given start are unknown
    for _ in range(o.epochs):
        for j, (keys, gold) in enumerate(data):
            t += 1
            fit = Fit(left=free, right=fixed, zero=zero) if side == "left" else Fit(left=fixed, right=free, zero=zero)
            pots = fit.potentials(keys)
            pred = viterbi(pots)
            if not (pred != gold).any():
                continue
            k, d = mistake_blocks(keys, gold, pred, s)
            if not len(k):
                continue
            proj = np.einsum("kij,kj->ki", d, fixed[k]) if side == "left" else np.einsum("kij,ki->kj", d, fixed[k])
            labels = d.sum(axis=2)  # the label counts of the same mistake
            sq = float((proj**2).sum()) + (float((labels**2).sum()) if o.zero_order else 0.0)
            if sq < 1e-12:
                continue
            loss = 1.0 - float((proj * free[k]).sum()) - (float((labels * zero[k]).sum()) if o.zero_order else 0.0)
            step = min(o.c - (0.0 if stale else alpha[j]), max(loss, 0.0) / sq)
            if step > 0:
                alpha[j] += step
                free[k] += step * proj
                missed[k] += (t - 1) * step * proj
                if zero is not None:
                    zero[k] += step * labels
                    missed_z[k] += (t - 1) * step * labels
    if o.average and t:
        free, zero = free - missed / t, None if zero is None else zero - missed_z / t
    return free, zero


def fit_alternating(data, n_keys: int, s: int, o: Settings, outer: int = 3, inner: int = 1) -> Fit:
    """Blockwise descent from constant factors: left with right fixed, then right with the new
    left; ``curve`` has the training label error after each outer step, ``trace`` how far the
    right factor moved (0: stalled)."""
    left, right = constant_factors(n_keys, s)
    so = Settings(**{**o.__dict__, "epochs": inner})
    fit = Fit(left=left, right=right)
    for step in range(1, outer + 1):
        left, _ = half_step(data, right, s, "left", so)
        if not np.linalg.norm(left):
            left = constant_factors(n_keys, s)[0]
        new, fit.zero = half_step(data, left, s, "right", so)
        if o.zero_order:  # the right factor was trained beside a unit left one
            left = left / np.linalg.norm(left)
        new = new if np.linalg.norm(new) else right
        moved = float(np.linalg.norm(new / np.linalg.norm(new) - right / np.linalg.norm(right)))
        right = new
        fit.left, fit.right = left, right
        fit.trace.append((step, 1, moved))
        bad = sum(int((fit.decode(k) != y).sum()) for k, y in data)
        fit.curve.append((step, bad / max(1, sum(len(y) for _, y in data))))
    fit.scale = 1.0
    return fit


class Batches:
    """Sequences side by side for learners that read all of them at once. Positions with the same
    keys share one row of potentials (``windows``); sequences of one length form a batch."""

    WIDTH = 512

    def __init__(self, data, s: int):
        if isinstance(data, Sequences):
            self.windows, place, gold, start, length = data.windows, data.place, data.gold, data.start, data.end - data.start
        else:
            keys = np.concatenate([k for k, _ in data]) if data else np.zeros((0, 1), dtype=np.int64)
            self.windows, place = np.unique(keys, axis=0, return_inverse=True)
            place = place.ravel()
            length = np.array([len(y) for _, y in data], dtype=np.int64)
            start = np.cumsum(length) - length
            gold = np.concatenate([y for _, y in data]) if data else np.zeros(0, dtype=np.int64)
        self.s, self.size, self.place, self.gold = s, int(length.sum()), place, gold
        self.starts = []
        for n in np.unique(length):
            mine = np.flatnonzero(length == n)
            self.starts += [(start[mine[a : a + self.WIDTH]], int(n)) for a in range(0, len(mine), self.WIDTH)]

    @property
    def groups(self):
        """(window, label, label before) of each batch, made when it is read."""
        for start, n in self.starts:
            at = start[:, None] + np.arange(n)[None, :]
            y = self.gold[at].astype(np.int64)
            yield self.place[at], y, np.concatenate([np.full((len(y), 1), self.s), y[:, :-1]], axis=1)

    def potentials(self, w: np.ndarray) -> np.ndarray:
        """Of each window; keys that don't fire add nothing."""
        padded = np.concatenate([w, np.zeros((1, *w.shape[1:]))])
        return sum(padded[self.windows[:, k]] for k in range(self.windows.shape[1]))

    def value_gradient(self, w: np.ndarray) -> tuple[float, np.ndarray]:
        """Negative log-likelihood and its gradient, expected minus gold counts. Potentials become factors
        once a window, scaled by the window's largest, and sums are scaled at each position; where a
        scale underflows, sums of logarithms follow instead."""
        s, pots, value = self.s, self.potentials(w), 0.0
        if not len(pots):
            return value, np.zeros_like(w)
        top = pots.max(axis=(1, 2))
        factor = np.exp(pots - top[:, None, None])
        cells, held = np.zeros((s * (s + 1), len(self.windows))), []

        def add_up() -> None:
            at, x = (np.concatenate(c) for c in zip(*held, strict=True))
            held.clear()
            for c in range(len(cells)):
                cells[c] += np.bincount(at, weights=x[:, c], minlength=cells.shape[1])

        for place, gold, prev in self.groups:
            place, gold, prev = place.T, gold.T, prev.T  # positions first
            x = factor[place]
            n, m = place.shape
            fwd, bwd, scale = np.empty((n, m, s)), np.ones((n, m, s)), np.empty((n, m, 1))
            for i in range(n):
                fwd[i] = x[i, :, :, s] if i == 0 else np.einsum("bij,bj->bi", x[i, :, :, :s], fwd[i - 1])
                scale[i] = fwd[i].sum(axis=1, keepdims=True)
                if not scale[i].min() > 0:
                    return self.value_gradient_by_logs(w)
                fwd[i] /= scale[i]
            for i in range(n - 2, -1, -1):
                bwd[i] = np.einsum("bij,bi->bj", x[i + 1, :, :, :s], bwd[i + 1]) / scale[i + 1]
            if not np.isfinite(bwd).all():
                return self.value_gradient_by_logs(w)
            value += float(np.log(scale).sum() + top[place].sum() - pots[place, gold, prev].sum())
            bwd /= scale
            x[0, :, :, :s] = 0
            x[0, :, :, s] *= bwd[0]
            x[1:, :, :, s] = 0
            x[1:, :, :, :s] *= bwd[1:, :, :, None]
            x[1:, :, :, :s] *= fwd[:-1, :, None, :]
            x[np.arange(n)[:, None], np.arange(m)[None, :], gold, prev] -= 1
            held.append((place.ravel(), x.reshape(n * m, -1)))
            if sum(len(h[0]) for h in held) >= len(self.windows):
                add_up()
        if held:
            add_up()
        return value, self._by_key(cells.T, len(w))

    def _by_key(self, cells: np.ndarray, n_keys: int) -> np.ndarray:
        per_window = cells.reshape(len(self.windows), self.s * (self.s + 1))
        grad = np.empty((n_keys + 1, per_window.shape[1]))  # the last row takes the keys that don't fire
        column = np.where(self.windows >= 0, self.windows, n_keys)
        for c in range(per_window.shape[1]):
            grad[:, c] = np.bincount(column.ravel(), weights=np.repeat(per_window[:, c], column.shape[1]), minlength=n_keys + 1)
        return grad[:-1].reshape(n_keys, self.s, self.s + 1)

    def value_gradient_by_logs(self, w: np.ndarray) -> tuple[float, np.ndarray]:
        """The same, whatever the potentials."""
        s, pots, value = self.s, self.potentials(w), 0.0
        cells = np.zeros(len(self.windows) * s * (s + 1))
        for place, gold, prev in self.groups:
            x = pots[place]
            rows, n = np.arange(len(x)), x.shape[1]
            fwd, bwd = np.empty((n, len(x), s)), np.zeros((n, len(x), s))
            fwd[0] = x[:, 0, :, s]
            for i in range(1, n):
                fwd[i] = _log_sum(x[:, i, :, :s] + fwd[i - 1][:, None, :], 2)
            for i in range(n - 2, -1, -1):
                bwd[i] = _log_sum(x[:, i + 1, :, :s] + bwd[i + 1][:, :, None], 1)
            log_z = _log_sum(fwd[-1], 1)
            prob = np.zeros_like(x)
            prob[:, 0, :, s] = np.exp(fwd[0] + bwd[0] - log_z[:, None])
            if n > 1:
                before, after = fwd[:-1].transpose(1, 0, 2), bwd[1:].transpose(1, 0, 2)
                prob[:, 1:, :, :s] = np.exp(x[:, 1:, :, :s] + before[:, :, None, :] + after[:, :, :, None] - log_z[:, None, None, None])
            at = (rows[:, None], np.arange(n)[None, :], gold, prev)
            value += float(log_z.sum() - x[at].sum())
            prob[at] -= 1
            flat = place.ravel().astype(np.int64)[:, None] * (s * (s + 1)) + np.arange(s * (s + 1))[None, :]
            cells += np.bincount(flat.ravel(), weights=prob.reshape(-1), minlength=len(cells))
        return value, self._by_key(cells, len(w))

    def errors(self, w: np.ndarray) -> int:
        """Positions that the best paths get wrong."""
        s, pots, bad = self.s, self.potentials(w), 0
        for place, gold, _ in self.groups:
            x = pots[place]
            rows, n = np.arange(len(x)), x.shape[1]
            score, back = x[:, 0, :, s], np.zeros((n, len(x), s), dtype=np.int64)
            for i in range(1, n):
                total = x[:, i, :, :s] + score[:, None, :]
                back[i] = total.argmax(axis=2)
                score = total.max(axis=2)
            label = score.argmax(axis=1)
            bad += int((label != gold[:, -1]).sum())
            for i in range(n - 1, 0, -1):
                label = back[i][rows, label]
                bad += int((label != gold[:, i - 1]).sum())
        return bad


def _log_sum(x: np.ndarray, axis: int) -> np.ndarray:
    top = x.max(axis=axis, keepdims=True)
    return np.squeeze(top, axis) + np.log(np.exp(x - top).sum(axis=axis))


def crf_value_gradient(data, w: np.ndarray, s: int) -> tuple[float, np.ndarray]:
    """Negative log-likelihood and its gradient, expected minus gold counts."""
    return Batches(data, s).value_gradient(w)


def lbfgs(evaluate, w: np.ndarray, iterations: int, l1: float = 0.0, memory: int = 6, on_step=None) -> np.ndarray:
    """Limited-memory quasi-Newton descent with backtracking; with ``l1`` the orthant-wise
    variant (pseudo-gradient, directions and steps kept in the orthant). A true result of
    ``on_step`` ends it."""

    def pseudo(w, g):
        if not l1:
            return g
        up, down = g + l1, g - l1
        return np.where(w > 0, up, np.where(w < 0, down, np.where(up < 0, up, np.where(down > 0, down, 0.0))))

    full = lambda w, v: v + l1 * np.abs(w).sum()
    value, grad = evaluate(w)
    value, s_list, y_list = full(w, value), [], []
    for it in range(iterations):
        pg = pseudo(w, grad)
        if np.linalg.norm(pg) < 1e-8:
            break
        d, alphas = pg.copy(), []
        for sv, yv in reversed(list(zip(s_list, y_list, strict=True))):
            a = (sv * d).sum() / (yv * sv).sum()
            alphas.append(a)
            d -= a * yv
        if s_list:
            d *= (s_list[-1] * y_list[-1]).sum() / (y_list[-1] ** 2).sum()
        for (sv, yv), a in zip(zip(s_list, y_list, strict=True), reversed(alphas), strict=True):
            d += (a - (yv * d).sum() / (yv * sv).sum()) * sv
        d = -d
        if l1:
            d = np.where(d * -pg > 0, d, 0.0)
        slope = float((pg * d).sum())
        if slope >= 0:
            d, slope = -pg, -float((pg**2).sum())
        step = 1.0 if s_list else 1.0 / max(1.0, float(np.abs(pg).sum()))
        for _ in range(25):
            new = w + step * d
            if l1:
                new = np.where(new * np.where(w != 0, np.sign(w), -np.sign(pg)) > 0, new, 0.0)
            v, g = evaluate(new)
            if full(new, v) <= value + 1e-4 * float((pg * (new - w)).sum()):
                break
            step /= 2
        else:
            break
        if ((new - w) * (g - grad)).sum() > 1e-10:
            s_list, y_list = [*s_list, new - w][-memory:], [*y_list, g - grad][-memory:]
        w, grad, value = new, g, full(new, v)
        if on_step and on_step(it + 1, w, value):
            break
    return w


def noted(fit: Fit, i: int, w: np.ndarray, value: float, error: float, stop: float) -> bool:
    """Logs a step of a CRF; whether it lowered the objective too little."""
    fit.weights = w
    fit.curve.append((i, error))
    fit.trace.append((i, 1, value))
    return len(fit.trace) > 1 and fit.trace[-2][2] - value < stop * abs(value)


def fit_crf(data, n_keys: int, s: int, l2: float = 0.0, l1: float = 0.0, iterations: int = 20, stop: float = 0.0) -> Fit:
    """Until the objective falls by less than ``stop`` of itself in a step, ``iterations`` at most;
    ``curve`` has the training label error and ``trace`` the objective after each step."""
    fit = Fit(weights=np.zeros((n_keys, s, s + 1)))
    batches = Batches(data, s)

    def evaluate(w):
        v, g = batches.value_gradient(w)
        return v + l2 / 2 * float((w**2).sum()), g + l2 * w

    def step(i, w, value):
        return noted(fit, i, w, value, batches.errors(w) / max(1, batches.size), stop)

    fit.weights = lbfgs(evaluate, fit.weights, iterations, l1, on_step=step)
    return fit
