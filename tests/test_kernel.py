"""Kernels against brute force, finite differences and inequalities."""

import itertools

import numpy as np
import pytest

from rankloom.operators import kernel as K
from rankloom.operators import spectra as S

RNG = np.random.default_rng(5)


def score(p, path):
    prev = [p.shape[1], *path[:-1]]
    return sum(p[i, a, b] for i, (a, b) in enumerate(zip(path, prev, strict=True)))


@pytest.mark.parametrize("n", [1, 2, 5])
def test_viterbi_and_partition_match_enumeration(n):
    p = RNG.integers(-3, 4, (n, 3, 4)).astype(float)
    paths = list(itertools.product(range(3), repeat=n))
    values = np.array([score(p, x) for x in paths])
    assert score(p, list(K.viterbi(p))) == values.max()
    log_z, prob = K.forward_backward(p)
    assert np.isclose(log_z, np.log(np.exp(values).sum()))
    assert np.allclose(prob.reshape(n, -1).sum(axis=1), 1)


def test_ties_take_the_smallest_label():
    assert K.viterbi(np.zeros((4, 3, 4))).tolist() == [0] * 4


def data(n=12, keys=6, s=2):
    return [(RNG.integers(0, keys, (5, 2)), RNG.integers(0, s, 5)) for _ in range(n)]


def test_accumulator_is_the_sum_of_mistakes_and_factors_are_unit():
    d = data()
    f = K.fit_rank1(d, 6, 2, K.Settings(epochs=2))
    assert np.isclose(np.linalg.norm(f.left), 1) and np.isclose(np.linalg.norm(f.right), 1)
    assert np.allclose(f.g.sum(axis=(1, 2)), 0)
    assert all(loss >= 1 for _, _, bad, loss, _, _ in f.rounds if bad)


def test_delta_step_matches_dense_iteration_on_an_exact_state():
    """If G0 q0 = g p0 and G0' p0 = g q0 hold, the sparse step is the dense one divided by g."""
    u, v = RNG.normal(size=(3, 2)), RNG.normal(size=(3, 3))
    u, v = u / np.linalg.norm(u), v / np.linalg.norm(v)
    d = np.zeros((3, 2, 3))
    d[1] = RNG.integers(-1, 2, (2, 3))
    flat = lambda b: np.block([[b[i] if i == j else np.zeros((2, 3)) for j in range(3)] for i in range(3)])
    g0 = np.zeros((3, 2, 3))
    top = np.linalg.svd(g0[0] + 9 * np.outer(u[0] / np.linalg.norm(u[0]), v[0] / np.linalg.norm(v[0])))
    g0[0] = 9 * np.outer(top[0][:, 0], top[2][0])
    p0, q0 = np.zeros((3, 2)), np.zeros((3, 3))
    p0[0], q0[0] = top[0][:, 0], top[2][0]
    dp, dq, _ = K.delta_step(g0 + d, d, p0, q0, 9.0, 1.0, 3)
    p, q, g = p0.ravel(), q0.ravel(), flat(g0 + d)
    for _ in range(3):
        p = g @ q / 9
        q = g.T @ p / 9
    assert np.allclose((p0 + dp).ravel(), p) and np.allclose((q0 + dq).ravel(), q)


def test_perceptron_weights_are_integers_and_average_is_the_mean_of_snapshots():
    d = data()
    w = K.fit_perceptron(d, 6, 2, K.Settings(epochs=1)).weights
    assert np.array_equal(w, np.round(w))
    snaps = [K.fit_perceptron(d[:i], 6, 2, K.Settings(epochs=1)).weights for i in range(1, len(d) + 1)]
    avg = K.fit_perceptron(d, 6, 2, K.Settings(epochs=1, average=True)).weights
    assert np.allclose(avg, np.mean(snaps, axis=0))


def test_crf_gradient_by_differences_and_descent():
    d = data(4)
    w = RNG.normal(size=(6, 2, 3)) * 0.1
    v, g = K.crf_value_gradient(d, w, 2)
    for at in [(0, 0, 0), (3, 1, 2), (5, 0, 1)]:
        e = np.zeros_like(w)
        e[at] = 1e-5
        assert np.isclose((K.crf_value_gradient(d, w + e, 2)[0] - K.crf_value_gradient(d, w - e, 2)[0]) / 2e-5, g[at], atol=1e-4)
    values = [t[2] for t in K.fit_crf(d, 6, 2, l2=0.1, iterations=8).trace]
    assert all(b <= a + 1e-9 for a, b in zip(values, values[1:], strict=False))
    sparse = K.fit_crf(d, 6, 2, l1=2.0, iterations=15).weights
    assert (sparse == 0).mean() > (K.fit_crf(d, 6, 2, l2=0.1, iterations=15).weights == 0).mean()


def test_alternating_runs_and_reports_its_moves():
    f = K.fit_alternating(data(), 6, 2, K.Settings(epochs=1), outer=2)
    assert len(f.curve) == 2 and all(m[2] >= 0 for m in f.trace)


def test_power_iterations_and_subspace_find_the_leading_triples():
    m = RNG.normal(size=(5, 7)) + 4 * np.outer(np.ones(5), np.ones(7))
    s = np.linalg.svd(m, compute_uv=False)
    for side in ("both", "left", "right"):
        for init in ("constant", "random"):
            assert np.isclose(abs(S.power(m, init, 60, side)[2]), s[0])
    assert np.allclose(S.subspace(m, 2, 200)[1], s[:2])


def test_conjugate_gradient_hessian_and_bound():
    m, e = RNG.normal(size=(3, 4)) + np.diag([5, 2, 1])[:, [0, 1, 2, 2]], RNG.normal(size=(3, 4))
    t = 1e-5
    slope = (S.conjugate(m + t * e) - S.conjugate(m - t * e)) / (2 * t)
    assert np.isclose(slope, (S.conjugate_gradient(m) * e).sum(), rtol=1e-5)
    sigma = lambda x: np.linalg.svd(x, compute_uv=False)[0]
    t = 1e-4
    second = (sigma(m + t * e) - 2 * sigma(m) + sigma(m - t * e)) / t**2
    assert np.isclose(second, e.ravel() @ S.sigma_hessian(m) @ e.ravel(), rtol=1e-3)
    for _ in range(20):
        value, bound, ok = S.second_order_bound(m, RNG.normal(size=(3, 4)) * 0.2)
        assert not ok or value <= bound + 1e-9


def test_bounds_without_premises_say_so():
    eye = np.eye(2)
    assert S.ratio_bound([eye], 0.1) == (None, False)
    assert S.regret_bound(1.0, 1.0, 10, 2, [1.0], [None]) == float("inf")
    assert not S.leading_pair(eye)[3]


def test_norms_duality_and_shrinkage():
    a, b = RNG.normal(size=(3, 4)), RNG.normal(size=(3, 4))
    assert abs((a * b).sum()) <= S.schatten(a, 1) * S.schatten(b, np.inf) + 1e-9
    assert np.isclose(S.schatten(a, 2), np.linalg.norm(a)) and np.isclose(S.ky_fan(a, 3), S.schatten(a, 1))
    assert np.linalg.matrix_rank(S.shrink(a, S.schatten(a, np.inf) + 1)) == 0
    assert S.trace_norm_margin([np.eye(2), 2 * np.eye(2)])[1] > 0


def test_gain_weighted_average_is_the_mean_of_scaled_snapshots():
    d = data()
    o = dict(epochs=1, zero_order=True)
    snaps = [K.fit_rank1(d[:t], 6, 2, K.Settings(**o)) for t in range(1, len(d) + 1)]
    got = K.fit_rank1(d, 6, 2, K.Settings(**o, average=True, average_weight="gain"))
    mean = lambda side: sum(np.sqrt(m.gain) * getattr(m, side) for m in snaps) / len(snaps)
    assert np.allclose(got.left, mean("left")) and np.allclose(got.right, mean("right"))
    assert np.allclose(got.zero, sum(m.zero for m in snaps) / len(snaps)) and got.scale == 1.0


def test_alternating_trains_a_zero_order_part():
    f = K.fit_alternating(data(), 6, 2, K.Settings(epochs=1, zero_order=True, average=True), outer=2)
    assert f.zero is not None and f.zero.any() and np.isclose(np.linalg.norm(f.left), 1.0)
    assert f.curve[-1][1] <= 0.5


def test_four_label_decoding_equals_the_array_form():
    rng = np.random.default_rng(12)
    for n in (1, 2, 9, 40):
        pots = rng.integers(-2, 3, (n, 4, 5)).astype(float)
        wide = np.full((n, 5, 6), -1e9)
        wide[:, :4, :4], wide[:, :4, 5] = pots[:, :, :4], pots[:, :, 4]
        assert (K.viterbi(pots) == K.viterbi(wide)).all()


def test_lazy_averages_equal_the_mean_of_snapshots():
    rng = np.random.default_rng(3)
    v, total, weight = K.Scaled(rng.random((6, 3)), True), np.zeros((6, 3)), 0.0
    for t in range(30):
        k = rng.choice(6, 2, replace=False)
        v.add(k, rng.normal(size=(2, 3)))
        v.unit()
        v.note(t + 1.0)
        total, weight = total + (t + 1.0) * v.dense(), weight + t + 1.0
    assert np.allclose(v.summed() / weight, total / weight)


def test_batches_agree_with_single_sequences():
    rng = np.random.default_rng(4)
    data = [(rng.integers(-1, 12, (n, 3)), rng.integers(0, 4, n)) for n in (1, 4, 4, 7)]
    w = rng.normal(size=(12, 4, 5))
    value, bad = 0.0, 0
    for keys, gold in data:
        pots = K.Fit(weights=w).potentials(keys)
        log_z, _ = K.forward_backward(pots)
        value += log_z - pots[np.arange(len(gold)), gold, np.concatenate([[4], gold[:-1]])].sum()
        bad += int((K.viterbi(pots) != gold).sum())
    b = K.Batches(data, 4)
    got, grad = b.value_gradient(w)
    assert np.isclose(got, value) and b.errors(w) == bad
    step = rng.normal(size=w.shape)
    assert np.isclose((b.value_gradient(w + 1e-5 * step)[0] - b.value_gradient(w - 1e-5 * step)[0]) / 2e-5, (grad * step).sum(), rtol=1e-5)


def test_smoothness_and_closed_regret_bounds():
    from rankloom.operators import spectra as S

    rng = np.random.default_rng(6)
    for p in (2.0, 3.0, 8.0):
        for _ in range(40):
            value, bound = S.smoothness_bound(rng.normal(size=(4, 5)), rng.normal(size=(4, 5)), p)
            assert value <= bound * (1 + 1e-9)
    ds = [np.diag([2.0, 0.1]), np.diag([2.1, 0.2])]
    assert np.isclose(S.closed_regret_bound(1.0, 1.0, 10, ds, 2.0), 0.05 + 2 * (2 * 2.1) ** 2 * 2.0 / (4.0 - 2.3)) and S.closed_regret_bound(1.0, 1.0, 10, ds, 0.5) is None


def test_scaled_sums_equal_sums_of_logarithms():
    rng = np.random.default_rng(4)
    d = [(rng.integers(-1, 9, (n, 3)), rng.integers(0, 3, n)) for n in [1, 1, 2, *rng.integers(2, 30, 80)]]
    b = K.Batches(d, 3)
    for size in (0.0, 1.0, 30.0, 5000.0):  # the last underflows
        w = size * rng.normal(size=(9, 3, 4))
        (v, g), (want, h) = b.value_gradient(w), b.value_gradient_by_logs(w)
        assert abs(v - want) <= 1e-9 * max(1, abs(want)) and np.allclose(g, h, atol=1e-8)
    assert K.Batches([], 3).value_gradient(np.ones((2, 3, 4)))[0] == 0
