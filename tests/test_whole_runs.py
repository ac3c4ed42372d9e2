"""Registered runs make the passes of the published ones, and the exact spectral step is compiled."""

from pathlib import Path

import numpy as np
import pytest

SF = "/root/testdata/sf0.001"
tables = pytest.mark.skipif(not Path(SF).is_dir(), reason="no test tables")


def rows_of(spark, monkeypatch, query: str) -> list[tuple]:
    """(method, fraction, epochs) of the runs that a query asks for."""
    from rankloom.operators import training
    from rankloom.plans import learn

    asked: list[tuple] = []

    def runs(_, grid, *__, **___):
        asked.extend((r["method"], r["fraction"], r["epochs"]) for r in grid.collect())
        return spark.createDataFrame([], training.RUN_SCHEMA)

    monkeypatch.setattr(learn, "seq", lambda *_, **__: None)
    monkeypatch.setattr(learn, "_STORED", {})
    monkeypatch.setattr(training, "runs", runs)
    learn.Q[query](spark, "no such tables").count()
    return asked


def test_power_sweep_makes_the_published_passes(spark, monkeypatch):
    asked = rows_of(spark, monkeypatch, "power_sweep")
    assert len(asked) == 41 and {r[1:] for r in asked} == {(10, 20)}


@pytest.mark.parametrize("query", ["learning_curve", "curve_dominance", "curve_slope"])
def test_curves_make_the_published_passes_at_each_fraction(spark, monkeypatch, query):
    asked = rows_of(spark, monkeypatch, query)
    assert sorted(asked) == sorted((m, f, 20) for m in ("rank1_dual", "alternating", "perceptron") for f in range(1, 11))


def test_convergence_follows_whole_runs(spark, monkeypatch):
    from rankloom.operators import training

    asked = rows_of(spark, monkeypatch, "convergence")
    assert sorted(m for m, _, _ in asked) == sorted(training.METHODS) and {f for _, f, _ in asked} == {10}
    assert all(e == 20 for m, _, e in asked if m not in training.CRFS)
    assert all(e >= 500 for m, _, e in asked if m in training.CRFS)  # they end by themselves long before


@tables
def test_exact_steps_are_compiled_and_those_of_the_kernel(spark, monkeypatch):
    from rankloom.operators import online, training
    from rankloom.plans.segment import seq

    seqs = seq(spark, SF).where("lang = 'de' AND fold < 3")
    grid = spark.createDataFrame([("rank1_dual", f, 2, "exact") for f in (10, 1)], "method string, fraction int, epochs int, spectral string")
    out = training.runs(seqs, grid)
    assert "MapPartitions" in spark._jvm.PythonSQLUtils.explainString(out._jdf.queryExecution(), "simple")
    got = {r["setting"]: r.asDict() for r in out.collect()}
    monkeypatch.setattr(online, "fits", lambda _: False)
    want = {r["setting"]: r.asDict() for r in training.runs(seqs, grid).collect()}
    assert len(got) == 2 and set(got) == set(want)
    for setting, w in want.items():
        assert all(got[setting][c] == w[c] for c in ("n_train", "n_test", "n_keys")) and len(got[setting]["curve"]) == 2
        # rounding decides between keys whose blocks have the same value
        assert got[setting]["curve"] == pytest.approx(w["curve"], abs=3) and abs(got[setting]["label_error"] - w["label_error"]) < 3


def test_leading_pairs_follow_the_accumulator(spark):
    """Sums over random blocks: the compiled search gives the block and pair of a full decomposition."""
    from rankloom.operators import online

    rng = np.random.default_rng(5)
    loader = online.learner(spark).getClass().getClassLoader()
    made_by = loader.loadClass("rankloom.Online$Sigmas").getDeclaredConstructors()[0]
    made_by.setAccessible(True)
    gateway, n, s = spark.sparkContext._gateway, 13, 4
    args = gateway.new_array(spark._jvm.java.lang.Object, 2)
    args[0], args[1] = n, s
    x, total = made_by.newInstance(args), np.zeros((n, s, s + 1))
    ways = {m.getName(): m for m in x.getClass().getDeclaredMethods() if m.getName() in ("tree", "add", "first", "pair")}

    def call(name: str, *given):
        ways[name].setAccessible(True)
        a = gateway.new_array(spark._jvm.java.lang.Object, len(given))
        for i, g in enumerate(given):
            a[i] = g
        return ways[name].invoke(x, a)

    def array(kind, values):
        out = gateway.new_array(kind, len(values))
        for i, v in enumerate(values):
            out[i] = v
        return out

    tree = call("tree", n)
    for _ in range(20):
        act = rng.choice(n, 4, replace=False)
        d = rng.normal(size=(4, s, s + 1)) * rng.choice([0.3, 3.0])
        total[act] += d
        ints = array(gateway.jvm.int, act.tolist())
        call("add", ints, array(gateway.jvm.double, d.ravel().tolist()), 4)
        top = call("first", tree, ints, 4)
        sigma = np.linalg.norm(total, 2, axis=(1, 2))
        assert top == int(sigma.argmax())
        left, right = array(gateway.jvm.double, [0.0] * (n * s)), array(gateway.jvm.double, [0.0] * (n * (s + 1)))
        assert call("pair", top, left, right) == pytest.approx(sigma[top])
        u, v = np.array(list(left)).reshape(n, s)[top], np.array(list(right)).reshape(n, s + 1)[top]
        want = np.linalg.svd(total[top])
        assert np.allclose(np.outer(u, v), np.outer(want[0][:, 0], want[2][0])) and u.sum() >= 0
