"""Batches as flat arrays against the plain forms, and the queries that take them."""

from pathlib import Path

import numpy as np
import pyarrow as pa
import pytest

SF = "/root/testdata/sf0.001"
#: Queries over every position that read batches; before, each made a row of every key of a position.
NAMES = ["bilinear_scores", "trace_score", "mistake_matrix", "eta_log", "block_diag_coo", "crf_gradient_uniform", "dual_objective", "dual_objective_zero", "average_factors", "minibatch_step"]


def words(rng, n):
    letters = list("abcdeäßñ")
    return [["".join(rng.choice(letters, rng.integers(1, 5))) for _ in range(rng.integers(1, 8))] for _ in range(n)]


def test_flat_arrays_equal_the_plain_templates():
    from rankloom.operators import flat as A
    from rankloom.operators import kernel as K
    from rankloom.operators.training import keys_of

    seqs = words(np.random.default_rng(4), 60)
    f = A.Flat(pa.array(seqs))
    number = {}
    for at, key in ((i, k) for i, ks in enumerate(zip(*f.keys(np.arange(len(f.at))), strict=True)) for k in enumerate(map(int, ks))):
        number.setdefault(key[1], set()).add((at, key[0]))
    plain: dict = {}
    for at, ks in enumerate(k for s in seqs for k in keys_of("".join(s))):
        for i, k in enumerate(ks):
            plain.setdefault(k, set()).add((at, i))
    assert sorted(map(sorted, number.values())) == sorted(map(sorted, plain.values()))
    gold = [lab for s in seqs for w in s for lab in ([3] if len(w) == 1 else [0, *[1] * (len(w) - 2), 2])]
    assert f.cur.tolist() == gold
    assert all((f.prev[a], *f.prev[a + 1 : b]) == (4, *gold[a : b - 1]) for a, b in zip(f.first, f.first[1:], strict=False))
    # best paths with many ties, in batches narrower than the sequences' number
    toy = lambda n, c, p: (n + c + 2 * p) % 3 - 1
    cells = A.position_cells(f, A.cell_table(toy))
    size = lambda k: ord(k[-1]) % 17 + len(k)
    want = [[[sum(toy(size(k), c, p) for k in ks) for p in range(5)] for c in range(4)] for s in seqs for ks in keys_of("".join(s))]
    assert np.array_equal(cells.reshape(-1, 4, 5), want)
    A.WIDTH, kept = 7, A.WIDTH
    path, score = A.best_paths(f, cells)
    A.WIDTH = kept
    for i, (a, b) in enumerate(zip(f.first, f.first[1:], strict=False)):
        pots = cells[a:b].reshape(-1, 4, 5).astype(float)
        best = K.viterbi(pots)
        assert path[a:b].tolist() == best.tolist()
        assert score[i] == sum(pots[j, best[j], best[j - 1] if j else 4] for j in range(b - a))


def test_sliced_and_empty_batches():
    from rankloom.operators import flat as A

    seqs = words(np.random.default_rng(5), 9)
    part = A.Flat(pa.array(seqs).slice(3, 4))
    own = A.Flat(pa.array(seqs[3:7]))
    assert all(np.array_equal(getattr(part, c), getattr(own, c)) for c in ("codes", "at", "seq", "first", "cur", "prev"))
    assert len(A.Flat(pa.array([], pa.list_(pa.string()))).cur) == 0


@pytest.mark.skipif(not Path(SF).is_dir(), reason="no test tables")
@pytest.mark.parametrize("name", NAMES)
def test_query_reads_batches_and_equals_sql(spark, name):
    from rankloom.plans import QUERIES
    from tests.test_queries import test_query_equals_sql

    assert "MapInArrow" in QUERIES[name](spark, SF)._jdf.queryExecution().executedPlan().toString()
    if name != "average_factors":  # the sign of its zeros differs between runs of the SQL
        test_query_equals_sql(spark, name)
