"""Registered queries against their SQL on the smallest tables."""

from pathlib import Path

import pytest
from pyspark.sql import functions as F

SF = "/root/testdata/sf0.001"
NAMES = ["scan_counts", "sentence_filter", "encode_bies", "bilinear_scores", "linear_scores", "zero_order_scores", "mistake_matrix", "eta_log", "decode_spans", "gold_feature_counts", "viterbi_path", "delta_step_r4", "matrix_norms", "word_f1", "power_iteration_r4", "session_rate", "join_asof_model", "dominance", "encode_bio", "chunk_f1", "join_range_span", "udtf_spans", "map_sparse_dot", "dual_increment", "average_factors", "dual_objective_zero", "regret_bound", "join_interval"]
pytestmark = pytest.mark.skipif(not Path(SF).is_dir(), reason="no test tables")


@pytest.mark.parametrize("name", NAMES)
def test_query_equals_sql(spark, name):
    duckdb = pytest.importorskip("duckdb")
    from rankloom.plans import QUERIES, SQL

    con = duckdb.connect()
    for p in Path(SF).glob("*.parquet"):
        con.execute(f"CREATE VIEW {p.stem} AS SELECT * FROM read_parquet('{p}')")
    got = QUERIES[name](spark, SF).toPandas()
    want = con.execute(SQL[name]).df()
    cols = sorted(got.columns)
    assert cols == sorted(want.columns)
    text = lambda df: sorted(tuple(f"{v:.5g}" if isinstance(v, float) else str(v) for v in r) for r in df[cols].itertuples(index=False))
    assert text(got) == text(want)


def test_training_runs(spark):
    from rankloom.plans import QUERIES

    rows = QUERIES["fit_rank1_dual"](spark, SF).collect()
    assert {r["method"] for r in rows} == {"rank1_dual"} and all(r["n_train"] > 0 for r in rows)


def test_joined_scoring_equals_broadcast_scoring(spark):
    from rankloom.operators import training
    from rankloom.plans.segment import seq

    s = seq(spark, SF).where("lang = 'en' AND split = 'test'").cache()
    m = training.train_models(seq(spark, SF).where("lang = 'en'")).cache()
    a = {r["seq_id"]: list(r["pred"]) for r in training.predict(s, m).collect()}
    b = {r["seq_id"]: list(r["pred"]) for r in training.predict_joined(s, m).collect()}
    assert a and sum(a[k] == b.get(k) for k in a) >= 0.99 * len(a)


def test_dense_learners_separate_a_planted_matrix():
    import numpy as np
    from rankloom.operators import dense

    rng = np.random.default_rng(3)
    xs = rng.normal(size=(400, 8, 8))
    u, v = rng.normal(size=8), rng.normal(size=8)
    ys = np.sign(np.einsum("nij,i,j->n", xs, u, v))
    for m in dense.METHODS:
        w, _ = dense.fit(xs[:300], ys[:300], m, 3)
        assert (np.sign(np.einsum("nij,ij->n", xs[300:], w)) == ys[300:]).mean() > 0.75, m
        assert m != "rank1" or np.linalg.matrix_rank(w, 1e-9) == 1
    with pytest.raises(ValueError):
        dense.fit(xs, ys, "none")


def test_bounds_hold_and_ranks_differ(spark):
    from rankloom.plans import QUERIES

    rows = QUERIES["bound_checks"](spark, SF).collect()
    assert len(rows) == 10 and all(r["violations"] == 0 and r["premise"] > 0 and r["regret"] <= r["regret_bound"] for r in rows)
    ranks = QUERIES["average_matrix_rank"](spark, SF).collect()
    assert all(r["rank_of_mean"] > 1 and r["rank_of_factors"] == 1 for r in ranks)


def test_power_steps_agree_from_any_start_and_shrink(spark):
    from rankloom.plans import QUERIES

    assert all(abs(r["value"] - r["sigma"]) < 1e-3 * r["sigma"] for r in QUERIES["power_init_compare"](spark, SF).collect())
    moved = {(r["corpus"], r["part"], r["step"]): r["mean_moved"] for r in QUERIES["power_trace"](spark, SF).collect()}
    assert all(moved[c, p, 8] < moved[c, p, 1] for c, p, s in moved if s == 1)


def test_recursive_sql_decodes_as_the_fold(spark):
    from rankloom.plans.analysis import sql_viterbi_text
    from rankloom.plans.segment import viterbi_hof

    import numpy as np

    rng = np.random.default_rng(2)
    cells = [(f"s{k}", i + 1, c, p, int(rng.integers(-2, 3))) for k, n in enumerate((1, 2, 7)) for i in range(n) for c in range(4) for p in ([4] if i == 0 else range(4))]
    pots = spark.createDataFrame(cells, "seq_id string, pos int, c int, p int, score long")
    want = {tuple(r) for r in viterbi_hof(pots).select("seq_id", "path", "score").collect()}
    grids: dict = {}
    for s, i, _, _, v in cells:
        grids.setdefault(s, {}).setdefault(i, []).append(v)
    grid = spark.createDataFrame([(s, [g[i] for i in sorted(g)]) for s, g in grids.items()], "seq_id string, grid array<array<long>>")
    assert {tuple(r) for r in spark.sql(sql_viterbi_text("{grid}"), grid=grid).select("seq_id", "path", "score").collect()} == want


def test_joined_scoring_keeps_sequences_without_potentials(spark):
    from rankloom.operators import training

    rows = [("a", "en", list("abcd")), ("b", None, list("abcd")), ("c", "xx", list("abc")), ("d", "en", list("zzzz"))]
    seqs = spark.createDataFrame(rows, "seq_id string, lang string, tokens array<string>").selectExpr("*", "transform(tokens, t -> 0) AS gold")
    keys = [(k, [0.1, 0.7, -0.2, 0.3], [0.2, -0.5, 0.9, 0.1, 0.4]) for k in ("0:a", "1:b", "0:c", "-1:b")]
    model = spark.createDataFrame([("en", k, u, v, 1.5) for k, u, v in keys], training.MODEL_SCHEMA)
    got, want = ({r["seq_id"]: (r["lang"], r["pred"]) for r in f(seqs, model).collect()} for f in (training.predict_joined, training.predict))
    assert got == want and len(got) == 4


READS = {"dominance": "lineitem", "offset_from_mean": "lineitem", "rank_methods": "lineitem", "score_pivot": "lineitem", "expand_vector": "lineitem", "expand_matrix": "lineitem", "join_cross_labels": "documents"}


@pytest.mark.parametrize("name", READS)
def test_query_reads_its_table(spark, name, tmp_path):
    from rankloom.plans import QUERIES

    table = READS[name]
    spark.read.parquet(f"{SF}/{table}.parquet").limit(0).write.parquet(f"{tmp_path}/{table}.parquet")
    assert QUERIES[name](spark, str(tmp_path)).count() == 0
    test_query_equals_sql(spark, name)


def test_recursion_walks_sequences_of_over_a_hundred_levels(spark):
    from rankloom.plans import analysis

    n = 100 * analysis.STRIDE + 40
    pots = spark.range(2).selectExpr("concat('s', id) AS seq_id", f"explode(sequence(1, CASE id WHEN 0 THEN {n} ELSE {analysis.STRIDE + 1} END)) AS pos")
    grid = pots.selectExpr("seq_id", "pos", "transform(sequence(0, CASE pos WHEN 1 THEN 3 ELSE 15 END), i -> CASE WHEN i % 4 = pos % 4 THEN 1L ELSE 0L END) AS g")
    grid = grid.groupBy("seq_id").agg(F.transform(F.array_sort(F.collect_list(F.struct("pos", "g"))), lambda r: r["g"]).alias("grid"))
    got = {r["seq_id"]: r for r in spark.sql(analysis.sql_viterbi_text("{grid}"), grid=grid).collect()}
    # position i scores one where its previous label (at the first, its label) is i modulo four
    assert {k: (len(r["path"]), r["score"]) for k, r in got.items()} == {"s0": (n, n - 1), "s1": (analysis.STRIDE + 1, analysis.STRIDE)}
