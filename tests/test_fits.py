"""Numbering, passages, merge rounds, and the learners over the other tables."""

from pathlib import Path

import numpy as np
import pytest
from pyspark.sql import functions as F

SF = "/root/testdata/sf0.001"
tables = pytest.mark.skipif(not Path(SF).is_dir(), reason="no test tables")


def test_numbers_follow_the_whole_order(spark):
    from rankloom.operators.numbering import numbered, tile

    rng = np.random.default_rng(2)
    rows = [(int(rng.integers(1, 4)), "".join(rng.choice(list("abc"), rng.integers(1, 6))) + f"{i}") for i in range(300)]
    df = spark.createDataFrame(rows, "n long, key string")
    got = numbered(df, "key", F.substring("key", 1, 2), -F.col("n")).collect()
    order = sorted(rows, key=lambda r: (-r[0], r[1]))
    assert sorted((r["idx"], r["n"], r["key"]) for r in got) == [(i, *r) for i, r in enumerate(order)]
    assert numbered(df.limit(0), "key", F.substring("key", 1, 2)).count() == 0
    for total in (1, 3, 4, 10, 11):
        tiles = [r[0] for r in spark.range(total).orderBy("id").select(tile(F.col("id"), F.lit(total), 4)).collect()]
        assert tiles == [i + 1 for i, part in enumerate(np.array_split(range(total), 4)) for _ in part]


def test_passages_are_found_wherever_they_start(spark):
    from rankloom.plans.workloads import passage_hits

    texts = ["one two  three four five six seven eight", "xone two  three four five six seveny", "tiny text here", None, "", "a b c d e f g h i j k", "two  three"]
    passages = ["ne two  three four five six seve", "two  three", "ny", "tiny text", "", " b c d e f g h ", "b c d e f g h i j x", "one", "one", None, "text "]
    docs = spark.createDataFrame(list(enumerate(texts)) + [(5, texts[5])], "doc_id long, text string")
    bench = spark.createDataFrame([(p,) for p in passages], "text string")
    want = {}
    for i, t in [*enumerate(texts), (5, texts[5])]:
        n = sum(p is not None and t is not None and p in t for p in passages)
        if n:
            want[i] = want.get(i, 0) + n
    assert {r["doc_id"]: r["n"] for r in passage_hits(docs, bench).collect()} == want
    assert passage_hits(docs.limit(0), bench).count() == 0 and passage_hits(docs, bench.limit(0)).count() == 0


@tables
def test_one_shard_and_round_is_the_sequential_learner(spark, tmp_path):
    from rankloom.operators import kernel as K
    from rankloom.operators import merging, training
    from rankloom.plans.segment import seq

    s = seq(spark, SF).where("lang = 'de' AND fold = 0")
    pdf = s.where("split = 'train'").toPandas().sort_values(["doc_id", "sent_no", "part"])
    vocab: dict = {}
    data = training.encode(pdf["tokens"], pdf["gold"], vocab, True)
    want = K.fit_rank1(data, len(vocab), 4, K.Settings(epochs=1)).g
    one, two = (x.toPandas() for x in merging.merge_rounds(s, str(tmp_path / "a"), rounds=2, shards=1))
    at = [vocab[k] for k in one["key"]]
    assert len(one) == len(two) == len(vocab) and np.array_equal(np.stack(one["g"]).reshape(-1, 4, 5), want[at])
    assert not np.array_equal(np.stack(two["g"]), np.stack(one["g"]))
    for state in (one, two):
        assert abs(sum((np.stack(state["left"]) ** 2).ravel()) - 1) < 1e-9 and abs(sum((np.stack(state["right"]) ** 2).ravel()) - 1) < 1e-9
        assert abs(state["gain"].iloc[0] - K.block_sigmas(np.stack(state["g"]).reshape(-1, 4, 5)).max()) < 1e-6
    many = merging.merge_rounds(s, str(tmp_path / "b"), rounds=1, shards=3)[0].toPandas()
    assert len(many) == len(vocab) and np.abs(np.stack(many["g"])).sum() > 0
    assert merging.merge_rounds(s.limit(0), str(tmp_path / "c"), rounds=2)[1].count() == 0


@tables
def test_learners_over_order_lines_and_documents(spark):
    from rankloom.plans import QUERIES
    from rankloom.plans.fits import label_runs

    assert label_runs(np.array([1, 1, 0, 2, 2])) == {(1, 0, 2), (0, 2, 3), (2, 3, 5)} and label_runs(np.array([], dtype=int)) == set()
    rows = QUERIES["fit_order_lines"](spark, SF).collect()
    assert {r["method"] for r in rows} == {"rank1_dual", "alternating", "perceptron", "crf_l2", "crf_l1"}
    orders = spark.read.parquet(f"{SF}/lineitem.parquet").select("l_orderkey").distinct()
    assert sum(r["n_train"] for r in rows if r["method"] == "perceptron") == orders.where("l_orderkey % 10 > 1").count()
    dense = QUERIES["fit_documents"](spark, SF).collect()
    assert {r["method"] for r in dense} == {"rank1", "trace_norm", "free", "greedy"} and all(0 <= r["accuracy"] <= 1 for r in dense)


def test_packed_sequences_give_the_keys_of_encode():
    from rankloom.operators import kernel as K
    from rankloom.operators import packed, training

    assert packed.Pack(training.keys_of).place.itemsize + packed.Pack(training.keys_of).gold.itemsize == 5  # bytes a position; lists of keys took over 80
    rng = np.random.default_rng(5)
    words = [["".join(rng.choice(list("ab^$"), rng.integers(1, 4))) for _ in range(rng.integers(1, 6))] for _ in range(60)]
    for task, s in ((training.SEGMENTATION, 4), (training.CHUNKING, 3)):
        chunks = task is training.CHUNKING
        pairs = [(w, rng.integers(0, 3, len(w)).tolist()) if chunks else training.unpacked(" ".join(w), None) for w in words]
        marks = rng.integers(-1, 4, len(pairs))
        pack = training.new_pack(task)
        for (tokens, gold), mark in zip(pairs, marks.tolist(), strict=True):
            line = " ".join(tokens), "".join(chr(97 + g) for g in gold)
            assert training.unpacked(*line) == (tokens, gold)
            pack.add(tokens, gold, mark)
        pack.done()
        for most in (0, 2, 4):
            train, test = (marks >= 0) & (marks < most), marks < 0
            vocab: dict = {}
            want = [task[0]([pairs[i][0] for i in np.flatnonzero(m)], [pairs[i][1] for i in np.flatnonzero(m)], vocab, m is train) for m in (train, test)]
            got = pack.split(train, test)
            assert chunks or got[2] == len(vocab)
            for a, b in zip(want, got[:2], strict=True):
                assert len(a) == len(b) and all(np.array_equal(x[0], y[0]) and np.array_equal(x[1], y[1]) for x, y in zip(a, b, strict=True))
            if most:
                n = max(1, len(vocab))
                for method in training.METHODS if not chunks else ("perceptron",):
                    a, b = (training.fit(method, d, n, s, K.Settings(epochs=2, log=log)) for d, log in ((want[0], True), (got[0], False)))
                    assert a.curve == b.curve and a.mistakes == sum(r[2] for r in a.rounds) == b.mistakes and not b.rounds
                    assert all(np.allclose(x, y) for x, y in ((a.left, b.left), (a.weights, b.weights)) if x is not None)


@tables
def test_a_grid_is_not_a_copy_of_the_sequences_for_each_row(spark):
    from rankloom.operators import training
    from rankloom.plans.segment import seq

    s = seq(spark, SF).where("lang = 'de' AND fold = 0")
    grid = spark.createDataFrame([("perceptron", 10, 1, i) for i in range(3 * training.SHARES)], "method string, fraction int, epochs int, steps int")
    rows = training.runs(s, grid)
    assert sorted(r["setting"] for r in rows.collect()) == sorted(f"fraction=10,steps={i}" for i in range(3 * training.SHARES)) and len({r["f1"] for r in rows.collect()}) == 1
    dealt = spark._jvm.PythonSQLUtils.explainString(rows._jdf.queryExecution(), "simple")
    assert "MapInPandas" in dealt and "FlatMapGroups" not in dealt
    assert training.runs(s.limit(0), grid).count() == 0


@tables
def test_crfs_over_blocks_are_those_of_one_process(spark, monkeypatch):
    from rankloom.operators import kernel as K
    from rankloom.operators import spread, training
    from rankloom.plans.segment import seq

    monkeypatch.setattr(spread, "BLOCK", 2_000)  # several blocks a task
    monkeypatch.setattr(training, "fit", None)  # no task trains a whole corpus
    s = seq(spark, SF).where("lang = 'de'").withColumn("lang", F.when(F.col("fold") < 10, F.lit(None).cast("string")))
    grid = spark.createDataFrame([("crf_l2", 4, 3), ("crf_l1", 10, 2)], "method string, fraction int, epochs int")
    rows = {r["method"]: r for r in training.runs(s, grid).collect()}
    pdf = s.toPandas().sort_values(["doc_id", "sent_no", "part"])
    for method, fraction, epochs in (("crf_l2", 4, 3), ("crf_l1", 10, 2)):
        train, test = pdf[(pdf["split"] == "train") & (pdf["fold"] < fraction)], pdf[pdf["split"] == "test"]
        vocab: dict = {}
        data, held = training.encode(train["tokens"], train["gold"], vocab, True), training.encode(test["tokens"], test["gold"], vocab, False)
        want = K.fit_crf(data, len(vocab), 4, 1.0 if method == "crf_l2" else 0.0, 0.1 if method == "crf_l1" else 0.0, epochs, training.CRF_STOP)
        score, got = training.evaluate(want, held), rows[method]
        assert (got["corpus"], got["n_train"], got["n_test"], got["n_keys"]) == (None, len(data), len(held), len(vocab)) and got["setting"] == f"fraction={fraction}"
        assert np.allclose(got["curve"], [100 * x for _, x in want.curve], atol=0.1) and abs(got["f1"] - score["f1"]) < 0.5 and abs(got["label_error"] - score["label_error"]) < 0.5
    assert training.runs(s.limit(0), grid).count() == 0
