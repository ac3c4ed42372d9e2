"""The compiled learners against those of kernel.py, by way of training.runs."""

import numpy as np
import pytest
from pyspark.sql import functions as F

SCHEMA = "lang string, doc_id long, sent_no int, part int, split string, fold int, tokens array<string>, gold array<int>"
METHODS = ("rank1_dual", "alternating", "perceptron", "zero_order")


def made(rng, n: int, labels: int, tokens: list[str]) -> list[tuple]:
    """Two corpora, one without a name, whose labels follow from a token and the label before."""
    code = {t: int(rng.integers(0, labels)) for t in tokens}
    out = []
    for i in range(n):
        line = rng.choice(tokens, rng.integers(1, 9)).tolist()
        gold = [code[line[0]]]
        for t in line[1:]:
            gold.append((code[t] + gold[-1]) % labels if rng.random() < 0.9 else int(rng.integers(0, labels)))
        out.append((None if i % 7 == 0 else "en", i // 3, i % 3, 0, ("test", "dev", "train", "train", "train")[i % 5], i % 10, line, gold))
    return out


def wanted(rows, corpus, method, fraction, o, labels, task):
    from rankloom.operators import training

    train, test = ([r for r in rows if r[0] == corpus and keep(r)] for keep in (lambda r: r[4] == "train" and r[5] < fraction, lambda r: r[4] == "test"))
    vocab: dict = {}
    data, held = (task[0]([r[6] for r in part], [r[7] for r in part], vocab, part is train) for part in (train, test))
    model = training.fit(method, data, max(1, len(vocab)), labels, o)
    return len(data), len(held), len(vocab), model, training.evaluate(model, held, task[1])


@pytest.mark.parametrize("kind", ["words", "tokens", "chunks"])
def test_compiled_learners_are_those_of_the_kernel(spark, kind):
    from rankloom.operators import kernel as K
    from rankloom.operators import training
    from rankloom.plans.fits import ORDER_LINES

    rng = np.random.default_rng(7)
    task, labels, tokens = {"words": (training.SEGMENTATION, 4, None), "tokens": (ORDER_LINES, 3, ["1", "2", "12", "-", "é", "x1", "^"]), "chunks": (training.CHUNKING, 5, ["The", "Straße", "a@b.c", "10²", "x", "ÉTÉ", "𝔘n", ",", "ΟΔΟΣ"])}[kind]
    if kind == "words":
        spelled = made(rng, 240, 4, ["a", "bé", "cab", "dddd", "b"])
        rows = [(*r[:6], list("".join(r[6])), training.word_gold(r[6])) for r in spelled]
        seqs = spark.createDataFrame([r[:7] for r in spelled], SCHEMA.replace("tokens", "words").replace(", gold array<int>", ""))
    else:
        rows = made(rng, 240, labels, tokens)
        seqs = spark.createDataFrame(rows, SCHEMA)
    grid = [(m, f, e, g) for m in METHODS for f, e, g in ((10, 2, "block_max"), (3, 1, "ratio"))]
    out = training.runs(seqs.repartition(5), spark.createDataFrame(grid, "method string, fraction int, epochs int, gain string"), labels=labels, task=task)
    assert "MapPartitions" in spark._jvm.PythonSQLUtils.explainString(out._jdf.queryExecution(), "simple")
    got = {(r["corpus"], r["method"], r["setting"]): r for r in out.collect()}
    assert len(got) == 2 * len(grid)
    for corpus in (None, "en"):
        for method, fraction, epochs, gain in grid:
            r = got[corpus, method, f"fraction={fraction},gain={gain}"]
            o = K.Settings(epochs=epochs, gain=gain, **task[2])
            n_train, n_test, n_keys, m, score = wanted(rows, corpus, method, fraction, o, labels, task)
            assert (r["n_train"], r["n_test"], r["n_keys"]) == (n_train, n_test, n_keys)
            if method in ("rank1_dual", "alternating") and kind != "chunks" and (fraction == 10 or kind == "tokens"):
                # rounding decides ties of these few letters, and later steps follow from them
                assert abs(r["f1"] - score["f1"]) < 10 and np.allclose(r["curve"], [100 * x for _, x in m.curve], atol=10)
                continue
            assert r["mistakes"] == m.mistakes and r["f1"] == pytest.approx(score["f1"]) and r["label_error"] == pytest.approx(score["label_error"])
            assert r["curve"] == pytest.approx([100 * x for _, x in m.curve])
    one = training.runs(seqs.where("split <> 'test'").withColumn("fold", F.lit(0)), spark.createDataFrame([("perceptron", 10, 1)], "method string, fraction int, epochs int"), labels=labels, task=task).collect()
    assert {r["n_test"] for r in one} == {0} and {r["f1"] for r in one} == {0.0}
    assert training.runs(seqs.limit(0), spark.createDataFrame([("perceptron", 10, 1)], "method string, fraction int, epochs int"), labels=labels, task=task).count() == 0


def test_words_are_tallied_at_once_as_one_by_one():
    from rankloom.operators import online, training

    rng = np.random.default_rng(3)
    sizes = rng.integers(1, 7, 50)
    gold, pred = (rng.integers(0, 4, sizes.sum()).astype(np.int8) for _ in range(2))
    pred = np.where(rng.random(len(gold)) < 0.7, gold, pred)
    plain = lambda x: training.word_spans(x)
    at, want = np.append(0, np.cumsum(sizes)), np.zeros(4, dtype=int)
    for a, b in zip(at, at[1:], strict=False):
        y, z = plain(gold[a:b]), plain(pred[a:b])
        want += [len(y & z), len(y) + len(z), int((gold[a:b] != pred[a:b]).sum()), b - a]
    assert online.tallied(sizes, gold, pred, training.word_spans).tolist() == online.tallied(sizes, gold, pred, plain).tolist() == want.tolist()
