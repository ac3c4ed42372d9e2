"""Learners over the other tables: lines of orders as short sequences, labelled documents as
matrices; the parallel learner in rounds. Results of training, so
rows without SQL."""

from __future__ import annotations

import uuid

import numpy as np
import pandas as pd
from pyspark.sql import functions as F

from ..functions import text as T
from ..operators import dense, merging, training
from .learn import shared_folder
from .segment import seq, span_f1

Q: dict = {}
#: Labels of an order's lines, by number.
FLAGS = ("A", "N", "R")


def query(f):
    Q[f.__name__] = f
    return f


def label_runs(labels: np.ndarray) -> set[tuple[int, int, int]]:
    """(label, start, end) of each longest run of one label."""
    edges = [0, *(np.flatnonzero(np.diff(labels)) + 1).tolist(), len(labels)]
    return {(int(labels[a]), a, b) for a, b in zip(edges, edges[1:], strict=False) if b > a}


def order_lines(spark, sf_dir):
    """Sequences of the lines of an order: quantity buckets as tokens, return flags as labels (any
    other flag counts as N); the year the first line was shipped names the corpus."""
    at = F.array_position(F.array(*[F.lit(x) for x in FLAGS]), F.col("l_returnflag")) - 1
    label = F.when(at >= 0, at).otherwise(1).cast("int")
    bucket = F.coalesce(F.floor(F.col("l_quantity").cast("int") / 10).cast("string"), F.lit("-"))
    line = F.struct("l_linenumber", "l_partkey", "l_suppkey", bucket.alias("token"), label.alias("label"), F.coalesce(F.substring(F.col("l_shipdate").cast("string"), 1, 4), F.lit("-")).alias("year"))
    o = T.table(spark, sf_dir, "lineitem").groupBy("l_orderkey").agg(F.array_sort(F.collect_list(line)).alias("lines"))
    rest = F.col("l_orderkey") % 10
    split = F.when(rest == 0, "test").when(rest == 1, "dev").otherwise("train")
    return o.select(
        F.col("l_orderkey").cast("string").alias("seq_id"), F.col("l_orderkey").alias("doc_id"), F.lit(0).alias("sent_no"), F.lit(0).alias("part"),
        F.col("lines")[0]["year"].alias("lang"), split.alias("split"), (F.floor(F.col("l_orderkey") / 10) % 10).alias("fold"),
        F.col("lines.token").alias("tokens"), F.col("lines.label").alias("gold"),
    )


ORDER_LINES = (training.encode, label_runs, {})


@query
def fit_order_lines(spark, sf_dir):
    """Five learners on many short sequences with three labels: F1 of label runs, label error."""
    grid = spark.createDataFrame([(m, 10, 2) for m in training.METHODS], "method string, fraction int, epochs int")
    return training.runs(order_lines(spark, sf_dir), grid, labels=len(FLAGS), task=ORDER_LINES)


#: Rows and columns of a document's matrix: initial letter by word length.
INITIALS, LENGTHS = 26, 12


@query
def fit_documents(spark, sf_dir):
    """Good against other labelled documents of a language, each a matrix of its words' initial
    letters and lengths (scaled to length one), by four dense learners; every fifth is held out.
    One group holds a language's labelled documents, 2.5 kB each."""
    labels = T.table(spark, sf_dir, "labels").where("quality IS NOT NULL").select("doc_id", F.when(F.col("quality") == 1, 1.0).otherwise(-1.0).alias("y"))
    d = T.table(spark, sf_dir, "documents").where("lang IS NOT NULL").select("doc_id", "lang", "text").join(labels, "doc_id")
    w = d.select("doc_id", "lang", "y", F.explode(F.regexp_extract_all(F.lower("text"), F.lit("[a-z]+"), F.lit(0))).alias("w"))
    cell = (F.ascii("w") - ord("a")) * LENGTHS + F.least(F.char_length("w"), F.lit(LENGTHS)) - 1
    counted = w.groupBy("doc_id", "lang", "y", cell.alias("cell")).agg(F.count(F.lit(1)).alias("n"))
    rows = counted.groupBy("doc_id", "lang", "y").agg(F.collect_list("cell").alias("cells"), F.collect_list("n").alias("ns"))
    names = ("lang", "method", "n_train", "n_test", "mistakes", "accuracy", "rank")

    def run(key, pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values(["doc_id", "y"])
        flat = np.zeros((len(pdf), INITIALS * LENGTHS))
        for i, (cells, ns) in enumerate(zip(pdf["cells"], pdf["ns"], strict=True)):
            flat[i, cells] = ns
        flat /= np.linalg.norm(flat, axis=1, keepdims=True)
        xs, ys = flat.reshape(-1, INITIALS, LENGTHS), pdf["y"].to_numpy()
        train = (pdf["doc_id"] % 5 != 0).to_numpy()
        out = []
        for method in dense.METHODS:
            model, wrong = dense.fit(xs[train], ys[train], method, epochs=5)
            right = np.sign(np.einsum("nij,ij->n", xs[~train], model)) == ys[~train]
            accuracy = float(right.mean()) if len(right) else 0.0
            out.append((key[0], method, int(train.sum()), len(right), int(wrong), accuracy, int(np.linalg.matrix_rank(model))))
        return pd.DataFrame(out, columns=list(names))

    return rows.groupBy("lang").applyInPandas(run, "lang string, method string, n_train long, n_test long, mistakes long, accuracy double, rank int")


@query
def parallel_rounds(spark, sf_dir):
    """Word F1 on the test split after each of three merge rounds of the parallel learner."""
    s = seq(spark, sf_dir)
    held = s.where("split = 'test'")
    folder = f"{shared_folder(spark).rstrip('/')}/rankloom/merge-{uuid.uuid4().hex}"
    out = None
    for i, state in enumerate(merging.merge_rounds(s, folder), 1):
        pred = training.predict(held, state.select("corpus", "key", "left", "right", "gain"))
        both = T.positions(held).join(pred.drop("lang"), "seq_id").withColumn("pred", F.element_at("pred", F.col("pos").cast("int")))
        one = span_f1(both).withColumn("round", F.lit(i))
        out = one if out is None else out.unionByName(one)
    return out
