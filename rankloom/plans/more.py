"""Further queries: objectives, a mini-batch step, table functions, the online protocol, dense fits."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Window
from pyspark.sql import functions as F

from ..functions import table, text as T
from ..operators import dense
from ..operators import flat as A
from ..streaming import rounds as R
from . import segment as G
from .analysis import against_rest
from .workloads import _EV, rounds

Q: dict = {}
SQL: dict[str, str] = {}


def query(sql: str | None = None):
    def keep(f):
        Q[f.__name__] = f
        if sql:
            SQL[f.__name__] = sql
        return f

    return keep


@query(G.CHARS + " SELECT seq_id, pos, token FROM ch")
def tokenise_chars(spark, sf_dir):
    s = G.seq(spark, sf_dir).select("seq_id", F.posexplode("tokens").alias("i", "token"))
    return s.select("seq_id", (F.col("i") + 1).cast("long").alias("pos"), "token")


@query(G.SQL["decode_spans"])
def udtf_spans(spark, sf_dir):
    """Spans by a table function joined laterally; decode_spans is the form without Python."""
    table.register(spark)
    return spark.sql("SELECT s.seq_id, t.start, t.end FROM {seqs} s, LATERAL label_spans(s.gold) t", seqs=G.seq(spark, sf_dir).select("seq_id", "gold"))


@query(G.CHARS + " SELECT seq_id, sum(unicode(token) % 7 - 3)::BIGINT AS dot FROM ch GROUP BY seq_id")
def map_sparse_dot(spark, sf_dir):
    """Sparse count vector of a sentence's letters times a sparse weight vector, as maps."""
    n = G.seq(spark, sf_dir).select("seq_id", F.explode("tokens").alias("t")).groupBy("seq_id", "t").agg(F.count(F.lit(1)).alias("n"))
    maps = n.groupBy("seq_id").agg(F.map_from_entries(F.collect_list(F.struct("t", "n"))).alias("x"))
    weights = F.transform_values("x", lambda k, v: (F.ascii(k) % 7 - 3).cast("long"))
    product = F.map_values(F.map_zip_with("x", weights, lambda k, a, b: a * b))
    return maps.select("seq_id", F.aggregate(product, F.lit(0).cast("long"), lambda s, v: s + v).alias("dot"))


# the best paths under the toy weights, as a table beside the features
_BEST = G.SQL["viterbi_path"].replace("\nSELECT seq_id, t.path AS path", ",\nvb AS (SELECT seq_id, t.path AS path", 1) + ")"


@query(_BEST + f""", gs AS (SELECT seq_id, sum(({G.NUM} * 7 + cur * 3 + prev) % 11 - 5) AS gold FROM feat GROUP BY seq_id),
gp AS (SELECT seq_id, string_agg(cur::VARCHAR, '' ORDER BY pos) AS labels FROM ch GROUP BY seq_id),
nk AS (SELECT sum(power(({G.NUM} * 7 + c * 3 + p) % 11 - 5, 2)) AS norm_sq FROM (SELECT DISTINCT key FROM feat), lab)
SELECT (SELECT norm_sq FROM nk)::BIGINT AS norm_sq, sum(score - gold + (path <> labels)::INT)::BIGINT AS hinge, (SELECT norm_sq FROM nk) / 2 + sum(score - gold + (path <> labels)::INT) AS primal FROM vb JOIN gs USING (seq_id) JOIN gp USING (seq_id)""")
def primal_objective(spark, sf_dir):
    """Half the squared norm plus the structured hinge of the toy weights."""
    s = G.seq(spark, sf_dir)
    own = T.positions(s).select("seq_id", F.aggregate("keys", F.lit(0).cast("long"), lambda a, k: a + T.toy_weight(k, F.col("cur"), F.col("prev")).cast("long")).alias("x")).groupBy("seq_id").agg(F.sum("x").alias("gold"))
    labels = s.select("seq_id", F.array_join(F.col("gold").cast("array<string>"), "").alias("labels"))
    best = G.viterbi_path(spark, sf_dir)
    hinge = best.join(own, "seq_id").join(labels, "seq_id").agg(F.sum(F.col("score") - F.col("gold") + (F.col("path") != F.col("labels")).cast("int")).alias("hinge"))
    cells = [T.toy_weight(F.col("key"), F.lit(c), F.lit(p)) for c in range(4) for p in range(5)]
    norm = T.features(s).select("key").distinct().agg(F.sum(sum((x * x for x in cells[1:]), cells[0] * cells[0]).cast("long")).alias("norm_sq"))
    return norm.crossJoin(F.broadcast(hinge)).select("norm_sq", "hinge", (F.col("norm_sq") / 2 + F.col("hinge")).alias("primal"))  # one row each


@query(_BEST + """, d AS (SELECT key, cur AS c, prev AS p, 1 AS v FROM feat UNION ALL
SELECT key, substr(path, pos::INT, 1)::INT, CASE WHEN pos = 1 THEN 4 ELSE substr(path, pos::INT - 1, 1)::INT END, -1 FROM feat JOIN vb USING (seq_id))
SELECT key, c AS cur, p AS prev, sum(v)::BIGINT AS val FROM d GROUP BY ALL HAVING sum(v) <> 0""")
def minibatch_step(spark, sf_dir):
    """All mistakes of a batch under one fixed model: gold counts less those of the best paths."""
    weights = A.cell_table(lambda n, c, p: (n * 7 + c * 3 + p) % 11 - 5)
    counts = A.window_counts(G.seq(spark, sf_dir), predict=lambda flat: A.best_paths(flat, A.position_cells(flat, weights))[0])
    rows = counts.select(F.explode(A.window_keys()).alias("key"), "cur", "prev", "n")
    return rows.groupBy("key", "cur", "prev").agg(F.sum("n").alias("val")).where("val <> 0")


_CELLS = " ".join(f", sum(CASE WHEN loss = 1 AND prev = {j} THEN CASE WHEN y = {i} THEN 1 ELSE -1 END ELSE 0 END) OVER w AS g{i}{j}" for i in (0, 1) for j in (0, 1))


@query(_EV + f""", q AS (SELECT *, coalesce(lag(y) OVER (PARTITION BY user_id ORDER BY ts, event_id), 0) AS prev FROM r),
c AS (SELECT event_id, user_id, ts, sum(loss) OVER w AS eta{_CELLS} FROM q WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING)),
v AS (SELECT *, eta - (f + sqrt(greatest(f * f - 4 * power(g00 * g11 - g01 * g10, 2), 0))) / 4 AS value FROM (SELECT *, (g00 * g00 + g01 * g01 + g10 * g10 + g11 * g11)::DOUBLE AS f FROM c))
SELECT event_id, round(value, 6) AS value, round(value - lag(value, 1, 0) OVER (PARTITION BY user_id ORDER BY ts, event_id), 6) AS increment FROM v""")
def dual_increment(spark, sf_dir):
    """Dual value after each round of the last-label predictor and its increments; the leading
    singular value of the 2 x 2 accumulator is in closed form."""
    order = Window.partitionBy("user_id").orderBy("ts", "event_id")
    w = order.rowsBetween(Window.unboundedPreceding, 0)
    r = rounds(spark, sf_dir).withColumn("prev", F.coalesce(F.lag("y").over(order), F.lit(0)))
    cell = lambda i, j: F.sum(F.when((F.col("loss") == 1) & (F.col("prev") == j), F.when(F.col("y") == i, 1).otherwise(-1)).otherwise(0)).over(w)
    c = r.select("event_id", "user_id", "ts", F.sum("loss").over(w).alias("eta"), *[cell(i, j).alias(f"g{i}{j}") for i in (0, 1) for j in (0, 1)])
    f = F.expr("CAST(g00 * g00 + g01 * g01 + g10 * g10 + g11 * g11 AS DOUBLE)")
    det = F.expr("CAST(g00 * g11 - g01 * g10 AS DOUBLE)")
    v = c.withColumn("value", F.col("eta") - (f + F.sqrt(F.greatest(f * f - 4 * det * det, F.lit(0.0)))) / 4)
    return v.select("event_id", F.round("value", 6).alias("value"), F.round(F.col("value") - F.lag("value", 1, 0.0).over(order), 6).alias("increment"))


@query()
def approx_keys(spark, sf_dir):
    """Distinct template keys by language, estimated in one pass."""
    return G.feats(spark, sf_dir).groupBy("lang").agg(F.approx_count_distinct("key", 0.02).alias("n_keys"))


@query()
def online_rounds(spark, sf_dir):
    """The online protocol: mistakes of each user's learner, by day."""
    return R.tumbling(R.learn_batch(T.table(spark, sf_dir, "events")))


@query()
def fit_dense(spark, sf_dir):
    """One label against the rest on vectors read as 8 x 8 matrices, by four learners; every
    vector takes part in each label's problem, whose rows are one group each."""
    e = against_rest(T.table(spark, sf_dir, "embeddings"))

    def run(key, pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("vec_id")
        xs = np.stack(pdf["embedding"]).astype(float).reshape(-1, 8, 8)
        ys = np.where(pdf["label"] == key[0], 1.0, -1.0)
        train = (pdf["vec_id"] % 5 != 0).to_numpy()
        out = []
        for m in dense.METHODS:
            w, wrong = dense.fit(xs[train], ys[train], m)
            s = np.linalg.svd(w, compute_uv=False)
            right = np.sign(np.einsum("nij,ij->n", xs[~train], w)) == ys[~train]
            out.append((int(key[0]), m, int(train.sum()), int(wrong), float(right.mean()) if len(right) else 0.0, int((s > 1e-9 * max(s[0], 1e-300)).sum()) if s[0] > 0 else 0))
        return pd.DataFrame(out, columns=["target", "method", "n_train", "mistakes", "accuracy", "rank"])

    return e.groupBy("target").applyInPandas(run, "target int, method string, n_train long, mistakes long, accuracy double, rank int")
