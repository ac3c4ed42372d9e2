"""Queries on how the methods behave: averages of factors, convergence of the power steps, bounds on
recorded rounds, a preference task, scoring outside the training tables, an interval join."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Window
from pyspark.sql import functions as F

from ..functions import text as T
from ..operators import flat as A
from ..operators import kernel as K
from ..operators import spectra as S
from ..operators import training
from . import segment as G
from . import workloads as W

Q: dict = {}
SQL: dict[str, str] = {}


def query(sql: str | None = None):
    def keep(f):
        Q[f.__name__] = f
        if sql:
            SQL[f.__name__] = sql
        return f

    return keep


@query(G.FEATS.replace("feat AS (SELECT seq_id, lang, split,", "feat AS (SELECT seq_id, lang, split, fold,") + """, d AS (SELECT lang, fold, key, cur AS c, prev AS p, 1 AS v FROM feat WHERE split = 'train' UNION ALL SELECT lang, fold, key, 0, CASE WHEN pos = 1 THEN 4 ELSE 0 END, -1 FROM feat WHERE split = 'train'),
g AS (SELECT lang, fold, key, c, p, sum(v)::DOUBLE AS v FROM d GROUP BY ALL HAVING sum(v) <> 0),
dp AS (SELECT lang, fold, key, c, sum(v) * 0.1 / 20 AS x FROM g GROUP BY ALL),
dq AS (SELECT g.lang, g.fold, g.key, g.p, (sum(v) * 0.1 + sum(v * x)) / 20 AS y FROM g JOIN dp ON g.lang = dp.lang AND g.fold = dp.fold AND g.key = dp.key AND g.c = dp.c GROUP BY ALL)
SELECT lang, key, 'left' AS side, c AS idx, round(0.1 + sum(x) / 10, 6) AS avg FROM dp GROUP BY lang, key, c UNION ALL SELECT lang, key, 'right', p, round(0.1 + sum(y) / 10, 6) FROM dq GROUP BY lang, key, p""")
def average_factors(spark, sf_dir):
    """Mean of ten snapshots of the factors, one a training fold: constant factors 0.1 after one
    correction by the fold's batch, gain 20. A key's block is one row, so a fold takes one shuffle."""
    g = A.mistake_counts(G.seq(spark, sf_dir).where("split = 'train'"), "lang", "fold")
    rows = g.groupBy("lang", "fold", "key").agg(F.collect_list(F.struct("c", "p", F.col("v").cast("double").alias("v"))).alias("m"))  # 20 cells at most
    cells = lambda name, i: F.filter("m", lambda y: y[name] == i)
    x = F.transform(F.sequence(F.lit(0), F.lit(3)), lambda c: F.struct(F.lit("left").alias("side"), c.alias("idx"), (F.aggregate(cells("c", c), F.lit(0.0), lambda s, y: s + y["v"]) * 0.1 / 20).alias("d"), F.exists("m", lambda y: y["c"] == c).alias("on")))
    rows = rows.withColumn("x", x)
    right = F.transform(F.sequence(F.lit(0), F.lit(4)), lambda p: F.struct(F.lit("right").alias("side"), p.alias("idx"), (F.aggregate(cells("p", p), F.lit(0.0), lambda s, y: s + y["v"] * (F.col("x")[y["c"]]["d"] + 0.1)) / 20).alias("d"), F.exists("m", lambda y: y["p"] == p).alias("on")))
    long = rows.select("lang", "key", F.explode(F.concat("x", right)).alias("z")).where("z.on")
    return long.groupBy("lang", "key", "z.side", "z.idx").agg(F.round(F.sum("z.d") / 10 + 0.1, 6).alias("avg"))


@query(G._BI + """, e AS (SELECT lang, count(*) AS n FROM (SELECT lang, seq_id, bool_and(cur = 0) AS ok FROM feat WHERE split = 'train' GROUP BY ALL) WHERE NOT ok GROUP BY lang),
z AS (SELECT lang, sum(w * w) AS sq FROM (SELECT lang, key, c, sum(v) AS w FROM d WHERE split = 'train' GROUP BY ALL) GROUP BY lang)
SELECT lang, round(max(n) - max(s1) * max(s1) / 2 - max(sq) / 2, 4) AS dual FROM sv JOIN e USING (lang) JOIN z USING (lang) GROUP BY lang""")
def dual_objective_zero(spark, sf_dir):
    """The dual value of the model with a zero-order part: half its squared counts come off too."""
    z = G.zero_order_update(spark, sf_dir).groupBy("lang").agg(F.sum(F.col("w") * F.col("w")).alias("sq"))
    n = G.seq(spark, sf_dir).where("split = 'train'").where(~F.forall("gold", lambda x: x == 0)).groupBy("lang").agg(F.count(F.lit(1)).alias("n"))
    return G.conj(spark, sf_dir).join(n, "lang").join(z, "lang").select("lang", F.round(F.col("n") - F.col("s") * F.col("s") / 2 - F.col("sq") / 2, 4).alias("dual"))


_TWO = "CASE WHEN c IN (0, 3) THEN 0 ELSE 1 END AS i, CASE WHEN p IN (0, 3) THEN 0 ELSE 1 END AS j"


@query(G._BI + f""", x AS (SELECT lang, s1 AS s FROM sv UNION ALL SELECT lang, s2 FROM sv), r AS (SELECT lang, s, row_number() OVER (PARTITION BY lang ORDER BY s DESC) AS rn FROM x),
ra AS (SELECT lang, max(CASE WHEN rn = 2 THEN s END) / max(CASE WHEN rn = 1 THEN s END) AS ratio FROM r GROUP BY lang),
ds AS (SELECT lang, seq_id, sum(v * v) AS sq FROM (SELECT lang, seq_id, key, {_TWO}, sum(v) AS v FROM d WHERE split = 'train' AND p < 4 GROUP BY ALL) GROUP BY lang, seq_id),
m AS (SELECT lang, count(*) AS n, sum(sq) AS sq FROM ds GROUP BY lang), k AS (SELECT lang, 2 * count(*) AS side FROM sv GROUP BY lang)
SELECT lang, n, side, sq::BIGINT AS sq, ratio < 1 AS premise_ok, CASE WHEN ratio < 1 THEN round(0.5 / n + 2.0 * side / n * sq / (1 - ratio), 2) END AS bound FROM m JOIN ra USING (lang) JOIN k USING (lang)""")
def regret_bound(spark, sf_dir):
    """The regret bound of a unit comparator on two-label blocks, c = 1; null where the two leading
    singular values tie."""
    two = lambda c: F.when(F.col(c).isin(0, 3), 0).otherwise(1)
    d = G.mistakes(spark, sf_dir, "split").where("split = 'train' AND p < 4").groupBy("lang", "seq_id", "key", two("c").alias("i"), two("p").alias("j")).agg(F.sum("v").alias("v"))
    m = d.groupBy("lang", "seq_id").agg(F.sum(F.col("v") * F.col("v")).alias("sq")).groupBy("lang").agg(F.count(F.lit(1)).alias("n"), F.sum("sq").alias("sq"))
    # a language's two largest values come from the two largest s1 and the largest s2 (which is a
    # candidate only beside its own s1) of each of 64 groups of its keys
    part = G.block_spectra(spark, sf_dir).withColumn("part", F.pmod(F.crc32("key"), F.lit(64)))
    rn = F.row_number().over(Window.partitionBy("lang", "part").orderBy(F.desc("s1")))
    few = part.withColumn("rn", rn).groupBy("lang").agg(F.collect_list(F.when(F.col("rn") <= 2, F.col("s1"))).alias("a"), F.max("s2").alias("b"), (2 * F.count(F.lit(1))).alias("side"))
    t = F.sort_array(F.concat("a", F.array("b")), asc=False)
    ratio = few.select("lang", "side", (t[1] / t[0]).alias("ratio"))
    j = m.join(ratio, "lang")
    bound = F.round(0.5 / F.col("n") + 2.0 * F.col("side") / F.col("n") * F.col("sq") / (1 - F.col("ratio")), 2)
    return j.select("lang", "n", "side", "sq", (F.col("ratio") < 1).alias("premise_ok"), F.when(F.col("ratio") < 1, bound).alias("bound"))


@query("SELECT a.event_id AS click_id, b.event_id AS purchase_id FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR WHERE a.event_type = 'click' AND b.event_type = 'purchase'")
def join_interval(spark, sf_dir):
    """Purchases within an hour after a click of the same user. Both sides meet on (user, hour), so
    that a busy user is split by time; streaming.rounds.pair_stream is the live form."""
    e = T.table(spark, sf_dir, "events").select("event_id", "user_id", "event_type", F.unix_micros(F.col("ts").cast("timestamp")).alias("us"))
    hour = F.floor(F.col("us") / 3_600_000_000)
    a = e.where("event_type = 'click'").select(F.col("event_id").alias("click_id"), "user_id", F.col("us").alias("at"), F.explode(F.array(hour, hour + 1)).alias("hour"))
    b = e.where("event_type = 'purchase'").select(F.col("event_id").alias("purchase_id"), "user_id", "us", hour.alias("hour"))
    return a.join(b, ["user_id", "hour"]).where((F.col("us") >= F.col("at")) & (F.col("us") <= F.col("at") + 3_600_000_000)).select("click_id", "purchase_id")


def against_rest(vectors):
    """Every vector once for each label that occurs; labels are classes, so one small row has all."""
    labels = vectors.where("label IS NOT NULL").agg(F.collect_set(F.col("label").cast("int")).alias("targets"))
    every = vectors.select("vec_id", "embedding", "label").crossJoin(F.broadcast(labels))
    return every.select("vec_id", "embedding", "label", F.explode("targets").alias("target"))


def by_target(spark, sf_dir, run, schema: str):
    """One group for each label of the vectors, against the rest; run(target, xs, ys) gives rows."""
    e = against_rest(T.table(spark, sf_dir, "embeddings"))
    names = [c.split()[0] for c in schema.split(", ")]

    def group(key, pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("vec_id")
        xs = np.stack(pdf["embedding"]).astype(float).reshape(-1, 8, 8)
        return pd.DataFrame(run(int(key[0]), xs, np.where(pdf["label"] == key[0], 1.0, -1.0)), columns=names)

    return e.groupBy("target").applyInPandas(group, schema)


def play(xs: np.ndarray, ys: np.ndarray):
    """Mistakes of the rank-one learner in order: (accumulator before, mistake matrix, model before)."""
    g, w = np.zeros(xs.shape[1:]), np.zeros(xs.shape[1:])
    for x, y in zip(xs, ys, strict=True):
        if y * float((w * x).sum()) > 0:
            continue
        yield g.copy(), y * x, w.copy()
        g += y * x
        w = S.conjugate_gradient(g)


def bound_rows(target: int, xs: np.ndarray, ys: np.ndarray) -> list[tuple]:
    steps = list(play(xs, ys))
    checks = [S.second_order_bound(g, d) for g, d, _ in steps]
    ratios = [S.worst_ratio(g, d) for g, d, _ in steps]
    ds = [d for _, d, _ in steps]
    u = S.conjugate_gradient(sum(ds))
    hinge = lambda w, d: max(0.0, 1.0 - float((w * d).sum()))
    n = len(xs)
    regret = sum(hinge(w, d) - hinge(u, d) for _, d, w in steps) / n
    bound = S.regret_bound(float((u**2).sum()), 1.0, n, min(xs.shape[1:]), [float((d**2).sum()) for d in ds], ratios)
    _, margin = S.trace_norm_margin(ds, iterations=200)
    ratio, ok = S.ratio_bound(ds, margin)
    closed = S.closed_regret_bound(float((u**2).sum()), 1.0, n, ds, margin)
    return [(target, n, len(ds), sum(c[2] for c in checks), sum(c[2] and c[0] > c[1] * (1 + 1e-9) + 1e-9 for c in checks), regret, bound, max(ratios), margin, ratio, ok, closed)]


@query()
def bound_checks(spark, sf_dir):
    """Bounds on the rounds of the rank-one learner over 8 x 8 vectors: second-order bound (rounds
    with its premise, and how many of those it fails on: none), regret and its bound, the ratio of
    singular values and its bound, and the regret bound without ratios, where a margin exists."""
    return by_target(spark, sf_dir, bound_rows, "target int, n_rounds long, mistakes long, premise long, violations long, regret double, regret_bound double, worst_ratio double, margin double, ratio_bound double, ratio_premise boolean, closed_bound double")


@query()
def smoothness_bounds(spark, sf_dir):
    """Strong smoothness of half the squared Schatten-p norm on the recorded rounds: how often the
    bound holds and how far above the value it is, beside the second-order bound of rank one."""

    def run(target, xs, ys):
        steps, out = list(play(xs, ys)), []
        for p in (2.0, 4.0, 8.0, 32.0):
            pairs = [S.smoothness_bound(g, d, p) for g, d, _ in steps if g.any()]
            out.append((target, p, len(pairs), sum(v > b * (1 + 1e-9) + 1e-9 for v, b in pairs), float(np.mean([b - v for v, b in pairs])) if pairs else 0.0))
        return out

    return by_target(spark, sf_dir, run, "target int, p double, rounds long, violations long, mean_slack double")


@query()
def average_matrix_rank(spark, sf_dir):
    """The mean of rank-one snapshots has a higher rank; the product of mean factors hasn't."""

    def run(target, xs, ys):
        mean, left, right, n = np.zeros((8, 8)), np.zeros(8), np.zeros(8), 0
        for g, d, _ in play(xs, ys):
            gain, u, v, _ = S.leading_pair(g + d)
            if float(u @ left + v @ right) < 0:  # (-u, -v) is the same model
                u, v = -u, -v
            mean, left, right, n = mean + gain * np.outer(u, v), left + np.sqrt(gain) * u, right + np.sqrt(gain) * v, n + 1
        both = np.outer(left, right) / max(n, 1) ** 2
        mean = mean / max(n, 1)
        off = float(np.linalg.norm(mean - both) / max(np.linalg.norm(mean), 1e-300))
        return [(target, n, int(np.linalg.matrix_rank(mean)), int(np.linalg.matrix_rank(both)), off)]

    return by_target(spark, sf_dir, run, "target int, snapshots long, rank_of_mean int, rank_of_factors int, distance double")


@query()
def power_init_compare(spark, sf_dir):
    """Steps until the right vector moves by less than 1e-6 (500 at most), from constant, random
    and warm starts, on accumulators of growing prefixes of the mistakes."""

    def run(target, xs, ys):
        out, steps = [], list(play(xs, ys))
        for i in sorted({len(steps) * k // 10 for k in range(1, 11)} - {0}):
            g, d, _ = steps[i - 1]
            m, warm = g + d, S.leading_pair(g)[2] if g.any() else "constant"
            for name, init in (("constant", "constant"), ("random", "random"), ("warm", warm)):
                _, _, value, n = S.power(m, init, 500, tol=1e-6)
                out.append((target, i, name, n, abs(value), float(np.linalg.norm(m, 2))))
        return out

    return by_target(spark, sf_dir, run, "target int, mistakes long, init string, steps int, value double, sigma double")


@query()
def power_trace(spark, sf_dir):
    """How far each of eight inner steps moves the factors, on the development split, by tenths of
    a language's rounds."""

    def trace(corpus, pack) -> list[tuple]:
        data, _, n_keys = pack.split(pack.marks >= 0, pack.marks < 0)
        found: dict[tuple[int, int], list] = {}  # number, sum and largest of a part's step

        def watch(t: int, moved: list[float]) -> None:
            for i, m in enumerate(moved, 1):
                x = found.setdefault(((t - 1) * 10 // max(1, len(data)), i), [0, 0.0, 0.0])
                x[0], x[1], x[2] = x[0] + 1, x[1] + m, max(x[2], m)

        K.fit_rank1(data, max(1, n_keys), 4, K.Settings(epochs=1, steps=8, log=False, watch=watch))
        return [(corpus, part, step, n, total / n, most) for (part, step), (n, total, most) in sorted(found.items())]

    dev = training.lines(G.seq(spark, sf_dir, deal=False).where("split = 'dev'"), training.SEGMENTATION).withColumns({"share": F.lit(0), "mark": F.lit(0)})
    return training.by_group(dev, training.SEGMENTATION, lambda corpus, _, pack: trace(corpus, pack), "corpus string, part long, step long, n long, mean_moved double, max_moved double")


@query()
def fit_preference(spark, sf_dir):
    """Whether a line is returned, from market segment and brand: each line is a matrix with one
    cell, so counts by cell are all that learners need. Orders divisible by five test. The group has
    a row for each (segment, brand), whatever the number of lines."""
    t = lambda n: T.table(spark, sf_dir, n)
    li = t("lineitem").select("l_orderkey", "l_partkey", (F.col("l_returnflag") == "R").cast("int").alias("y"))
    o, c, p = t("orders").select("o_orderkey", "o_custkey"), t("customer").select("c_custkey", "c_mktsegment"), t("part").select("p_partkey", "p_brand")
    j = li.join(o, F.col("l_orderkey") == F.col("o_orderkey")).join(c, F.col("o_custkey") == F.col("c_custkey")).join(p, F.col("l_partkey") == F.col("p_partkey"))
    cell = lambda test, y: F.count_if((F.col("l_orderkey") % 5 == 0 if test else F.col("l_orderkey") % 5 != 0) & (F.col("y") == y))
    n = j.groupBy(F.col("c_mktsegment").alias("seg"), F.col("p_brand").alias("brand")).agg(cell(False, 1).alias("yes"), cell(False, 0).alias("no"), cell(True, 1).alias("test_yes"), cell(True, 0).alias("test_no"))

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        wide = {k: pdf.pivot_table(index="seg", columns="brand", values=k, fill_value=0, aggfunc="sum").to_numpy(dtype=float) for k in ("yes", "no", "test_yes", "test_no")}
        yes, no = wide["yes"], wide["no"]
        share = yes.sum() / max(yes.sum() + no.sum(), 1.0)
        g = yes - share * (yes + no)  # over what the overall share of returns gives
        models = {"rank1": S.conjugate_gradient(g), "rank2": S.conjugate_gradient(g, 2), "free": g, "shrunk": S.shrink(g, float(np.linalg.svd(g, compute_uv=False)[1:2].sum()))}
        n_test = wide["test_yes"].sum() + wide["test_no"].sum()
        # mean of test returns over the share, in cells that the model marks against those it doesn't
        rate = lambda on: float(wide["test_yes"][on].sum() / max((wide["test_yes"] + wide["test_no"])[on].sum(), 1.0))
        rows = [(m, int(np.linalg.matrix_rank(w)), int(yes.sum() + no.sum()), int(n_test), rate(w > 0), rate(w <= 0)) for m, w in models.items()]
        return pd.DataFrame(rows, columns=["method", "rank", "n_train", "n_test", "rate_marked", "rate_rest"])

    return n.groupBy(F.lit(0).alias("all")).applyInPandas(run, "method string, rank int, n_train long, n_test long, rate_marked double, rate_rest double")


@query()
def out_of_domain(spark, sf_dir):
    """Words found in benchmark passages and in web pages without their tags, by the English model of
    documents that hold no benchmark passage, beside those documents' own test split."""
    docs = T.table(spark, sf_dir, "documents").select("doc_id", "lang", "text").where("lang = 'en'")
    clean = docs.join(W.benchmark_overlap(spark, sf_dir).select("doc_id"), "doc_id", "left_anti")
    own = T.sentences(clean)
    bench = T.table(spark, sf_dir, "benchmark").select(F.col("item_id").alias("doc_id"), F.lit("en").alias("lang"), "text")
    pages = T.table(spark, sf_dir, "pages").select(F.col("page_id").alias("doc_id"), F.lit("en").alias("lang"), F.regexp_replace("html", "<[^>]*>", " ").alias("text"))
    parts = {"documents": own.where("split = 'test'"), "benchmark": T.sentences(bench), "pages": T.sentences(pages)}
    every = None
    for name, s in parts.items():
        s = s.select(F.concat(F.lit(name + ":"), "seq_id").alias("seq_id"), "lang", F.lit(name).alias("origin"), "tokens", "gold")
        every = s if every is None else every.unionByName(s)
    pred = training.predict(every, training.train_models(own)).select("seq_id", F.col("pred").alias("path"))
    both = T.positions(every, "origin").drop("lang").join(pred, "seq_id").withColumn("pred", F.element_at("path", F.col("pos").cast("int"))).withColumnRenamed("origin", "lang")
    return G.span_f1(both).withColumnRenamed("lang", "origin")


#: Positions that a level of the recursion walks.
STRIDE = 16


def sql_viterbi_text(source: str) -> str:
    """Best paths as a recursive table expression: a row carries its sequence's potentials, so a
    level is a projection and has no join; it walks STRIDE positions, which keeps levels and their
    rows few. Recursion ends with the longest sequence, so its own limit on levels (100) is lifted."""
    best = "array_max(transform(sequence(0, 3), p -> named_struct('s', acc[p].s + g[4 * c + p], 'tie', -p, 'path', concat(acc[p].path, string(c)))))"
    return f"""WITH RECURSIVE walk(seq_id, pos, cells, grid) MAX RECURSION LEVEL 2147483647 AS (
  SELECT seq_id, 1, transform(sequence(0, 3), c -> named_struct('s', grid[0][c], 'path', string(c))), grid FROM {source}
  UNION ALL
  SELECT seq_id, least(pos + {STRIDE}, size(grid)), aggregate(slice(grid, pos + 1, {STRIDE}), cells, (acc, g) -> transform(transform(sequence(0, 3), c -> {best}), b -> named_struct('s', b.s, 'path', b.path))), grid FROM walk WHERE pos < size(grid))
SELECT seq_id, top.path AS path, top.s AS score FROM (SELECT seq_id, array_max(transform(sequence(0, 3), c -> named_struct('s', cells[c].s, 'tie', -c, 'path', cells[c].path))) AS top FROM walk WHERE pos = size(grid))"""


@query(G.SQL["viterbi_path"])
def sql_viterbi(spark, sf_dir):
    """viterbi_path in SQL alone. Recursion holds every level's rows, so the session's row limit on it
    is lifted; viterbi_path is the form for large tables."""
    spark.conf.set("spark.sql.cteRecursionRowLimit", "-1")
    by_pos = G.pots(spark, sf_dir).groupBy("seq_id", "pos").agg(F.array_sort(F.collect_list(F.struct("c", "p", F.col("score").cast("long").alias("v")))).alias("cells"))
    grid = by_pos.groupBy("seq_id").agg(F.transform(F.array_sort(F.collect_list(F.struct("pos", "cells"))), lambda r: F.transform(r["cells"], lambda x: x["v"])).alias("grid"))
    return spark.sql(sql_viterbi_text("{grid}"), grid=grid)
