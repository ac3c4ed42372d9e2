"""Queries over the other tables: rounds of events, dense matrices, short sequences, documents,
scores of rules on order lines, joins, and the surrounding operators."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from ..functions import text as T
from ..operators.numbering import numbered, tile
from .segment import CHARS

Q: dict = {}
SQL: dict[str, str] = {}


def query(sql: str):
    def keep(f):
        Q[f.__name__], SQL[f.__name__] = f, sql
        return f

    return keep


# rounds: events of a user in time order; gold is B (0) after a gap of more than six hours; the
# prediction is the last round's label, so a loss is a change of label
_EV = """WITH ev AS (SELECT event_id, user_id, event_type, ts, value, props, lag(ts) OVER w AS before FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)),
g AS (SELECT *, CASE WHEN before IS NULL OR epoch(ts) - epoch(before) > 21600 THEN 0 ELSE 1 END AS y FROM ev),
r AS (SELECT *, CASE WHEN y <> coalesce(lag(y) OVER (PARTITION BY user_id ORDER BY ts, event_id), 0) THEN 1 ELSE 0 END AS loss FROM g)"""


def rounds(spark, sf_dir):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    e = T.table(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    gap = F.unix_micros("ts") - F.lag(F.unix_micros("ts")).over(w)
    g = e.withColumn("y", F.when(gap.isNull() | (gap > 21_600_000_000), 0).otherwise(1))
    return g.withColumn("loss", F.when(F.col("y") != F.coalesce(F.lag("y").over(w), F.lit(0)), 1).otherwise(0))


@query(_EV + " SELECT event_id, user_id, loss, sum(loss) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING)::BIGINT AS cumulative FROM r")
def running_mistakes(spark, sf_dir):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, 0)
    return rounds(spark, sf_dir).select("event_id", "user_id", "loss", F.sum("loss").over(w).alias("cumulative"))


@query(_EV + " SELECT event_id, round(avg(loss) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS 9 PRECEDING), 6) AS rate FROM r")
def moving_rate(spark, sf_dir):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(-9, 0)
    return rounds(spark, sf_dir).select("event_id", F.round(F.avg("loss").over(w), 6).alias("rate"))


@query(_EV + ", n AS (SELECT user_id, count(*) AS rounds, sum(loss) AS m FROM r GROUP BY user_id) SELECT user_id, rounds, m::BIGINT AS mistakes, ntile(4) OVER (ORDER BY rounds, user_id) AS quartile, round(percent_rank() OVER (ORDER BY m), 6) AS share FROM n")
def ntile_lengths(spark, sf_dir):
    n = rounds(spark, sf_dir).groupBy("user_id").agg(F.count(F.lit(1)).alias("rounds"), F.sum("loss").alias("mistakes"))
    placed = numbered(n, "user_id", F.floor(F.col("user_id") / 65536), F.col("rounds"), "_idx")
    by_count = n.groupBy("mistakes").agg(F.count(F.lit(1)).alias("_k"))
    upto = Window.orderBy("mistakes").rowsBetween(Window.unboundedPreceding, -1)  # distinct counts
    below = by_count.select("mistakes", F.coalesce(F.sum("_k").over(upto), F.lit(0)).alias("_below"))
    total = n.agg(F.count(F.lit(1)).alias("_total"))  # one row
    met = placed.join(below, "mistakes").crossJoin(F.broadcast(total))
    share = F.when(F.col("_total") > 1, F.col("_below") / F.greatest(F.col("_total") - 1, F.lit(1))).otherwise(0.0)
    return met.select("user_id", "rounds", "mistakes", tile(F.col("_idx"), F.col("_total"), 4).alias("quartile"), F.round(share, 6).alias("share"))


@query(_EV + " SELECT user_id, round(avg(loss), 6) AS learner, round(avg(CASE WHEN y <> 0 THEN 1 ELSE 0 END), 6) AS comparator, round(avg(loss) - avg(CASE WHEN y <> 0 THEN 1 ELSE 0 END), 6) AS regret FROM r GROUP BY user_id")
def regret(spark, sf_dir):
    """Mean loss less that of a fixed comparator, which always predicts B."""
    fixed = F.avg(F.when(F.col("y") != 0, 1).otherwise(0))
    return rounds(spark, sf_dir).groupBy("user_id").agg(F.round(F.avg("loss"), 6).alias("learner"), F.round(fixed, 6).alias("comparator"), F.round(F.avg("loss") - fixed, 6).alias("regret"))


@query(_EV + ", d AS (SELECT date_trunc('day', ts) AS day, sum(loss) AS m, count(*) AS n FROM r GROUP BY ALL) SELECT CAST(day AS DATE)::VARCHAR AS day, sum(m) OVER (ORDER BY day)::BIGINT AS cumulative, m::BIGINT - coalesce(lag(m) OVER (ORDER BY day), 0)::BIGINT AS increment FROM d")
def cumulative_loss(spark, sf_dir):
    d = rounds(spark, sf_dir).groupBy(F.to_date("ts").cast("string").alias("day")).agg(F.sum("loss").alias("m"))
    w = Window.orderBy("day")
    return d.select("day", F.sum("m").over(w).alias("cumulative"), (F.col("m") - F.coalesce(F.lag("m").over(w), F.lit(0))).alias("increment"))


@query(_EV + " SELECT strftime(date_trunc('day', ts), '%Y-%m-%d') AS window_start, count(*) AS n, sum(loss)::BIGINT AS mistakes FROM r GROUP BY 1")
def tumbling_rate(spark, sf_dir):
    r = rounds(spark, sf_dir).groupBy(F.window("ts", "1 day").alias("w")).agg(F.count(F.lit(1)).alias("n"), F.sum("loss").alias("mistakes"))
    return r.select(F.date_format("w.start", "yyyy-MM-dd").alias("window_start"), "n", "mistakes")


@query(_EV + ", s AS (SELECT time_bucket(INTERVAL 6 HOUR, ts, TIMESTAMP '1970-01-01') - to_hours(6 * k) AS st, loss FROM r, range(4) t(k)) SELECT strftime(st, '%Y-%m-%d %H') AS window_start, count(*) AS n, sum(loss)::BIGINT AS mistakes FROM s GROUP BY 1")
def sliding_rate(spark, sf_dir):
    r = rounds(spark, sf_dir).groupBy(F.window("ts", "1 day", "6 hours").alias("w")).agg(F.count(F.lit(1)).alias("n"), F.sum("loss").alias("mistakes"))
    return r.select(F.date_format("w.start", "yyyy-MM-dd HH").alias("window_start"), "n", "mistakes")


@query(_EV + ", s AS (SELECT *, sum(CASE WHEN before IS NULL OR epoch(ts) - epoch(before) >= 43200 THEN 1 ELSE 0 END) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS k FROM r) SELECT user_id, strftime(min(ts), '%Y-%m-%d %H:%M') AS window_start, count(*) AS n, sum(loss)::BIGINT AS mistakes FROM s GROUP BY user_id, k")
def session_rate(spark, sf_dir):
    r = rounds(spark, sf_dir).groupBy("user_id", F.session_window("ts", "12 hours").alias("w")).agg(F.count(F.lit(1)).alias("n"), F.sum("loss").alias("mistakes"))
    return r.select("user_id", F.date_format("w.start", "yyyy-MM-dd HH:mm").alias("window_start"), "n", "mistakes")


@query("SELECT event_type, (props->>'k')::INT AS k, count(*) AS n, round(sum(value), 2) AS total FROM events GROUP BY ALL")
def json_props(spark, sf_dir):
    k = F.get_json_object("props", "$.k").cast("int")
    return T.table(spark, sf_dir, "events").groupBy("event_type", k.alias("k")).agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("value"), 2).alias("total"))


@query("SELECT event_type, date_trunc('month', ts)::DATE::VARCHAR AS month, hour(ts) AS hour, count(*) AS n FROM events GROUP BY ALL")
def scalar_dates(spark, sf_dir):
    return T.table(spark, sf_dir, "events").groupBy("event_type", F.to_date(F.date_trunc("month", "ts")).cast("string").alias("month"), F.hour("ts").alias("hour")).agg(F.count(F.lit(1)).alias("n"))


@query("SELECT page_id, lower(substr(url, 1, 5)) AS scheme, length(regexp_replace(html, '<[^>]*>', '', 'g')) AS plain, len(regexp_extract_all(html, '<[a-z]+')) AS tags FROM pages")
def scalar_strings(spark, sf_dir):
    return T.table(spark, sf_dir, "pages").select("page_id", F.lower(F.substring("url", 1, 5)).alias("scheme"), F.char_length(F.regexp_replace("html", "<[^>]*>", "")).alias("plain"), F.size(F.regexp_extract_all("html", F.lit("<[a-z]+"), F.lit(0))).alias("tags"))


# dense matrices: embeddings read as 8 x 8; +1 for label 0, -1 otherwise
@query("SELECT vec_id, round(list_sum([x::DOUBLE * x::DOUBLE FOR x IN embedding]), 5) AS sq FROM embeddings")
def array_dot(spark, sf_dir):
    e = T.table(spark, sf_dir, "embeddings")
    return e.select("vec_id", F.round(F.aggregate("embedding", F.lit(0.0), lambda s, x: s + x.cast("double") * x.cast("double")), 5).alias("sq"))


@query("SELECT vec_id, i, round(list_sum([embedding[8 * i + j + 1]::DOUBLE * (j + 1) FOR j IN range(8)]), 5) AS v FROM embeddings, range(8) t(i)")
def array_matvec(spark, sf_dir):
    e = T.table(spark, sf_dir, "embeddings")
    row = lambda i: F.aggregate(F.transform(F.slice("embedding", i * 8 + 1, F.lit(8)), lambda x, j: x.cast("double") * (j + 1)), F.lit(0.0), lambda s, x: s + x)
    return e.select("vec_id", F.posexplode(F.transform(F.sequence(F.lit(0), F.lit(7)), row)).alias("i", "v")).select("vec_id", F.col("i").cast("long").alias("i"), F.round("v", 5).alias("v"))


@query("WITH c AS (SELECT vec_id, k AS label, round(list_sum([embedding[j + 1]::DOUBLE * ((j * 7 + k * 3) % 5 - 2) FOR j IN range(64)]), 5) AS s FROM embeddings, range(10) t(k)), r AS (SELECT *, row_number() OVER (PARTITION BY vec_id ORDER BY s DESC, label) AS rn FROM c) SELECT vec_id, label, s AS score FROM r WHERE rn = 1")
def argmax_class(spark, sf_dir):
    e = T.table(spark, sf_dir, "embeddings")
    score = lambda k: F.round(F.aggregate(F.transform("embedding", lambda x, j: x.cast("double") * ((j * 7 + k * 3) % 5 - 2)), F.lit(0.0), lambda s, x: s + x), 5)
    best = F.array_max(F.array(*[F.struct(score(k).alias("s"), F.lit(-k).alias("t")) for k in range(10)]))
    return e.select("vec_id", best.alias("b")).select("vec_id", (-F.col("b.t")).cast("long").alias("label"), F.col("b.s").alias("score"))


_M = "WITH m AS (SELECT i // 8 AS r, i % 8 AS c, sum(CASE WHEN label = 0 THEN 1 ELSE -1 END * embedding[i + 1]::DOUBLE) AS v FROM embeddings, range(64) t(i) GROUP BY ALL), v0 AS (SELECT c, sqrt(0.125) AS x FROM range(8) t(c))"


def _power_sql(steps: int) -> str:
    q, v = _M, "v0"
    for k in range(1, steps + 1):
        q += f", a{k} AS (SELECT r, sum(v * x) AS x FROM m JOIN {v} USING (c) GROUP BY r), u{k} AS (SELECT r, x / (SELECT sqrt(sum(x * x)) FROM a{k}) AS x FROM a{k}), b{k} AS (SELECT c, sum(v * x) AS x FROM m JOIN u{k} USING (r) GROUP BY c), v{k} AS (SELECT c, x / (SELECT sqrt(sum(x * x)) FROM b{k}) AS x FROM b{k})"
        v = f"v{k}"
    return q + f" SELECT 'left' AS side, r AS idx, round(x, 5) AS value FROM u{steps} UNION ALL SELECT 'right', c, round(x, 5) FROM {v}"


@query(_power_sql(4))
def power_iteration_r4(spark, sf_dir):
    """Four two-sided steps from a constant vector on the signed sum of 8 x 8 embeddings. The sum is
    one distributed aggregate; a side has eight numbers, so its vectors are scalars of the plan."""
    e = T.table(spark, sf_dir, "embeddings").select(F.when(F.col("label") == 0, 1).otherwise(-1).alias("y"), F.posexplode("embedding").alias("i", "x"))
    m = e.groupBy("i").agg(F.sum(F.col("y") * F.col("x").cast("double")).alias("v"))
    a = m.agg(F.transform(F.array_sort(F.collect_list(F.struct("i", "v"))), lambda s: s["v"]).alias("a"))
    total = lambda arr: F.aggregate(arr, F.lit(0.0), lambda s, x: s + x)
    unit = lambda arr: F.transform(F.array(arr), lambda x: F.transform(x, lambda y: y / F.sqrt(total(F.transform(x, lambda z: z * z)))))[0]
    eight = F.sequence(F.lit(0), F.lit(7))
    mv = lambda v: F.transform(eight, lambda r: total(F.transform(eight, lambda c: F.col("a")[r * 8 + c] * v[c])))
    mtv = lambda u: F.transform(eight, lambda c: total(F.transform(eight, lambda r: F.col("a")[r * 8 + c] * u[r])))
    flat = F.transform(eight, lambda _: F.sqrt(F.lit(0.125)))
    step = lambda acc: F.transform(F.array(unit(mv(acc["v"]))), lambda u: F.struct(u.alias("u"), unit(mtv(u)).alias("v")))[0]
    done = a.select(F.aggregate(F.sequence(F.lit(1), F.lit(4)), F.struct(flat.alias("u"), flat.alias("v")), lambda acc, _: step(acc)).alias("z"))
    out = lambda side, c: done.select(F.lit(side).alias("side"), F.posexplode(F.col("z")[c]).alias("idx", "value"))
    return out("left", "u").unionByName(out("right", "v")).select("side", F.col("idx").cast("long").alias("idx"), F.round("value", 5).alias("value"))


@query("SELECT label, round(min(d), 5) AS margin FROM (SELECT label, list_sum([embedding[j + 1]::DOUBLE * ((j % 3) - 1) FOR j IN range(64)]) / sqrt(43) AS d FROM embeddings) GROUP BY label")
def margin(spark, sf_dir):
    """Least inner product of a unit matrix with each class's matrices."""
    e = T.table(spark, sf_dir, "embeddings")
    d = F.aggregate(F.transform("embedding", lambda x, j: x.cast("double") * (j % 3 - 1)), F.lit(0.0), lambda s, x: s + x) / F.sqrt(F.lit(43.0))
    return e.groupBy("label").agg(F.round(F.min(d), 5).alias("margin"))


# short sequences: the lines of an order, labelled by return flag
@query("WITH s AS (SELECT l_returnflag AS cur, lag(l_returnflag, 1, '^') OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey) AS prev, (l_quantity::INT // 10) AS bucket FROM lineitem) SELECT bucket, cur, prev, count(*) AS n FROM s GROUP BY ALL")
def lineitem_pairs(spark, sf_dir):
    w = Window.partitionBy("l_orderkey").orderBy("l_linenumber", "l_partkey", "l_suppkey")
    s = T.table(spark, sf_dir, "lineitem").select(F.col("l_returnflag").alias("cur"), F.lag("l_returnflag", 1, "^").over(w).alias("prev"), F.floor(F.col("l_quantity").cast("int") / 10).cast("int").alias("bucket"))
    return s.groupBy("bucket", "cur", "prev").agg(F.count(F.lit(1)).alias("n"))


@query("WITH t AS (SELECT role AS cur, lag(role, 1, '^') OVER (PARTITION BY conv_id ORDER BY turn) AS prev, floor(log2(length(text) + 1))::INT AS bucket FROM conversations) SELECT cur, prev, bucket, count(*) AS n FROM t GROUP BY ALL")
def turn_pairs(spark, sf_dir):
    w = Window.partitionBy("conv_id").orderBy("turn")
    t = T.table(spark, sf_dir, "conversations").select(F.col("role").alias("cur"), F.lag("role", 1, "^").over(w).alias("prev"), F.floor(F.log2(F.char_length("text") + 1)).cast("int").alias("bucket"))
    return t.groupBy("cur", "prev", "bucket").agg(F.count(F.lit(1)).alias("n"))


# preferences as a matrix: market segments by brands, signed by return flag
@query("SELECT c_mktsegment AS seg, p_brand AS brand, sum(CASE WHEN l_returnflag = 'R' THEN 1 ELSE -1 END)::BIGINT AS val FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN part ON l_partkey = p_partkey GROUP BY ALL")
def preference_matrix(spark, sf_dir):
    t = lambda n: T.table(spark, sf_dir, n)
    li = t("lineitem").select("l_orderkey", "l_partkey", F.when(F.col("l_returnflag") == "R", 1).otherwise(-1).alias("y"))
    o, c, p = t("orders").select("o_orderkey", "o_custkey"), t("customer").select("c_custkey", "c_mktsegment"), t("part").select("p_partkey", "p_brand")
    j = li.join(o, F.col("l_orderkey") == F.col("o_orderkey")).join(c, F.col("o_custkey") == F.col("c_custkey")).join(p, F.col("l_partkey") == F.col("p_partkey"))
    return j.groupBy(F.col("c_mktsegment").alias("seg"), F.col("p_brand").alias("brand")).agg(F.sum("y").alias("val"))


# documents with labels: initial letter by word length
@query("WITH w AS (SELECT doc_id, quality, unnest(regexp_extract_all(lower(text), '[a-z]+')) AS w FROM documents JOIN labels USING (doc_id)) SELECT quality, substr(w, 1, 1) AS initial, least(length(w), 12) AS size, count(*) AS n FROM w GROUP BY ALL")
def document_matrix(spark, sf_dir):
    d = T.table(spark, sf_dir, "documents").join(T.table(spark, sf_dir, "labels").select("doc_id", "quality"), "doc_id")
    w = d.select("quality", F.explode(F.regexp_extract_all(F.lower("text"), F.lit("[a-z]+"), F.lit(0))).alias("w"))
    return w.groupBy("quality", F.substring("w", 1, 1).alias("initial"), F.least(F.char_length("w"), F.lit(12)).alias("size")).agg(F.count(F.lit(1)).alias("n"))


@query("SELECT d.doc_id, count(*) AS n FROM documents d JOIN benchmark b ON contains(d.text, b.text) GROUP BY d.doc_id")
def benchmark_overlap(spark, sf_dir):
    return passage_hits(T.table(spark, sf_dir, "documents"), T.table(spark, sf_dir, "benchmark"))


#: Words of an anchor; a passage has as many whole words between its first and last, or one, or none.
ANCHOR = 5


def anchors(words, width: int):
    """Hashes of every ``width`` consecutive ones of an array of words."""
    at = F.sequence(F.lit(1), F.size(words) - width + 1)
    hashes = F.transform(at, lambda i: F.xxhash64(F.array_join(F.slice(words, i, F.lit(width)), " ")))
    return F.when(F.size(words) >= width, hashes)


def passage_hits(docs, passages):
    """doc_id, n: the passages (repeats counted) that a document holds letter for letter, for those
    with one. A passage's words between its first and last are whole words of any text around it,
    so it is looked up by a hash of the first five of these (or by one, where it has under five),
    and what meets is compared as it is written. Passages without such a word are compared with all
    documents. Null texts and passages hit nothing; the empty passage is in every text; rows that
    repeat a doc_id add up; empty tables give no row."""
    d = docs.select("doc_id", "text").where("text IS NOT NULL")
    b = passages.where("text IS NOT NULL").groupBy(F.col("text").alias("passage")).agg(F.count(F.lit(1)).alias("times"))
    split = F.split("passage", "[ \\t\\n\\x0B\\f\\r]+", -1)
    b = b.withColumn("inner", F.slice(split, F.lit(2), F.greatest(F.size(split) - 2, F.lit(0))))
    words = d.select("doc_id", F.split("text", "[ \\t\\n\\x0B\\f\\r]+", -1).alias("words"))
    met = None
    for width, some in ((ANCHOR, F.size("inner") >= ANCHOR), (1, F.size("inner").between(1, ANCHOR - 1))):
        wanted = b.where(some).select("passage", "times", anchors(F.col("inner"), width)[0].alias("anchor"))
        grams = words.select("doc_id", F.explode(F.array_distinct(anchors(F.col("words"), width))).alias("anchor"))
        one = grams.join(wanted, "anchor").select("doc_id", "passage", "times")
        met = one if met is None else met.unionByName(one)
    found = d.join(met.distinct(), "doc_id").where(F.contains("text", "passage"))
    short = d.join(b.where(F.size("inner") == 0), F.contains(d["text"], b["passage"]))
    both = found.select("doc_id", "times").unionByName(short.select("doc_id", "times"))
    return both.groupBy("doc_id").agg(F.sum("times").alias("n"))


# measured scores: five rules that guess an order line's return flag, in percent right by quarter
RULES = {"always_a": "'A'", "always_n": "'N'", "always_r": "'R'", "by_line": "CASE l_linenumber % 3 WHEN 0 THEN 'A' WHEN 1 THEN 'N' WHEN 2 THEN 'R' END", "by_quantity": "CASE CAST(floor(l_quantity) AS BIGINT) % 3 WHEN 0 THEN 'A' WHEN 1 THEN 'N' WHEN 2 THEN 'R' END"}
QUARTERS = ("q1", "q2", "q3", "q4")
_RS = "WITH h AS (SELECT 'q' || quarter(l_shipdate) AS corpus, count(*) AS n, " + ", ".join(f"count(*) FILTER (l_returnflag = {rule}) AS {m}" for m, rule in RULES.items()) + " FROM lineitem WHERE l_shipdate IS NOT NULL GROUP BY 1), s AS (" + " UNION ALL ".join(f"SELECT '{m}' AS method, corpus, 100::DOUBLE * {m} / n AS f1 FROM h" for m in RULES) + ")"


def rule_scores(spark, sf_dir):
    """method, corpus, f1: one pass over the order lines; every line gets one label, so the F1 over
    labels is the share of right ones. Lines without a ship date are in no quarter."""
    li = T.table(spark, sf_dir, "lineitem").where("l_shipdate IS NOT NULL")
    hits = [F.count_if(F.expr(f"l_returnflag = {rule}")).alias(m) for m, rule in RULES.items()]
    h = li.groupBy(F.concat(F.lit("q"), F.quarter("l_shipdate").cast("string")).alias("corpus")).agg(F.count(F.lit(1)).alias("n"), *hits)
    each = F.array(*[F.struct(F.lit(m).alias("method"), (F.lit(100.0) * F.col(m) / F.col("n")).alias("f1")) for m in RULES])
    return h.select("corpus", F.explode(each).alias("x")).select("x.method", "corpus", "x.f1")


@query(_RS + " SELECT method, corpus, round(f1 - avg(f1) OVER (PARTITION BY corpus), 6) + 0.0 AS \"offset\" FROM s")
def offset_from_mean(spark, sf_dir):
    return rule_scores(spark, sf_dir).select("method", "corpus", (F.round(F.col("f1") - F.avg("f1").over(Window.partitionBy("corpus")), 6) + F.lit(0.0)).alias("offset"))


@query(_RS + " SELECT method, corpus, rank() OVER (PARTITION BY corpus ORDER BY f1 DESC) AS rank, dense_rank() OVER (PARTITION BY corpus ORDER BY f1 DESC) AS dense FROM s")
def rank_methods(spark, sf_dir):
    w = Window.partitionBy("corpus").orderBy(F.desc("f1"))
    return rule_scores(spark, sf_dir).select("method", "corpus", F.rank().over(w).alias("rank"), F.dense_rank().over(w).alias("dense"))


@query(_RS + " SELECT a.method, b.method AS other, count(*) FILTER (a.f1 > b.f1) AS wins, count(*) FILTER (a.f1 > b.f1) * 10 >= 8 * count(*) AS better FROM s a JOIN s b ON a.corpus = b.corpus AND a.method <> b.method GROUP BY ALL")
def dominance(spark, sf_dir):
    """Method pairs: points won, and whether they are eight of ten or more."""
    s = rule_scores(spark, sf_dir)  # twenty rows
    a, b = s.alias("a"), s.alias("b")
    j = a.join(b, (F.col("a.corpus") == F.col("b.corpus")) & (F.col("a.method") != F.col("b.method")))
    wins = F.count_if(F.col("a.f1") > F.col("b.f1"))
    return j.groupBy(F.col("a.method").alias("method"), F.col("b.method").alias("other")).agg(wins.alias("wins"), (wins * 10 >= F.count(F.lit(1)) * 8).alias("better"))


@query(_RS + " SELECT method, " + ", ".join(f"max(CASE WHEN corpus = '{q}' THEN f1 END) AS {q}" for q in QUARTERS) + ", round(avg(f1), 6) AS mean FROM s GROUP BY method")
def score_pivot(spark, sf_dir):
    s = rule_scores(spark, sf_dir)
    return s.groupBy("method").pivot("corpus", list(QUARTERS)).agg(F.first("f1")).join(s.groupBy("method").agg(F.round(F.avg("f1"), 6).alias("mean")), "method")


# joins that the learners' plans use, over the relational tables
@query("SELECT n_name, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY n_name")
def join_broadcast(spark, sf_dir):
    n = T.table(spark, sf_dir, "nation").select("n_nationkey", "n_name")  # 25 rows by its schema
    return T.table(spark, sf_dir, "customer").join(F.broadcast(n), F.col("c_nationkey") == F.col("n_nationkey")).groupBy("n_name").agg(F.count(F.lit(1)).alias("n"))


@query("SELECT o_orderkey, o_totalprice FROM orders WHERE EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey AND l_returnflag = 'R')")
def join_semi_active(spark, sf_dir):
    r = T.table(spark, sf_dir, "lineitem").where("l_returnflag = 'R'").select(F.col("l_orderkey").alias("o_orderkey"))
    return T.table(spark, sf_dir, "orders").select("o_orderkey", "o_totalprice").join(r, "o_orderkey", "left_semi")


@query("WITH a AS (SELECT l_partkey AS k, count(*) AS x FROM lineitem WHERE l_linenumber = 1 GROUP BY 1), b AS (SELECT l_partkey AS k, count(*) AS y FROM lineitem WHERE l_linenumber = 2 GROUP BY 1) SELECT k, coalesce(x, 0) - coalesce(y, 0) AS diff FROM a FULL JOIN b USING (k) WHERE coalesce(x, 0) <> coalesce(y, 0)")
def join_model_diff(spark, sf_dir):
    """Where two sparse tables differ, by a full outer join."""
    li = T.table(spark, sf_dir, "lineitem")
    side = lambda n, c: li.where(F.col("l_linenumber") == n).groupBy(F.col("l_partkey").alias("k")).agg(F.count(F.lit(1)).alias(c))
    d = F.coalesce("x", F.lit(0)) - F.coalesce("y", F.lit(0))
    return side(1, "x").join(side(2, "y"), "k", "full_outer").select("k", d.alias("diff")).where("diff <> 0")


@query("WITH e AS (SELECT event_id, user_id, ts, event_type FROM events), v AS (SELECT user_id, ts AS vts, event_id AS version FROM events WHERE event_type = (SELECT min(event_type) FROM events)) SELECT e.event_id, coalesce(max(v.version), -1) AS version FROM e LEFT JOIN v ON v.user_id = e.user_id AND v.vts = (SELECT max(vts) FROM v v2 WHERE v2.user_id = e.user_id AND v2.vts <= e.ts) GROUP BY e.event_id")
def join_asof_model(spark, sf_dir):
    """Each event with the latest version (an event of the first type) at its time: a union and a
    running last value, one shuffle."""
    e = T.table(spark, sf_dir, "events").select("event_id", "user_id", "ts", "event_type")
    kind = e.agg(F.min("event_type").alias("t"))
    marked = e.crossJoin(F.broadcast(kind))  # one row
    w = Window.partitionBy("user_id").orderBy("ts").rangeBetween(Window.unboundedPreceding, 0)
    latest = F.max(F.when(F.col("event_type") == F.col("t"), F.struct("ts", "event_id"))).over(w)
    return marked.select("event_id", F.coalesce(latest["event_id"], F.lit(-1)).alias("version"))


@query(CHARS + ", lab AS (SELECT DISTINCT cur AS c FROM ch0) SELECT a.c AS cur, b.c AS prev, (a.c IN (0, 3) AND b.c IN (2, 3)) OR (a.c IN (1, 2) AND b.c IN (0, 1)) AS allowed FROM lab a, lab b")
def join_cross_labels(spark, sf_dir):
    # equal sentences have equal labels, pieces keep words whole, and a word's labels follow from its length
    sentences = T.long_sentences(T.table(spark, sf_dir, "documents").select("doc_id", "lang", "text"))
    lengths = sentences.select(F.explode(F.array_distinct(F.transform("words", F.char_length))).alias("n")).distinct()
    found = lengths.select(F.explode(T.bies(F.array(F.expr("repeat('x', n)")))).alias("cur")).distinct()  # four labels
    a, b = found, found.select(F.col("cur").alias("prev"))
    ok = (F.col("cur").isin(0, 3) & F.col("prev").isin(2, 3)) | (F.col("cur").isin(1, 2) & F.col("prev").isin(0, 1))
    return a.crossJoin(b).select("cur", "prev", ok.alias("allowed"))
