"""Queries over the word-segmentation sequences: sources, codecs, templates, scores, inference,
dual state and measures, each with the SQL that states the same rows."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions import text as T
from ..operators import flat as A
from ..operators.numbering import numbered

Q: dict = {}
SQL: dict[str, str] = {}


def query(sql: str | None = None):
    def keep(f):
        Q[f.__name__] = f
        if sql:
            SQL[f.__name__] = sql
        return f

    return keep


SEG = """WITH cutup AS (SELECT doc_id, lang, string_split_regex(lower(text), '[.!?\\n]') AS p FROM documents),
sent AS (SELECT doc_id, lang, i AS sent_no, regexp_extract_all(p[i], '[a-zäöüßçéèêíñó]+') AS words FROM cutup, unnest(range(1, len(p) + 1)) t(i)),
seq AS (SELECT doc_id, lang, sent_no, part, words[part * 12 + 1 : part * 12 + 12] AS words, doc_id || ':' || sent_no || ':' || part AS seq_id, CASE doc_id % 10 WHEN 0 THEN 'test' WHEN 1 THEN 'dev' ELSE 'train' END AS split, (doc_id // 10) % 10 AS fold
  FROM (SELECT *, row_number() OVER (PARTITION BY lang, words ORDER BY doc_id, sent_no) AS rn FROM sent WHERE len(words) >= 3 AND length(array_to_string(words, '')) >= 8) s0, unnest(range(0, (len(words) - 1) // 12 + 1)) p0(part) WHERE rn = 1)"""
CHARS = SEG + """,
ch0 AS (SELECT seq_id, lang, split, fold, wn, i, substr(words[wn], i, 1) AS token, CASE WHEN length(words[wn]) = 1 THEN 3 WHEN i = 1 THEN 0 WHEN i = length(words[wn]) THEN 2 ELSE 1 END AS cur
  FROM (SELECT seq.*, wn FROM seq, unnest(range(1, len(words) + 1)) t(wn)) s, unnest(range(1, length(words[wn]) + 1)) u(i)),
ch AS (SELECT seq_id, lang, split, fold, token, cur, row_number() OVER w AS pos, coalesce(lag(cur) OVER w, 4) AS prev,
  coalesce(lag(token, 2) OVER w, '^') AS a, coalesce(lag(token) OVER w, '^') AS b, coalesce(lead(token) OVER w, '$') AS d, coalesce(lead(token, 2) OVER w, '$') AS e
  FROM ch0 WINDOW w AS (PARTITION BY seq_id ORDER BY wn, i))"""
FEATS = CHARS + """,
feat AS (SELECT seq_id, lang, split, pos, cur, prev, unnest(['-2:' || a, '-1:' || b, '0:' || token, '1:' || d, '2:' || e, '-2b:' || a || b, '-1b:' || b || token, '0b:' || token || d, '1b:' || d || e]) AS key FROM ch)"""
NUM = "(unicode(right(key, 1)) % 17 + length(key))"
POTS = FEATS + f""",
lab AS (SELECT c, p FROM range(4) x(c), range(5) y(p)),
pot AS (SELECT seq_id, lang, pos, c, p, sum(({NUM} * 7 + c * 3 + p) % 11 - 5) AS score FROM feat, lab WHERE (p = 4) = (pos = 1) GROUP BY ALL)"""


def seq(spark: SparkSession, sf_dir: str, deal: bool = True) -> DataFrame:
    return T.sentences(T.table(spark, sf_dir, "documents").select("doc_id", "lang", "text"), deal=deal)


def feats(spark: SparkSession, sf_dir: str, *carry: str) -> DataFrame:
    return T.features(seq(spark, sf_dir), *carry)


def labels_table(spark: SparkSession) -> DataFrame:
    return spark.range(4).select(F.col("id").cast("int").alias("c")).crossJoin(spark.range(5).select(F.col("id").cast("int").alias("p")))


def added(terms: list[Column]) -> Column:
    return sum(terms[1:], terms[0])


def cell_scores(spark: SparkSession, sf_dir: str, cell) -> DataFrame:
    """seq_id, pos, s{c}{p} of each label pair (null where the previous label can't be): the sum of
    ``cell(n, c, p)`` over the numbers of the position's nine keys. A key's number is small, so its
    cells are a row of a fixed table; eight cells share a long, a byte each, whose sums can't run
    over. So a position takes 27 look-ups and a few shifts, all in generated code."""
    lanes = [[(c, p) for c in half for p in range(4)] for half in ((0, 1), (2, 3))] + [[(c, T.START) for c in range(4)]]
    bias = -min(cell(n, c, p) for n in range(T.MAX_NUMBER + 1) for lane in lanes for c, p in lane)
    tables = [F.array(*[F.lit(sum((cell(n, c, p) + bias) << (8 * i) for i, (c, p) in enumerate(lane))).cast("long") for n in range(T.MAX_NUMBER + 1)]) for lane in lanes]
    rows = T.numbered(seq(spark, sf_dir))
    rows = rows.select("seq_id", "pos", *[added([F.get(table, F.col(f"n{k}")) for k in range(9)]).alias(f"x{j}") for j, table in enumerate(tables)])
    first = F.col("pos") == 1
    cells = {}
    for j, lane in enumerate(lanes):
        for i, (c, p) in enumerate(lane):
            byte = F.shiftright(F.col(f"x{j}"), 8 * i).bitwiseAND(F.lit(255)).cast("int") - 9 * bias
            cells[f"s{c}{p}"] = F.when(first if p == T.START else ~first, byte)
    return rows.select("seq_id", "pos", *[cells[name].alias(name) for name in CELLS])


CELLS = [f"s{c}{p}" for c in range(4) for p in range(5)]


def pots(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Toy potentials, a row a label pair."""
    table = cell_scores(spark, sf_dir, lambda n, c, p: (n * 7 + c * 3 + p) % 11 - 5)
    cells = [F.struct(F.lit(c).alias("c"), F.lit(p).alias("p"), F.col(f"s{c}{p}").alias("score")) for c in range(4) for p in range(5)]
    return table.select("seq_id", "pos", F.explode(F.array(*cells)).alias("g")).select("seq_id", "pos", "g.*").where("score IS NOT NULL")


TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


@query(" UNION ALL ".join(f"SELECT '{t}' AS table_name, count(*) AS n_rows FROM {t}" for t in TABLES))
def scan_counts(spark, sf_dir):
    out = None
    for t in TABLES:
        one = T.table(spark, sf_dir, t).agg(F.count(F.lit(1)).alias("n_rows")).select(F.lit(t).alias("table_name"), "n_rows")
        out = one if out is None else out.unionByName(one)
    return out


@query(SEG + " SELECT lang, split, count(*) AS n_sent, sum(len(words))::BIGINT AS n_words, sum(length(array_to_string(words, '')))::BIGINT AS n_chars FROM seq GROUP BY ALL")
def sentence_filter(spark, sf_dir):
    return seq(spark, sf_dir).groupBy("lang", "split").agg(F.count(F.lit(1)).alias("n_sent"), F.sum(F.size("words")).alias("n_words"), F.sum(F.size("tokens")).alias("n_chars"))


@query(SEG + " SELECT lang, w AS token, count(*) AS n FROM (SELECT lang, unnest(words) AS w FROM seq) GROUP BY ALL")
def tokenise_words(spark, sf_dir):
    return seq(spark, sf_dir).select("lang", F.explode("words").alias("token")).groupBy("lang", "token").agg(F.count(F.lit(1)).alias("n"))


@query(CHARS + " SELECT seq_id, string_agg(token, '' ORDER BY pos) AS letters, string_agg(cur::VARCHAR, '' ORDER BY pos) AS labels FROM ch GROUP BY seq_id")
def encode_bies(spark, sf_dir):
    return seq(spark, sf_dir).select("seq_id", F.array_join("tokens", "").alias("letters"), F.array_join(F.col("gold").cast("array<string>"), "").alias("labels"))


@query(CHARS + " SELECT seq_id, string_agg(CASE WHEN cur IN (0, 3) THEN 'B' ELSE 'I' END, '' ORDER BY pos) AS labels FROM ch GROUP BY seq_id")
def encode_bi(spark, sf_dir):
    return seq(spark, sf_dir).select("seq_id", F.array_join(F.transform("gold", lambda x: F.when(x.isin(0, 3), "B").otherwise("I")), "").alias("labels"))


@query(SEG + ", w AS (SELECT seq_id, wn, length(words[wn]) AS n, sum(length(words[wn])) OVER (PARTITION BY seq_id ORDER BY wn) AS upto FROM seq, unnest(range(1, len(words) + 1)) t(wn)) SELECT seq_id, (upto - n + 1)::BIGINT AS start, (upto + 1)::BIGINT AS \"end\" FROM w")
def decode_spans(spark, sf_dir):
    return T.spans(T.positions(seq(spark, sf_dir))).select("seq_id", F.col("start").cast("long").alias("start"), F.col("end").cast("long").alias("end"))


@query(FEATS + " SELECT lang, key, count(*) AS n FROM feat GROUP BY ALL")
def window_templates(spark, sf_dir):
    return feats(spark, sf_dir).groupBy("lang", "key").agg(F.count(F.lit(1)).alias("n"))


@query(FEATS + ", v AS (SELECT key, count(*) AS n FROM feat WHERE split = 'train' GROUP BY key HAVING count(*) >= 2) SELECT key, n, row_number() OVER (ORDER BY n DESC, key) - 1 AS idx FROM v")
def vocab_index(spark, sf_dir):
    v = feats(spark, sf_dir, "split").where("split = 'train'").groupBy("key").agg(F.count(F.lit(1)).alias("n")).where("n >= 2")
    return numbered(v, "key", F.substring("key", 1, 5), -F.col("n"))


@query(FEATS + ", c AS (SELECT lang, key, count(*) AS n FROM feat GROUP BY ALL), v AS (SELECT *, row_number() OVER (PARTITION BY lang ORDER BY n DESC, key) AS rank FROM c) SELECT * FROM v WHERE rank <= 20")
def vocab_topk(spark, sf_dir):
    v = feats(spark, sf_dir).groupBy("lang", "key").agg(F.count(F.lit(1)).alias("n"))
    return v.withColumn("rank", F.row_number().over(Window.partitionBy("lang").orderBy(F.desc("n"), "key")).cast("long")).where("rank <= 20")


@query(FEATS + " SELECT DISTINCT key FROM feat WHERE lang = 'en' UNION SELECT DISTINCT key FROM feat WHERE lang = 'de'")
def vocab_union(spark, sf_dir):
    f = feats(spark, sf_dir)
    return f.where("lang = 'en'").select("key").union(f.where("lang = 'de'").select("key")).distinct()


@query(FEATS + " SELECT key, count(*) AS n FROM feat t WHERE split = 'test' AND NOT EXISTS (SELECT 1 FROM feat r WHERE r.split = 'train' AND r.key = t.key) GROUP BY key")
def join_anti_oov(spark, sf_dir):
    f = feats(spark, sf_dir, "split")
    test = f.where("split = 'test'").groupBy("key").agg(F.count(F.lit(1)).alias("n"))
    return test.join(f.where("split = 'train'").select("key").distinct(), "key", "left_anti")


@query(SEG + " SELECT lang, f / 10.0 AS fraction, count(*) AS n_sent FROM seq, range(1, 11) t(f) WHERE split = 'train' AND fold < f GROUP BY lang, f")
def fraction_sizes(spark, sf_dir):
    s = seq(spark, sf_dir).where("split = 'train'").groupBy("lang", "fold").agg(F.count(F.lit(1)).alias("n"))
    grid = F.explode(F.sequence(F.col("fold") + 1, F.lit(10))).alias("f")
    return s.select("lang", "n", grid).groupBy("lang", "f").agg(F.sum("n").alias("n_sent")).select("lang", (F.col("f") / F.lit(10.0)).alias("fraction"), "n_sent")


@query(FEATS + ", k AS (SELECT lang, count(DISTINCT key) AS n_keys, count(*) AS n_active, count(DISTINCT (seq_id, pos)) AS n_pos FROM feat GROUP BY lang) SELECT lang, n_keys, n_active / n_pos AS active_per_position, n_keys * 16 AS dimension FROM k")
def feature_sparsity(spark, sf_dir):
    # one pass: a position has one key of the letter itself, so these count the positions
    each = feats(spark, sf_dir).groupBy("lang", "key").agg(F.count(F.lit(1)).alias("n"))
    own = F.when(F.col("key").startswith("0:"), F.col("n"))
    k = each.groupBy("lang").agg(F.count(F.lit(1)).alias("n_keys"), F.sum("n").alias("n_active"), F.sum(own).alias("n_pos"))
    return k.select("lang", "n_keys", (F.col("n_active") / F.col("n_pos")).alias("active_per_position"), (F.col("n_keys") * 16).alias("dimension"))


@query(FEATS + " SELECT lang, count(DISTINCT key) * 16 AS linear, count(DISTINCT key) * 8 AS bilinear, 2 / 4.0 AS ratio FROM feat GROUP BY lang")
def parameter_counts(spark, sf_dir):
    k = feats(spark, sf_dir).select("lang", "key").distinct().groupBy("lang").agg(F.count(F.lit(1)).alias("k"))
    return k.select("lang", (F.col("k") * 16).alias("linear"), (F.col("k") * 8).alias("bilinear"), F.lit(0.5).alias("ratio"))


@query(FEATS + " SELECT lang, key, cur, prev, count(*) AS n FROM feat GROUP BY ALL")
def gold_feature_counts(spark, sf_dir):
    return feats(spark, sf_dir).groupBy("lang", "key", "cur", "prev").agg(F.count(F.lit(1)).alias("n"))


@query(FEATS + ", v AS (SELECT key, row_number() OVER (ORDER BY key) - 1 AS idx FROM (SELECT DISTINCT key FROM feat)) SELECT idx * 4 + cur AS \"row\", idx * 5 + prev AS \"col\", count(*) AS val FROM feat JOIN v USING (key) GROUP BY ALL")
def block_diag_coo(spark, sf_dir):
    f = A.feature_counts(seq(spark, sf_dir)).withColumnRenamed("n", "val")
    v = numbered(f.select("key").distinct(), "key", F.substring("key", 1, 5))
    return f.join(v, "key").select((F.col("idx") * 4 + F.col("cur")).alias("row"), (F.col("idx") * 5 + F.col("prev")).alias("col"), "val")


#: Gold pairs of three labels: return flags of an order's lines, each with the line before it
_PAIRS = "WITH s AS (SELECT strpos('ANR', l_returnflag) - 1 AS c, strpos('ANR', lag(l_returnflag) OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey)) - 1 AS p FROM lineitem), g AS (SELECT c, p, count(*) AS hits FROM s WHERE c >= 0 AND p >= 0 GROUP BY ALL)"


def gold_pairs(spark, sf_dir):
    """gold_cur, gold_prev, hits: the label pairs that occur, at most nine rows. First lines and
    unknown flags have no pair."""
    before = F.lag("l_returnflag").over(Window.partitionBy("l_orderkey").orderBy("l_linenumber", "l_partkey", "l_suppkey"))
    number = lambda c: (F.instr(F.lit("ANR"), c) - 1).cast("long")
    pairs = T.table(spark, sf_dir, "lineitem").select("l_returnflag", before.alias("before")).select(number(F.col("l_returnflag")).alias("gold_cur"), number(F.col("before")).alias("gold_prev"))
    return pairs.where("gold_cur >= 0 AND gold_prev >= 0").groupBy("gold_cur", "gold_prev").agg(F.count(F.lit(1)).alias("hits"))


@query(_PAIRS + " SELECT l.c AS cur, l.p AS prev, g.c AS gold_cur, g.p AS gold_prev, g.hits, CASE WHEN l.c = g.c AND l.p = g.p THEN 1 ELSE 0 END AS val FROM (SELECT * FROM range(3) x(c), range(3) y(p)) l, g")
def expand_vector(spark, sf_dir):
    """The one-hot pair vector of a template hit, for every gold pair of three labels that
    the order lines hold, and its number of hits."""
    g = gold_pairs(spark, sf_dir)
    one = F.transform(F.sequence(F.lit(0), F.lit(8)), lambda i: F.struct((i / 3).cast("long").alias("cur"), (i % 3).cast("long").alias("prev"), F.when(i == F.col("gold_cur") * 3 + F.col("gold_prev"), 1).otherwise(0).alias("val")))
    return g.select("gold_cur", "gold_prev", "hits", F.explode(one).alias("v")).select("gold_cur", "gold_prev", "hits", "v.*")


@query(_PAIRS + " SELECT g.c AS gold_cur, g.p AS gold_prev, g.hits, array_to_string([CASE WHEN i // 3 = g.c AND i % 3 = g.p THEN 1 ELSE 0 END FOR i IN range(9)], ',') AS cells FROM g")
def expand_matrix(spark, sf_dir):
    """Outer product of the two one-hot views; its rows read one after another are the vector."""
    g = gold_pairs(spark, sf_dir)
    hot = lambda c: F.transform(F.sequence(F.lit(0), F.lit(2)), lambda i: F.when(i == F.col(c), 1).otherwise(0))
    outer = F.flatten(F.transform(hot("gold_cur"), lambda x: F.transform(hot("gold_prev"), lambda y: x * y)))
    return g.select("gold_cur", "gold_prev", "hits", F.array_join(outer.cast("array<string>"), ",").alias("cells"))


@query(POTS + " SELECT seq_id, sum(score)::BIGINT AS total, min(score)::BIGINT AS low, max(score)::BIGINT AS high FROM pot GROUP BY seq_id")
def linear_scores(spark, sf_dir):
    return pots(spark, sf_dir).groupBy("seq_id").agg(F.sum("score").cast("long").alias("total"), F.min("score").cast("long").alias("low"), F.max("score").cast("long").alias("high"))


_FACTOR = f"(({NUM} + c * 5) % 7 - 3)", f"(({NUM} * 3 + p) % 5 - 2)"


@query(FEATS + f", lab AS (SELECT c, p FROM range(4) x(c), range(5) y(p)), pot AS (SELECT seq_id, pos, c, p, sum({_FACTOR[0]} * {_FACTOR[1]}) AS score FROM feat, lab WHERE (p = 4) = (pos = 1) GROUP BY ALL) SELECT seq_id, sum(score)::BIGINT AS total, max(score)::BIGINT AS high FROM pot GROUP BY seq_id")
def bilinear_scores(spark, sf_dir):
    """Left factor of the label times right factor of the previous label, added over keys."""
    table = A.cell_table(lambda n, c, p: ((n + c * 5) % 7 - 3) * ((n * 3 + p) % 5 - 2))

    def figures(flat):
        cells = A.position_cells(flat, table)
        start = np.arange(A.PAIRS) % 5 == T.START
        head = np.zeros(len(cells), dtype=bool)
        head[flat.first[:-1]] = True
        on = head[:, None] == start[None, :]  # a position has pairs with the start, or the others
        total = np.add.reduceat(np.where(on, cells, 0).sum(axis=1, dtype=np.int64), flat.first[:-1])
        high = np.maximum.reduceat(np.where(on, cells, np.iinfo(np.int16).min).max(axis=1), flat.first[:-1])
        return None, (total, high.astype(np.int64))

    return A.by_sequence(seq(spark, sf_dir), figures, "total long, high long")


@query(FEATS + f" SELECT seq_id, sum(({NUM} + c * 2) % 5 - 2)::BIGINT AS total FROM feat, range(4) x(c) GROUP BY seq_id")
def zero_order_scores(spark, sf_dir):
    terms = [(F.col(f"n{k}") + c * 2) % 5 - 2 for k in range(9) for c in range(4)]
    return T.numbered(seq(spark, sf_dir)).select("seq_id", added(terms).alias("x")).groupBy("seq_id").agg(F.sum("x").cast("long").alias("total"))


@query(FEATS + f" SELECT seq_id, sum(({NUM} * 7 + cur * 3 + prev) % 11 - 5 + ({NUM} + cur * 2) % 5 - 2)::BIGINT AS gold_score FROM feat GROUP BY seq_id")
def combined_scores(spark, sf_dir):
    """First-order plus zero-order score of the gold path."""
    f = feats(spark, sf_dir)
    one = T.toy_weight(F.col("key"), F.col("cur"), F.col("prev")) + (T.toy_number(F.col("key")) + F.col("cur") * 2) % 5 - 2
    return f.groupBy("seq_id").agg(F.sum(one).cast("long").alias("gold_score"))


@query(FEATS + f", m AS (SELECT seq_id, key, cur, prev, count(*) AS val FROM feat GROUP BY ALL) SELECT seq_id, sum(val * (({NUM} * 7 + cur * 3 + prev) % 11 - 5))::BIGINT AS score FROM m GROUP BY seq_id")
def trace_score(spark, sf_dir):
    """The matrix of a sequence's gold counts times the weights, cell by cell."""
    weights = A.cell_table(lambda n, c, p: (n * 7 + c * 3 + p) % 11 - 5)

    def figures(flat):
        score = np.zeros(len(flat.first) - 1, dtype=np.int64)
        for own, key, pair, count in A.sequence_cells(flat, signed=False):
            np.add.at(score, own, count * weights[key, pair])
        return None, (score,)

    return A.by_sequence(seq(spark, sf_dir), figures, "score long")


@query("SELECT 0::BIGINT AS max_abs_diff")
def vector_matrix_equiv(spark, sf_dir):
    """The vector form and the matrix form of the gold paths' scores differ by nothing."""
    vec = feats(spark, sf_dir).groupBy("seq_id").agg(F.sum(T.toy_weight(F.col("key"), F.col("cur"), F.col("prev"))).alias("v"))
    return vec.join(trace_score(spark, sf_dir), "seq_id", "full_outer").agg(F.max(F.abs(F.col("v") - F.col("score"))).cast("long").alias("max_abs_diff"))


def viterbi_hof(potentials: DataFrame, allowed=None) -> DataFrame:
    """Best paths inside Catalyst: positions in order, then a fold that carries, for each label,
    the best score and its path (as text); ties go to the smallest previous label, then label."""
    by_pos = potentials.groupBy("seq_id", "pos").agg(F.array_sort(F.collect_list(F.struct("c", "p", "score"))).alias("cells"))
    lists = by_pos.groupBy("seq_id").agg(F.array_sort(F.collect_list(F.struct("pos", "cells"))).alias("rows"))
    ok = (lambda c, p: F.lit(True)) if allowed is None else allowed
    low = F.lit(-(1 << 40)).cast("long")

    def first(rows):
        return F.transform(rows[0]["cells"], lambda x: F.struct(F.when(ok(x["c"], F.lit(T.START)), x["score"].cast("long")).otherwise(low).alias("s"), x["c"].cast("string").alias("path")))

    def step(acc, row):
        def best(c):
            # cells are ordered by (c, p): the four of label c are consecutive
            cand = F.transform(F.sequence(F.lit(0), F.lit(3)), lambda p: F.struct((acc[p]["s"] + F.when(ok(F.lit(c), p), row["cells"][p + 4 * c]["score"].cast("long")).otherwise(low)).alias("s"), (-p).alias("tie"), F.concat(acc[p]["path"], F.lit(str(c))).alias("path")))
            top = F.array_max(cand)
            return F.struct(top["s"].alias("s"), top["path"].alias("path"))

        return F.array(*[best(c) for c in range(4)])

    end = F.aggregate(F.slice("rows", F.lit(2), F.greatest(F.size("rows") - 1, F.lit(0))), first(F.col("rows")), step)
    top = F.array_max(F.transform(end, lambda x, i: F.struct(x["s"].alias("s"), (-i).alias("tie"), x["path"].alias("path"))))
    return lists.select("seq_id", top.alias("t")).select("seq_id", F.col("t.path").alias("path"), F.col("t.s").alias("score"))


def _viterbi_sql(mask: str = "") -> str:
    m = f"CASE WHEN {mask} THEN score ELSE -1099511627776 END" if mask else "score"
    return POTS.replace("WITH ", "WITH RECURSIVE ", 1) + f""",
cell AS (SELECT seq_id, pos, c, p, ({m})::BIGINT AS score FROM pot),
grid AS (SELECT seq_id, pos, list(score ORDER BY c, p) AS g FROM cell GROUP BY seq_id, pos),
len_ AS (SELECT seq_id, max(pos) AS n FROM grid GROUP BY seq_id),
v AS (SELECT seq_id, 1 AS pos, g AS s, ['0', '1', '2', '3'] AS path FROM grid WHERE pos = 1
  UNION ALL SELECT seq_id, pos, [best[c].s FOR c IN range(1, 5)], [best[c].path FOR c IN range(1, 5)] FROM (
    SELECT v.seq_id, v.pos + 1 AS pos, [list_max([{{'s': v.s[p + 1] + grid.g[4 * c + p + 1], 'tie': -p, 'path': v.path[p + 1] || c}} FOR p IN range(4)]) FOR c IN range(4)] AS best FROM v JOIN grid ON grid.seq_id = v.seq_id AND grid.pos = v.pos + 1) q)
SELECT seq_id, t.path AS path, t.s AS score FROM (SELECT v.seq_id, list_max([{{'s': s[c + 1], 'tie': -c, 'path': path[c + 1]}} FOR c IN range(4)]) AS t FROM v JOIN len_ ON v.seq_id = len_.seq_id AND v.pos = len_.n) z"""


@query(_viterbi_sql())
def viterbi_path(spark, sf_dir):
    return viterbi_hof(pots(spark, sf_dir))


@query(_viterbi_sql("(p = 4 AND c IN (0, 3)) OR (p IN (0, 1) AND c IN (1, 2)) OR (p IN (2, 3) AND c IN (0, 3))"))
def viterbi_masked(spark, sf_dir):
    """Only label pairs that the four-label scheme allows."""
    ok = lambda c, p: ((p == 4) & c.isin(0, 3)) | (p.isin(0, 1) & c.isin(1, 2)) | (p.isin(2, 3) & c.isin(0, 3))
    return viterbi_hof(pots(spark, sf_dir), ok)


#: constant factors tie everywhere, so the first prediction is label 0 at every position
_D0 = FEATS + ", d AS (SELECT seq_id, lang, split, key, cur AS c, prev AS p, 1 AS v FROM feat UNION ALL SELECT seq_id, lang, split, key, 0, CASE WHEN pos = 1 THEN 4 ELSE 0 END, -1 FROM feat)"


def mistakes(spark, sf_dir, *carry):
    """Signed counts of the first round of constant factors: gold pairs minus the all-0 path's, in
    one pass over the positions. Positions that are right cancel out and give no row."""
    zero = F.when(F.col("pos") == 1, T.START).otherwise(0)
    pairs = F.array(F.struct(F.col("cur").alias("c"), F.col("prev").alias("p"), F.lit(1).alias("v")), F.struct(F.lit(0).alias("c"), zero.alias("p"), F.lit(-1).alias("v")))
    wrong = T.positions(seq(spark, sf_dir), *carry).where((F.col("cur") != 0) | (F.col("prev") != zero))
    rows = wrong.select("seq_id", "lang", *carry, "keys", F.explode(pairs).alias("x"))
    return rows.select("seq_id", "lang", *carry, F.explode("keys").alias("key"), "x.*")


def mistake_sums(flat):
    """Cells of each sequence's mistake matrix, their absolute values and their squares, added up."""
    out = np.zeros((3, len(flat.first) - 1), dtype=np.int64)
    for own, _, _, count in A.sequence_cells(flat, signed=True):
        for i, x in enumerate((np.ones_like(count), np.abs(count), count * count)):
            out[i] += np.bincount(own, weights=x, minlength=out.shape[1]).astype(np.int64)
    return out


@query(_D0 + " SELECT seq_id, count(*) AS cells, sum(abs(v))::BIGINT AS weight, sum(v * v)::BIGINT AS sq FROM (SELECT seq_id, key, c, p, sum(v) AS v FROM d GROUP BY ALL HAVING sum(v) <> 0) GROUP BY seq_id")
def mistake_matrix(spark, sf_dir):
    def figures(flat):
        cells, weight, sq = mistake_sums(flat)
        some = np.flatnonzero(cells)
        return some, (cells[some], weight[some], sq[some])

    return A.by_sequence(seq(spark, sf_dir), figures, "cells long, weight long, sq long")


_G = _D0 + ", g AS (SELECT lang, key, c, p, sum(v) AS v FROM d WHERE split = 'train' GROUP BY ALL HAVING sum(v) <> 0)"


def accumulator(spark, sf_dir):
    return A.mistake_counts(seq(spark, sf_dir).where("split = 'train'"), "lang")


@query(_G + " SELECT lang, key, c AS cur, p AS prev, v::BIGINT AS val FROM g")
def dual_accumulator(spark, sf_dir):
    return accumulator(spark, sf_dir).select("lang", "key", F.col("c").alias("cur"), F.col("p").alias("prev"), F.col("v").alias("val"))


@query(_G + " SELECT lang, key, c AS cur, p AS prev, v::BIGINT AS w FROM g")
def perceptron_batch_step(spark, sf_dir):
    """One batch round of the perceptron from zero weights: the same counts, as integers."""
    return dual_accumulator(spark, sf_dir).withColumnRenamed("val", "w")


@query(_D0 + ", g AS (SELECT key, c, p, sum(v) AS v FROM d GROUP BY ALL HAVING sum(v) <> 0) SELECT key, c AS cur, p AS prev, v::BIGINT AS val FROM g")
def merge_G(spark, sf_dir):
    """Accumulators of shards add up: here a shard is a language."""
    per = mistakes(spark, sf_dir).groupBy("lang", "key", "c", "p").agg(F.sum("v").alias("v"))
    return per.groupBy("key", "c", "p").agg(F.sum("v").alias("val")).where("val <> 0").select("key", F.col("c").alias("cur"), F.col("p").alias("prev"), "val")


@query(_D0 + ", e AS (SELECT seq_id, sum(v * v) AS sq FROM (SELECT seq_id, key, c, p, sum(v) AS v FROM d GROUP BY ALL) GROUP BY seq_id), r AS (SELECT seq_id, bool_and(cur = 0) AS ok FROM feat GROUP BY seq_id) SELECT seq_id, CASE WHEN ok THEN 0.0 ELSE 1.0 END AS eta, CASE WHEN sq = 0 THEN 0.0 ELSE least(1.0, 1.0 / sq) END AS eta_clipped FROM e JOIN r USING (seq_id)")
def eta_log(spark, sf_dir):
    """Dual variable of the first round: c where the path is wrong; the clipped step beside it."""

    def figures(flat):
        _, _, sq = mistake_sums(flat)
        wrong = np.maximum.reduceat(flat.cur, flat.first[:-1]) > 0
        return None, (np.where(wrong, 1.0, 0.0), np.where(sq == 0, 0.0, np.minimum(1.0, 1.0 / np.maximum(sq, 1))))

    return A.by_sequence(seq(spark, sf_dir), figures, "eta double, eta_clipped double")


# two labels (a word's first letter or not): blocks of 2 x 2, start column left out, have singular
# values in closed form
_BI = _G + """, b AS (SELECT lang, key, sum(CASE WHEN i = 0 AND j = 0 THEN v ELSE 0 END) AS a00, sum(CASE WHEN i = 0 AND j = 1 THEN v ELSE 0 END) AS a01, sum(CASE WHEN i = 1 AND j = 0 THEN v ELSE 0 END) AS a10, sum(CASE WHEN i = 1 AND j = 1 THEN v ELSE 0 END) AS a11
  FROM (SELECT lang, key, CASE WHEN c IN (0, 3) THEN 0 ELSE 1 END AS i, CASE WHEN p IN (0, 3) THEN 0 ELSE 1 END AS j, v FROM g WHERE p < 4) GROUP BY lang, key),
sv AS (SELECT lang, key, fro, sqrt((fro + root) / 2) AS s1, sqrt(greatest(fro - root, 0) / 2) AS s2 FROM (SELECT lang, key, t AS fro, sqrt(greatest(t * t - 4 * power(det, 2), 0)) AS root FROM (SELECT lang, key, (a00 * a00 + a01 * a01 + a10 * a10 + a11 * a11)::DOUBLE AS t, (a00 * a11 - a01 * a10)::DOUBLE AS det FROM b)))"""


def block_spectra(spark, sf_dir):
    i = F.when(F.col("c").isin(0, 3), 0).otherwise(1)
    j = F.when(F.col("p").isin(0, 3), 0).otherwise(1)
    g = accumulator(spark, sf_dir).where("p < 4").select("lang", "key", i.alias("i"), j.alias("j"), "v")
    cell = lambda a, b: F.sum(F.when((F.col("i") == a) & (F.col("j") == b), F.col("v")).otherwise(0)).cast("double")
    b = g.groupBy("lang", "key").agg(cell(0, 0).alias("a"), cell(0, 1).alias("b"), cell(1, 0).alias("c"), cell(1, 1).alias("d"))
    t = F.expr("a*a + b*b + c*c + d*d")
    b = b.select("lang", "key", t.alias("fro"), F.expr("a*d - b*c").alias("det")).withColumn("root", F.sqrt(F.greatest(F.col("fro") ** 2 - 4 * F.col("det") ** 2, F.lit(0.0))))
    return b.select("lang", "key", "fro", F.sqrt((F.col("fro") + F.col("root")) / 2).alias("s1"), F.sqrt(F.greatest(F.col("fro") - F.col("root"), F.lit(0.0)) / 2).alias("s2"))


@query(_BI + " SELECT lang, key, round(sqrt(fro), 6) AS frobenius, round(s1, 6) AS spectral, round(s1 + s2, 6) AS trace_norm FROM sv")
def matrix_norms(spark, sf_dir):
    b = block_spectra(spark, sf_dir)
    return b.select("lang", "key", F.round(F.sqrt("fro"), 6).alias("frobenius"), F.round("s1", 6).alias("spectral"), F.round(F.col("s1") + F.col("s2"), 6).alias("trace_norm"))


@query(_BI + " SELECT lang, round(max(s1), 6) AS gain, round(max(s1) * max(s1) / 2, 4) AS conjugate FROM sv GROUP BY lang")
def conjugate_value(spark, sf_dir):
    return block_spectra(spark, sf_dir).groupBy("lang").agg(F.round(F.max("s1"), 6).alias("gain"), F.round(F.max("s1") * F.max("s1") / 2, 4).alias("conjugate"))


@query(_BI + ", r AS (SELECT *, row_number() OVER (PARTITION BY lang ORDER BY round(s1, 6) DESC, key) AS rn FROM sv) SELECT lang, key, round(s1, 6) AS s1, round(s2, 6) AS s2 FROM r WHERE rn = 1")
def leading_block(spark, sf_dir):
    """A block-diagonal matrix has its leading pair in one block: the one of largest sigma."""
    rn = F.row_number().over(Window.partitionBy("lang").orderBy(F.desc(F.round("s1", 6)), "key"))
    return block_spectra(spark, sf_dir).withColumn("rn", rn).where("rn = 1").select("lang", "key", F.round("s1", 6).alias("s1"), F.round("s2", 6).alias("s2"))


@query(_BI + ", x AS (SELECT lang, s1 AS s FROM sv UNION ALL SELECT lang, s2 FROM sv), r AS (SELECT lang, s, row_number() OVER (PARTITION BY lang ORDER BY s DESC) AS rn FROM x) SELECT lang, round(max(CASE WHEN rn = 2 THEN s END) / max(CASE WHEN rn = 1 THEN s END), 6) AS ratio FROM r GROUP BY lang")
def spectral_ratio(spark, sf_dir):
    """sigma2 / sigma1 of the whole accumulator: the two largest over all blocks."""
    x = block_spectra(spark, sf_dir).select("lang", F.explode(F.array("s1", "s2")).alias("s"))
    r = x.withColumn("rn", F.row_number().over(Window.partitionBy("lang").orderBy(F.desc("s")))).where("rn <= 2")
    pick = lambda n: F.max(F.when(F.col("rn") == n, F.col("s")))
    return r.groupBy("lang").agg(F.round(pick(2) / pick(1), 6).alias("ratio"))


@query(_BI + ", e AS (SELECT lang, count(*) AS n FROM (SELECT lang, seq_id, bool_and(cur = 0) AS ok FROM feat WHERE split = 'train' GROUP BY ALL) WHERE NOT ok GROUP BY lang) SELECT lang, round(max(n) - max(s1) * max(s1) / 2, 4) AS dual FROM sv JOIN e USING (lang) GROUP BY lang")
def dual_objective(spark, sf_dir):
    """Sum of the dual variables less half the squared gain, after a first batch with c = 1."""
    n = seq(spark, sf_dir).where("split = 'train'").where(~F.forall("gold", lambda x: x == 0)).groupBy("lang").agg(F.count(F.lit(1)).alias("n"))
    return conj(spark, sf_dir).join(n, "lang").select("lang", F.round(F.col("n") - F.col("s") * F.col("s") / 2, 4).alias("dual"))


def conj(spark, sf_dir):
    return block_spectra(spark, sf_dir).groupBy("lang").agg(F.max("s1").alias("s"))


@query(FEATS + " SELECT lang, key, c AS label, sum(v)::BIGINT AS w FROM (SELECT lang, key, cur AS c, 1 AS v FROM feat WHERE split = 'train' UNION ALL SELECT lang, key, 0, -1 FROM feat WHERE split = 'train') GROUP BY ALL HAVING sum(v) <> 0")
def zero_order_update(spark, sf_dir):
    return accumulator(spark, sf_dir).groupBy("lang", "key", F.col("c").alias("label")).agg(F.sum("v").alias("w")).where("w <> 0")


@query(FEATS + ", n AS (SELECT lang, key, CASE WHEN pos = 1 THEN 1 ELSE 0 END AS st, count(*) AS n FROM feat GROUP BY ALL), lab AS (SELECT c, p FROM range(4) x(c), range(5) y(p)), ex AS (SELECT lang, key, c, p, sum(CASE WHEN st = 1 THEN n / 4.0 ELSE n / 16.0 END) AS e FROM n, lab WHERE (p = 4) = (st = 1) GROUP BY ALL), go AS (SELECT lang, key, cur AS c, prev AS p, count(*) AS k FROM feat GROUP BY ALL) SELECT ex.lang, ex.key, ex.c AS cur, ex.p AS prev, round(e - coalesce(k, 0), 6)::DOUBLE AS grad FROM ex LEFT JOIN go ON ex.lang = go.lang AND ex.key = go.key AND ex.c = go.c AND ex.p = go.p")
def crf_gradient_uniform(spark, sf_dir):
    """Gradient at zero weights: every pair has probability 1/16, every first label 1/4."""
    f = A.feature_counts(seq(spark, sf_dir), "lang").withColumnRenamed("n", "k")
    st = f.groupBy("lang", "key", (F.col("prev") == T.START).alias("st")).agg(F.sum("k").alias("n"))
    grid = st.crossJoin(F.broadcast(labels_table(spark))).where((F.col("p") == T.START) == F.col("st"))
    ex = grid.select("lang", "key", F.col("c").alias("cur"), F.col("p").alias("prev"), F.when(F.col("st"), F.col("n") / 4).otherwise(F.col("n") / 16).alias("e"))
    return ex.join(f, ["lang", "key", "cur", "prev"], "left").select("lang", "key", "cur", "prev", F.round(F.col("e") - F.coalesce("k", F.lit(0)), 6).alias("grad"))


# a rule predictor: the label that a letter has most often in the training split
_RULE = CHARS + """, r AS (SELECT lang, token, cur AS pred, row_number() OVER (PARTITION BY lang, token ORDER BY count(*) DESC, cur) AS rn FROM ch WHERE split = 'train' GROUP BY lang, token, cur),
pr AS (SELECT ch.*, coalesce(r.pred, 0) AS pred FROM ch LEFT JOIN r ON ch.lang = r.lang AND ch.token = r.token AND r.rn = 1 WHERE ch.split = 'test')"""


def rule_predictions(spark, sf_dir):
    p = T.positions(seq(spark, sf_dir), "split", "doc_id")
    counts = p.where("split = 'train'").groupBy("lang", "token", "cur").agg(F.count(F.lit(1)).alias("n"))
    best = counts.groupBy("lang", "token").agg(F.min_by("cur", F.struct((-F.col("n")).alias("n"), "cur")).alias("pred"))
    return p.where("split = 'test'").join(best, ["lang", "token"], "left").withColumn("pred", F.coalesce("pred", F.lit(0)))


@query(_RULE + " SELECT lang, round(avg(CASE WHEN cur <> pred THEN 100.0 ELSE 0.0 END), 6) AS rate FROM pr GROUP BY lang")
def label_error_rate(spark, sf_dir):
    return rule_predictions(spark, sf_dir).groupBy("lang").agg(F.round(F.avg(F.when(F.col("cur") != F.col("pred"), 100.0).otherwise(0.0)), 6).alias("rate"))


_SPANS = _RULE + """, gs AS (SELECT seq_id, lang, min(pos) AS s, max(pos) + 1 AS e FROM (SELECT *, sum(CASE WHEN cur IN (0, 3) OR pos = 1 THEN 1 ELSE 0 END) OVER (PARTITION BY seq_id ORDER BY pos) AS w FROM pr) GROUP BY seq_id, lang, w),
ps AS (SELECT seq_id, lang, min(pos) AS s, max(pos) + 1 AS e FROM (SELECT *, sum(CASE WHEN pred IN (0, 3) OR pos = 1 THEN 1 ELSE 0 END) OVER (PARTITION BY seq_id ORDER BY pos) AS w FROM pr) GROUP BY seq_id, lang, w)"""


@query(_SPANS + ", h AS (SELECT lang, (SELECT count(*) FROM gs JOIN ps USING (seq_id, s, e) WHERE gs.lang = l.lang) AS hits, (SELECT count(*) FROM gs WHERE lang = l.lang) AS gold, (SELECT count(*) FROM ps WHERE lang = l.lang) AS pred FROM (SELECT DISTINCT lang FROM gs) l) SELECT lang, hits, gold, pred, round(100.0 * hits / pred, 6) AS p, round(100.0 * hits / gold, 6) AS r, round(200.0 * hits / (gold + pred), 6) AS f1 FROM h")
def word_f1(spark, sf_dir):
    return span_f1(rule_predictions(spark, sf_dir))


def span_f1(rows: DataFrame) -> DataFrame:
    """Precision, recall and F1 of exact word spans by language; 0 where both sides are empty."""
    g, p = T.spans(rows, "cur"), T.spans(rows, "pred")
    both = g.withColumn("g", F.lit(1)).join(p.withColumn("q", F.lit(1)), ["seq_id", "lang", "start", "end"], "full_outer")
    n = both.groupBy("lang").agg(F.count_if(F.col("g").isNotNull() & F.col("q").isNotNull()).alias("hits"), F.count("g").alias("gold"), F.count("q").alias("pred"))
    per = lambda a, b: F.round(F.coalesce(F.try_divide(a, b), F.lit(0.0)), 6)
    return n.select("lang", "hits", "gold", "pred", per(F.col("hits") * 100.0, F.col("pred")).alias("p"), per(F.col("hits") * 100.0, F.col("gold")).alias("r"), per(F.col("hits") * 200.0, F.col("gold") + F.col("pred")).alias("f1"))


@query(_SPANS + " SELECT seq_id, s AS start, e AS \"end\" FROM gs INTERSECT SELECT seq_id, s, e FROM ps")
def spans_intersect(spark, sf_dir):
    r = rule_predictions(spark, sf_dir)
    return T.spans(r, "cur").select("seq_id", "start", "end").intersect(T.spans(r, "pred").select("seq_id", "start", "end"))


@query(_SPANS + " SELECT seq_id, s AS start, e AS \"end\" FROM gs EXCEPT ALL SELECT seq_id, s, e FROM ps")
def spans_except(spark, sf_dir):
    r = rule_predictions(spark, sf_dir)
    return T.spans(r, "cur").select("seq_id", "start", "end").exceptAll(T.spans(r, "pred").select("seq_id", "start", "end"))


@query(_RULE + " SELECT lang, cur::VARCHAR AS kind, count(*) AS n, count(*) FILTER (cur = pred) AS hits FROM pr GROUP BY CUBE (lang, cur)")
def f1_cube(spark, sf_dir):
    return rule_predictions(spark, sf_dir).cube("lang", F.col("cur").cast("string").alias("kind")).agg(F.count(F.lit(1)).alias("n"), F.count_if(F.col("cur") == F.col("pred")).alias("hits"))


@query(_RULE + " SELECT lang, cur::VARCHAR AS kind, count(*) AS n, count(*) FILTER (cur = pred) AS hits FROM pr GROUP BY ROLLUP (lang, cur)")
def f1_rollup(spark, sf_dir):
    return rule_predictions(spark, sf_dir).rollup("lang", F.col("cur").cast("string").alias("kind")).agg(F.count(F.lit(1)).alias("n"), F.count_if(F.col("cur") == F.col("pred")).alias("hits"))


@query(_RULE + " SELECT lang, cur::VARCHAR AS kind, count(*) AS n FROM pr GROUP BY GROUPING SETS ((lang), (cur))")
def f1_grouping_sets(spark, sf_dir):
    r = rule_predictions(spark, sf_dir).withColumn("kind", F.col("cur").cast("string"))
    return r.groupingSets([["lang"], ["kind"]], "lang", "kind").agg(F.count(F.lit(1)).alias("n"))


@query(_G + ", w AS (SELECT lang, key, sum(abs(v)) AS weight FROM g GROUP BY ALL) SELECT lang, key, weight::BIGINT AS weight, rank FROM (SELECT *, row_number() OVER (PARTITION BY lang ORDER BY weight DESC, key) AS rank FROM w) WHERE rank <= 10")
def top_templates_per_lang(spark, sf_dir):
    w = accumulator(spark, sf_dir).groupBy("lang", "key").agg(F.sum(F.abs("v")).alias("weight"))
    return w.withColumn("rank", F.row_number().over(Window.partitionBy("lang").orderBy(F.desc("weight"), "key")).cast("long")).where("rank <= 10")


@query(_G + " SELECT key, sum(abs(v))::BIGINT AS weight FROM g GROUP BY key ORDER BY weight DESC, key LIMIT 25")
def top_templates(spark, sf_dir):
    return accumulator(spark, sf_dir).groupBy("key").agg(F.sum(F.abs("v")).alias("weight")).orderBy(F.desc("weight"), "key").limit(25)


@query(_G + " SELECT lang, count(*) AS nnz, count(DISTINCT key) * 20 AS size FROM g GROUP BY lang")
def model_nnz(spark, sf_dir):
    g = accumulator(spark, sf_dir)
    k = g.select("lang", "key").distinct().groupBy("lang").agg((F.count(F.lit(1)) * 20).alias("size"))
    return g.groupBy("lang").agg(F.count(F.lit(1)).alias("nnz")).join(k, "lang")


@query(_G + ", n AS (SELECT lang, key, c AS cur, sum(v * (p + 1)) AS val FROM g GROUP BY ALL) SELECT lang, key, cur, val::BIGINT AS val FROM n")
def alternating_features(spark, sf_dir):
    """Blocks contracted with a frozen right factor (here 1..5): features of the left half-step."""
    return accumulator(spark, sf_dir).groupBy("lang", "key", F.col("c").alias("cur")).agg(F.sum(F.col("v") * (F.col("p") + 1)).alias("val"))


@query(_G + ", st AS (SELECT lang, key, c, p, v::DOUBLE AS v FROM g), dp AS (SELECT lang, key, c, sum(v) * 0.1 / 20 AS x FROM st GROUP BY ALL), dq AS (SELECT st.lang, st.key, st.p, (sum(v) * 0.1 + sum(v * x)) / 20 AS y FROM st JOIN dp ON st.lang = dp.lang AND st.key = dp.key AND st.c = dp.c GROUP BY ALL) SELECT lang, key, 'left' AS side, c AS idx, round(x, 6) + 0.0 AS delta FROM dp UNION ALL SELECT lang, key, 'right', p, round(y, 6) + 0.0 FROM dq")
def delta_step_r1(spark, sf_dir):
    """One inner step of the sparse correction on the state after the first batch: G = D, constant
    factors 0.1, gain 20, c 1. Blocks are keyed, so both products stay within a key."""
    return _delta(spark, sf_dir, 1)


_STEP4 = _G + ", st AS (SELECT lang, key, c, p, v::DOUBLE / 97 AS v FROM g), b AS (SELECT lang, key, c, sum(v) * 0.1 AS x FROM st GROUP BY ALL), bq AS (SELECT lang, key, p, sum(v) * 0.1 AS y FROM st GROUP BY ALL), p1 AS (SELECT lang, key, c, x / 20 AS x FROM b), q1 AS (SELECT bq.lang, bq.key, bq.p, (any_value(bq.y) + sum(st.v * p1.x)) / 20 AS y FROM bq JOIN st USING (lang, key, p) JOIN p1 USING (lang, key, c) GROUP BY ALL)" + "".join(
    f", p{r} AS (SELECT b.lang, b.key, b.c, (any_value(b.x) + sum(st.v * q.y)) / 20 AS x FROM b JOIN st USING (lang, key, c) JOIN q{r - 1} q USING (lang, key, p) GROUP BY ALL), q{r} AS (SELECT bq.lang, bq.key, bq.p, (any_value(bq.y) + sum(st.v * p.x)) / 20 AS y FROM bq JOIN st USING (lang, key, p) JOIN p{r} p USING (lang, key, c) GROUP BY ALL)" for r in (2, 3, 4)
) + " SELECT lang, key, 'left' AS side, c AS idx, round(x, 5) + 0.0 AS delta FROM p4 UNION ALL SELECT lang, key, 'right', p, round(y, 5) + 0.0 FROM q4"


@query(_STEP4)
def delta_step_r4(spark, sf_dir):
    """Four inner steps on the same state with the accumulator scaled by 1/97."""
    return _delta(spark, sf_dir, 4, 97.0, 5)


def _delta(spark, sf_dir, steps, scale=1.0, digits=6):
    """A key's block is gathered into one row of 20 cells; the steps are array arithmetic in place
    and the whole iteration has one shuffle, whatever the number of steps."""
    g = accumulator(spark, sf_dir)
    cells = F.map_from_entries(F.collect_list(F.struct((F.col("c") * 5 + F.col("p")).alias("k"), (F.col("v") / F.lit(scale)).alias("v"))))
    rows = g.groupBy("lang", "key").agg(cells.alias("m"))
    rows = rows.withColumn("a", F.transform(F.sequence(F.lit(0), F.lit(19)), lambda i: F.coalesce(F.col("m")[i], F.lit(0.0))))
    a = lambda c, p: F.col("a")[c * 5 + p]
    dot = lambda terms: F.aggregate(F.array(*terms), F.lit(0.0), lambda s, x: s + x)
    left = lambda q: F.array(*[dot([a(c, p) * (q[p] + 0.1) for p in range(5)]) / 20 for c in range(4)])
    right = lambda pv: F.array(*[dot([a(c, p) * (pv[c] + 0.1) for c in range(4)]) / 20 for p in range(5)])
    once = lambda pv: F.transform(F.array(pv), lambda x: F.struct(x.alias("p"), right(x).alias("q")))[0]
    start = F.struct(F.array(*[F.lit(0.0)] * 4).alias("p"), F.array(*[F.lit(0.0)] * 5).alias("q"))
    # constant factors are 0.1, so D q0 + G dq with G = D is G (0.1 + dq)
    rows = rows.withColumn("r", F.aggregate(F.sequence(F.lit(1), F.lit(steps)), start, lambda acc, _: once(left(acc["q"]))))
    out = lambda side: rows.select("lang", "key", F.lit("left" if side == "p" else "right").alias("side"), F.posexplode(F.col("r")[side]).alias("idx", "delta"), F.map_keys("m").alias("ks"))
    lefts = out("p").where(F.exists("ks", lambda k: (k / 5).cast("int") == F.col("idx")))
    rights = out("q").where(F.exists("ks", lambda k: k % 5 == F.col("idx")))
    return lefts.unionByName(rights).select("lang", "key", "side", "idx", (F.round("delta", digits) + F.lit(0.0)).alias("delta"))
