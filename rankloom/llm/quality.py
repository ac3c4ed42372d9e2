"""Quality rules whose thresholds come with a guarantee against false rejection.

Each rule measures a text and rejects above a cutoff. The cutoffs of all rules stand in one fixed
order, from loose to strict and with the rules in turn; a policy is all cutoffs up to a place, so
each policy rejects what the looser ones do. Labelled documents of good quality are the holdout:
for every stratum and policy, the number of good documents that it rejects is tested against the
exact binomial distribution under a false-rejection rate of ``risk``. A policy is admitted if its
p-value is at most ``delta`` divided by the number of strata and every looser one is admitted too
(a fixed sequence, whose tests need no share of delta each); the strictest admitted one is used.
So with probability 1 - delta no stratum loses more than ``risk`` of its good documents. A
stratum with too few labels (86 if there are four strata) admits none and rejects nothing.

Everything is DataFrame functions. Cases: a null text has no words and fails the base rule; a
null stratum is a stratum of its own; a document labelled more than once is good only if
every label says so; unlabelled and null-labelled documents are no holdout; repeated rows
are measured each; an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import BLANK, broadcast_if_small, stage, word_count

WINDOW = 5
SYMBOLS = r"[#*$%&|<>]"


@dataclass(frozen=True)
class Rule:
    """Rejects where ``metric`` is above the cutoff; ``cutoffs`` go from loose to strict."""

    name: str
    metric: str
    cutoffs: Sequence[float]


def _down(a: float, b: float, n: int) -> tuple[float, ...]:
    return tuple(round(a + (b - a) * i / (n - 1), 6) for i in range(n))


#: metric expressions over the base columns; each rises with badness
RULES = (
    Rule("symbols", "n_symbols / greatest(n_words, 1)", _down(1.0, 0.02, 15)),
    Rule("repeats", "n_repeat_words / greatest(n_words, 1)", _down(0.9, 0.05, 18)),
    Rule("dup_lines", "n_dup_lines / greatest(n_lines, 1)", _down(0.9, 0.1, 9)),
    Rule("capitals", "n_upper / greatest(word_chars, 1)", _down(0.9, 0.1, 9)),
    Rule("marks", "n_marks / greatest(word_chars, 1)", _down(0.6, 0.06, 10)),
    Rule("long_words", "word_chars / greatest(n_words, 1)", _down(40.0, 10.0, 11)),
)


def words(text: Column) -> Column:
    trimmed = F.btrim(F.coalesce(text, F.lit("")), F.lit(" \t\n\x0b\f\r"))
    return F.when(trimmed == "", F.array().cast("array<string>")).otherwise(F.split(trimmed, f"[{BLANK}]+"))


def repeated_words(w: Column, n: Column, k: int = WINDOW) -> Column:
    """Words inside k-word windows that occur twice or more. Windows are hashed in place; only
    where some hash repeats are (hash, position) pairs sorted, so that equal windows become
    neighbours, and the lengths that the repeated windows cover are added up in order."""
    hashes = F.when(n >= k, F.transform(F.sequence(F.lit(0), (n - k).cast("int")), lambda i: F.xxhash64(*[F.get(w, i + j) for j in range(k)])))
    pairs = lambda h: F.array_sort(F.transform(h, lambda x, i: F.struct(x.alias("h"), i.alias("at"))))

    def twins(s: Column) -> Column:
        twin = lambda x, i: (F.get(s, i + 1)["h"] == x["h"]) | (F.get(s, i - 1)["h"] == x["h"])
        return F.array_sort(F.transform(F.filter(s, lambda x, i: F.coalesce(twin(x, i), F.lit(False))), lambda x: x["at"]))

    def cover(p: Column) -> Column:
        return F.aggregate(p, F.struct(F.lit(0).alias("sum"), F.lit(-k).alias("last")), lambda acc, at: F.struct((acc["sum"] + F.least(F.lit(k), at - acc["last"])).alias("sum"), at.alias("last")))["sum"]

    def once(c: Column, f) -> Column:
        # evaluates c a single time, where a plain reference would be inlined at every use
        return F.get(F.transform(F.array(c), f), F.lit(0))

    counted = once(hashes, lambda h: F.when(F.size(F.array_distinct(h)) < F.size(h), once(pairs(h), lambda s: once(twins(s), cover))).otherwise(F.lit(0)))
    return F.coalesce(F.when(n >= k, counted), F.lit(0)).cast("long")


def measure(docs: DataFrame, key: str = "doc_id", text: str = "text", stratum: str = "lang") -> DataFrame:
    """The base columns of every row."""
    body = F.coalesce(F.col(text), F.lit(""))
    count = lambda pattern: F.regexp_count(body, F.lit(pattern)).cast("long")
    inked = F.filter(F.split(body, "\n", -1), lambda x: x.rlike(f"[^{BLANK}]"))
    base = docs.select(
        F.col(key).alias(key),
        F.col(stratum).alias("stratum"),
        word_count(body).alias("n_words"),
        (F.char_length(body) - count(f"[{BLANK}]")).cast("long").alias("word_chars"),
        count(SYMBOLS).alias("n_symbols"),
        count(r"\p{Lu}").alias("n_upper"),
        count(rf"[^\p{{L}}\p{{N}}{BLANK}]").alias("n_marks"),
        F.transform(F.array(inked), lambda x: F.struct(F.size(x).cast("long").alias("n"), (F.size(x) - F.size(F.array_distinct(x))).cast("long").alias("dup")))[0].alias("_lines"),
        F.transform(F.array(words(body)), lambda w: repeated_words(w, F.size(w)))[0].alias("n_repeat_words"),
    )
    failed = (F.col("n_words") < 10) | (F.col("n_repeat_words") * 100 > F.col("n_words") * 20)
    return base.select("*", F.col("_lines.n").alias("n_lines"), F.col("_lines.dup").alias("n_dup_lines"), failed.alias("base_failed")).drop("_lines")


def binomial_tail(k: Column, n: Column, rate: float) -> Column:
    """P(Binomial(n, rate) <= k), exact: terms in logarithms, summed by their ratio. Where k is
    at least the mean the tail is no evidence, and 1 stands for it."""
    from math import log

    odds = log(rate) - log(1 - rate)
    first = n * F.lit(log(1 - rate))

    def add(acc: Column, i: Column) -> Column:
        term = acc["term"] + F.log((n - i + 1) / i) + F.lit(odds)
        top = F.greatest(acc["sum"], term)
        return F.struct(term.alias("term"), (top + F.log(F.exp(acc["sum"] - top) + F.exp(term - top))).alias("sum"))

    steps = F.when(k >= 1, F.sequence(F.lit(1), k.cast("int"))).otherwise(F.array().cast("array<int>"))
    total = F.exp(F.aggregate(steps, F.struct(first.alias("term"), first.alias("sum")), add)["sum"])
    return F.when((n <= 0) | (k >= n * F.lit(rate)), F.lit(1.0)).otherwise(F.least(total, F.lit(1.0)))


def chain(rules: Sequence[Rule] = RULES) -> list[tuple[Rule, int]]:
    """(rule, index of its cutoff) in the order of tightening: by the share of a rule's cutoffs."""
    return sorted(((r, i) for r in rules for i in range(len(r.cutoffs))), key=lambda x: (x[1] + 1) / len(x[0].cutoffs))


def calibrate(measured: DataFrame, labels: DataFrame, key: str = "doc_id", good: Column | None = None, rules: Sequence[Rule] = RULES, risk: float = 0.05, delta: float = 0.05) -> DataFrame:
    """One row per (stratum, rule, cutoff): its place, n good documents, how many of them the policy
    up to that place rejects, p_value, level (what it is tested at) and admitted."""
    good = F.col("quality") == 1 if good is None else good
    holdout = labels.select(F.col(key).alias("_id"), F.coalesce(good, F.lit(False)).alias("_good"), good.isNull().alias("_unknown")).groupBy("_id").agg(F.min("_good").alias("_good"), F.max("_unknown").alias("_unknown")).where("_good and not _unknown").select("_id")
    # metrics that the base rule rejects anyway are no evidence for a rule
    held = measured.where("not base_failed").join(holdout, F.col(key) == F.col("_id"), "left_semi")
    order = chain(rules)
    fired = F.array_min(F.array(*[F.when(F.expr(r.metric) > F.lit(float(r.cutoffs[i])), F.lit(place)) for place, (r, i) in enumerate(order)]))
    counts = [F.count_if(F.col("_fired") <= place).alias(f"p_{place}") for place in range(len(order))]
    per = held.select("stratum", fired.alias("_fired")).groupBy("stratum").agg(F.count(F.lit(1)).alias("n"), *counts)
    cells = [F.struct(F.lit(r.name).alias("rule"), F.lit(i).alias("step"), F.lit(float(r.cutoffs[i])).alias("cutoff"), F.lit(place).alias("place"), F.col(f"p_{place}").alias("rejected")) for place, (r, i) in enumerate(order)]
    long = per.select("stratum", "n", F.explode(F.array(*cells)).alias("c")).select("stratum", "n", "c.*")
    strata = per.agg(F.count(F.lit(1)).alias("strata"))  # one row
    level = F.lit(delta) / F.col("strata")
    tested = long.crossJoin(F.broadcast(strata)).withColumn("p_value", binomial_tail(F.col("rejected"), F.col("n"), risk))
    return tested.withColumn("level", level).withColumn("admitted", F.col("p_value") <= F.col("level")).drop("strata")


def thresholds(calibration: DataFrame, rules: Sequence[Rule] = RULES) -> DataFrame:
    """One row per stratum: each rule's strictest cutoff before the first place that isn't
    admitted; null where there is none."""
    first_bad = calibration.groupBy("stratum").agg(F.coalesce(F.min(F.when(~F.col("admitted"), F.col("place"))), F.lit(1 << 30)).alias("bad"))
    placed = calibration.alias("c").join(first_bad.alias("b"), F.col("c.stratum").eqNullSafe(F.col("b.stratum"))).select("c.*", "bad")
    used = placed.groupBy("stratum", "rule").agg(F.max(F.when(F.col("place") < F.col("bad"), F.struct("step", "cutoff"))).alias("c"))
    used = used.withColumn("cut", F.col("c.cutoff"))
    return used.groupBy("stratum").agg(*[F.max(F.when(F.col("rule") == r.name, F.col("cut"))).alias(f"cut_{r.name}") for r in rules])


#: Strata up to which their thresholds are broadcast.
STRATA_LIMIT = 10_000


def judge(docs: DataFrame, labels: DataFrame, key: str = "doc_id", text: str = "text", stratum: str = "lang", good: Column | None = None, rules: Sequence[Rule] = RULES, risk: float = 0.05, delta: float = 0.05) -> DataFrame:
    """Every row with its base columns, ``failed_rules`` and ``kept``. Texts are measured once;
    what is written in between is a few numbers a document."""
    measured = stage(measure(docs, key, text, stratum), "quality-measures")
    cuts = broadcast_if_small(stage(thresholds(calibrate(measured, labels, key, good, rules, risk, delta), rules), "quality-cuts"), STRATA_LIMIT)
    joined = measured.alias("m").join(cuts.alias("c"), F.col("m.stratum").eqNullSafe(F.col("c.stratum")), "left").drop(F.col("c.stratum"))
    fired = F.filter(F.array(*[F.when(F.expr(r.metric) > F.col(f"cut_{r.name}"), F.lit(r.name)) for r in rules]), lambda x: x.isNotNull())
    out = joined.withColumn("failed_rules", fired)
    return out.withColumn("kept", ~F.col("base_failed") & (F.size("failed_rules") == 0)).drop(*[f"cut_{r.name}" for r in rules])
