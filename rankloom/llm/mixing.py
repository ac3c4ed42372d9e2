"""Mixing sources to target weights by pivotal dependent rounding.

Each source gets a share of all words by its weight, at most MAX_REPEATS times its own size;
a document of a source then has the copy probability target / source size. Its whole part is
taken outright. Of the fractional parts, two documents at a time duel: words move at random
from one to the other until one of them is integral, which keeps every expectation and the
source's words. The longest duel first, so that what is left at the end is short. Duels run
within blocks; what is left over of each block (one document at most) meets the leftovers of
other blocks in a reduction tree of fan-in FAN_IN, and the last one is rounded alone: a source's
words miss its target by less than one document.

Cases: a null text has size 0; null is a source of its own and comes last; a source or table
without words has target 0 and takes nothing; repeated rows are documents of their own;
reruns give the same result, since every draw is a hash of the two rows and the seed. Ties in
size are ordered by identifier. ``mix`` ignores columns other than the three named, but for narrow
ones to carry along; ``mixed_rows`` keeps all, whatever their names.
"""

from __future__ import annotations

from collections.abc import Sequence

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import all_of, broadcast_if_small, fresh, near_semi, quoted, stage, word_count
from .wordkernel import mix64

WEIGHTS = (5.0, 2.0, 1.0)
MAX_REPEATS = 3
BLOCK_ROWS = 20_000
FAN_IN = 256
#: Sources up to which their table is broadcast.
SOURCE_LIMIT = 50_000
_EPS = 1e-9


def source_targets(sizes: DataFrame, weights: Sequence[float] = WEIGHTS, repeats: int = MAX_REPEATS) -> DataFrame:
    """source, source_size, target from (source, size) rows. The capped shares are
    min(repeats * size, level * weight) with the one level that makes them add up to all
    words; sorted by cap over weight, each prefix of capped sources implies a level, and the
    first that leaves the next source below its cap is the one."""
    per = sizes.groupBy("source").agg(F.sum("size").alias("source_size"))
    rank = F.row_number().over(Window.orderBy(F.col("source").asc_nulls_last())) - 1
    table = F.array(*[F.lit(float(w)) for w in weights])
    per = per.withColumn("weight", F.element_at(table, (F.pmod(rank, F.lit(len(weights))) + 1).cast("int")))
    per = per.withColumn("cap", (F.col("source_size") * repeats).cast("double"))
    order = Window.orderBy((F.col("cap") / F.col("weight")).asc(), F.col("source").asc_nulls_first())
    prior = order.rowsBetween(Window.unboundedPreceding, -1)
    whole = Window.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    level = (F.sum("source_size").over(whole) - F.coalesce(F.sum("cap").over(prior), F.lit(0.0))) / (
        F.sum("weight").over(whole) - F.coalesce(F.sum("weight").over(prior), F.lit(0.0))
    )
    per = per.withColumn("_level", level)
    fits = F.when(F.col("_level") * F.col("weight") <= F.col("cap"), F.col("_level"))
    per = per.withColumn("_found", F.first(fits, ignorenulls=True).over(order.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)))
    target = F.least(F.col("cap"), F.coalesce(F.col("_found"), F.lit(0.0)) * F.col("weight"))
    return per.select("source", "source_size", "weight", target.alias("target"))


def _uniform(a: np.uint64, b: np.uint64, seed: int) -> float:
    pair = mix64(np.array([a ^ (b * np.uint64(0x9E3779B97F4A7C15)) ^ np.uint64(seed)], dtype=np.uint64))
    return float(pair[0] >> np.uint64(11)) / float(1 << 53)


def duel(p: np.ndarray, size: np.ndarray, keys: np.ndarray, seed: int) -> np.ndarray:
    """Pivotal rounding down a list: all but one entry at most become 0 or 1, while the sum of
    p * size and every expectation stay. In a duel words move from one document to the other, one
    way or back, until one of the two is integral; the odds of the two ways make up for their
    lengths. Documents without words are rounded alone."""
    p, held = p.copy(), -1
    keys = keys.view(np.uint64)
    loose = lambda x: _EPS < x < 1 - _EPS
    with np.errstate(over="ignore"):
        for i in np.flatnonzero((p > _EPS) & (p < 1 - _EPS)):
            if size[i] == 0:
                p[i] = float(_uniform(keys[i], np.uint64(0xB5), seed) < p[i])
                continue
            if held >= 0:
                a, b = size[held], size[i]
                up = min((1 - p[held]) * a, p[i] * b)  # words that the held one can win
                down = min(p[held] * a, (1 - p[i]) * b)
                moved = up if _uniform(keys[held], keys[i], seed) * (up + down) < down else -down
                p[held], p[i] = p[held] + moved / a, p[i] - moved / b
                if not loose(p[held]):
                    p[held], held = round(p[held]), -1
                if not loose(p[i]):
                    p[i] = round(p[i])
                    continue
            if held < 0:
                held = i
    return p


def _settler(seed: int, last: bool):
    def settle(pdf: pd.DataFrame) -> pd.DataFrame:
        return _round_block(pdf, seed, last)

    return settle


def _round_block(pdf: pd.DataFrame, seed: int, last: bool) -> pd.DataFrame:
    pdf = pdf.sort_values(["size", "_key"], ascending=[False, True], kind="stable").reset_index(drop=True)
    p = duel(pdf["_p"].to_numpy(dtype=float), pdf["size"].to_numpy(dtype=float), pdf["_key"].to_numpy(dtype=np.int64), seed)
    if last:
        for i in np.flatnonzero((p > _EPS) & (p < 1 - _EPS)):
            key = pdf["_key"].to_numpy(dtype=np.int64).view(np.uint64)[i]
            with np.errstate(over="ignore"):
                p[i] = float(_uniform(key, np.uint64(0xB5), seed) < p[i])
    return pdf.assign(_p=p)


def mix(docs: DataFrame, weights: Sequence[float] = WEIGHTS, repeats: int = MAX_REPEATS, seed: int = 17, key: str = "doc_id", text: str = "text", source: str = "source", carry: Sequence[str] = ()) -> DataFrame:
    """key, source, size, source_size, target, copies for every row."""
    rows = docs.select(F.col(key).alias("_id"), F.col(source).alias("source"), word_count(F.col(text)).alias("size"), F.xxhash64(F.col(key), F.col(text), F.lit(seed)).alias("_key"), *[F.col(c).alias(f"_carry_{c}") for c in carry])
    lean = docs.select(F.col(source).alias("source"), word_count(F.col(text)).alias("size"))
    targets = broadcast_if_small(stage(source_targets(lean, weights, repeats), "mix-targets"), SOURCE_LIMIT)
    joined = rows.alias("r").join(targets.alias("t"), F.col("r.source").eqNullSafe(F.col("t.source"))).select("r.*", "t.source_size", "t.target")
    share = F.when(F.col("source_size") > 0, F.col("target") / F.col("source_size")).otherwise(F.lit(0.0))
    n_rows = docs.count()
    blocks = max(1, -(-n_rows // BLOCK_ROWS))
    left = joined.withColumn("_share", F.least(share, F.lit(float(repeats)))).withColumn("_whole", F.floor(F.col("_share") + F.lit(_EPS)))
    left = left.withColumn("_p", F.greatest(F.col("_share") - F.col("_whole"), F.lit(0.0))).drop("_share").withColumn("_block", F.pmod(F.xxhash64(F.lit(seed), "_key"), F.lit(blocks)).cast("long"))
    done: DataFrame | None = None
    while True:
        last = blocks == 1
        rounded = stage(left.groupBy("source", "_block").applyInPandas(_settler(seed, last), left.schema), "mix-level")
        if last:
            done = rounded if done is None else done.unionByName(rounded)
            break
        open_ = (F.col("_p") > _EPS) & (F.col("_p") < 1 - _EPS)
        closed = rounded.where(~open_)
        done = closed if done is None else done.unionByName(closed)
        blocks = -(-blocks // FAN_IN)
        left = rounded.where(open_).withColumn("_block", F.pmod(F.col("_block"), F.lit(blocks)))
    copies = (F.col("_whole") + F.round("_p")).cast("long")
    return done.select(F.col("_id").alias(key), "source", "size", "source_size", "target", copies.alias("copies"), *[F.col(f"_carry_{c}").alias(c) for c in carry if c not in (key, source)])


def mixed_rows(docs: DataFrame, weights: Sequence[float] = WEIGHTS, repeats: int = MAX_REPEATS, seed: int = 17, key: str = "doc_id", text: str = "text", source: str = "source") -> DataFrame:
    """The rows of ``docs``, each as often as the mix takes it. Copies are decided on identifiers,
    sources and sizes alone; whole rows move once, to meet their decision. Rows are told apart by
    128 bits of hash over all columns; rows alike in all of them share their copies."""
    a, b, n, taken, copy = fresh(docs, "row_a", "row_b", "alike", "taken", "copy")
    every = [x for c in docs.columns for x in (F.col(quoted(c)).isNull(), F.col(quoted(c)))]
    tagged = docs.select(*all_of(docs), *[F.xxhash64(F.lit(s), *every).alias(c) for s, c in ((1, a), (2, b))])
    decided = mix(tagged, weights, repeats, seed, key, text, source, carry=(a, b))
    decided = stage(decided.groupBy(a, b).agg(F.sum("copies").cast("int").alias(taken), F.count(F.lit(1)).alias(n)).where(F.col(taken) > 0), "mix-decided")
    single = tagged.join(decided.where(F.col(n) == 1), [a, b])
    several = decided.where(F.col(n) > 1)
    alike = near_semi(tagged, several, a).join(several, [a, b]).dropDuplicates([a, b])
    return single.unionByName(alike).withColumn(copy, F.explode(F.sequence(F.lit(1), F.col(taken)))).select(*all_of(docs))
