"""The parallel dual learner in rounds: shards learn apart from one merged state, their changes of
the accumulator are added by key, and a spectral step on the sum gives the next state.

The accumulator is block-diagonal, so power steps act on each key's block alone; only the lengths
of the two vectors are sums over all keys, one aggregate a round. A shard gets the state of its own
keys. States and changes are written to the folder given, which must be shared on a cluster.
Sequences without a language take no part; an empty table gives empty states.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import kernel as K
from .training import SHARD_SEQUENCES, encode

LABELS = 4
CELLS = LABELS * (LABELS + 1)
PART = "corpus string, shard long, key string, delta array<double>"
STATE = "corpus string, key string, g array<double>, left array<double>, right array<double>, gain double"


def learn_shard(key, pdf: pd.DataFrame, known: pd.DataFrame, o: K.Settings) -> pd.DataFrame:
    """A pass over a shard from the merged state of its keys: what it adds to each block."""
    columns = [c.split()[0] for c in PART.split(", ")]
    if not len(pdf):
        return pd.DataFrame([], columns=columns)
    pdf = pdf.sort_values(["doc_id", "sent_no", "part"])
    vocab: dict[str, int] = {}
    data = encode(pdf["tokens"], pdf["gold"], vocab, True)
    left, right = K.constant_factors(len(vocab), LABELS)
    start = K.Fit(left=left, right=right, g=np.zeros((len(vocab), LABELS, LABELS + 1)))
    if len(known):
        at = np.array([vocab[k] for k in known["key"]])
        left[at], right[at] = np.stack(known["left"]), np.stack(known["right"])
        start.g[at] = np.stack(known["g"]).reshape(-1, LABELS, LABELS + 1)
        start.gain = float(known["gain"].iloc[0])
    delta = K.fit_rank1(data, len(vocab), LABELS, o, start).g - start.g
    rows = delta.reshape(len(vocab), CELLS).tolist()
    return pd.DataFrame({"corpus": key[0], "shard": int(key[1]), "key": list(vocab), "delta": rows})


def spectral_step(blocks: DataFrame, steps: int = 4) -> DataFrame:
    """STATE rows from (corpus, key, g, right): power steps from the right vector, both vectors at
    unit length over a corpus, the largest singular value of its blocks as gain."""

    def turn(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            g = np.stack(pdf["g"]).reshape(-1, LABELS, LABELS + 1)
            right = np.stack(pdf["right"])
            for _ in range(steps):
                left = np.einsum("kij,kj->ki", g, right)
                right = np.einsum("kij,ki->kj", g, left)
            lengths = {"l2": (left**2).sum(axis=1), "r2": (right**2).sum(axis=1), "sigma": K.block_sigmas(g)}
            yield pdf[["corpus", "key", "g"]].assign(left=list(left), right=list(right), **lengths)

    turned = blocks.mapInPandas(turn, "corpus string, key string, g array<double>, left array<double>, right array<double>, l2 double, r2 double, sigma double")
    norm = lambda c: F.greatest(F.sqrt(F.sum(c)), F.lit(1e-150)).alias(c)
    sums = turned.groupBy("corpus").agg(norm("l2"), norm("r2"), F.max("sigma").alias("gain"))
    by = lambda v, n: F.transform(v, lambda x: x / F.col(f"n.{n}")).alias(v)
    met = turned.drop("l2", "r2", "sigma").join(sums.alias("n"), "corpus")
    return met.select("corpus", "key", "g", by("left", "l2"), by("right", "r2"), "gain")


def merge_rounds(seqs: DataFrame, folder: str, rounds: int = 3, shards: int | None = None, steps: int = 4) -> list[DataFrame]:
    """The merged state (STATE) after each round. Shards hold whole documents, as many of them as
    the number of sequences calls for unless given; every round is a pass over all sequences."""
    spark = seqs.sparkSession
    train = seqs.where("split = 'train' AND lang IS NOT NULL")
    shards = shards or max(1, -(-train.count() // SHARD_SEQUENCES))
    rows = train.select(F.col("lang").alias("corpus"), F.pmod(F.xxhash64("doc_id"), F.lit(shards)).alias("shard"), "doc_id", "sent_no", "part", "tokens", "gold")
    o = K.Settings(epochs=1, steps=steps)
    none = pd.DataFrame({"key": []})
    state, owners, out = None, None, []

    def first(key, pdf: pd.DataFrame) -> pd.DataFrame:
        return learn_shard(key, pdf, none, o)

    def again(key, pdf: pd.DataFrame, known: pd.DataFrame) -> pd.DataFrame:
        return learn_shard(key, pdf, known, o)

    for i in range(rounds):
        dealt = rows.groupBy("corpus", "shard")
        if state is None:
            parts = dealt.applyInPandas(first, PART)
        else:
            mine = owners.join(state, ["corpus", "key"])
            parts = dealt.cogroup(mine.groupBy("corpus", "shard")).applyInPandas(again, PART)
        parts.write.parquet(f"{folder}/parts-{i}")
        parts = spark.read.schema(PART).parquet(f"{folder}/parts-{i}")
        owners = parts.select("corpus", "shard", "key")
        flat = F.array(*[F.lit(1.0)] * (LABELS + 1))
        changes = parts.select("corpus", "key", F.col("delta").alias("g"), F.lit(None).cast("array<double>").alias("right"))
        if state is not None:
            changes = changes.unionByName(state.select("corpus", "key", "g", "right"))
        sums = [F.sum(F.get("g", F.lit(j))).alias(f"g{j}") for j in range(CELLS)]
        added = changes.groupBy("corpus", "key").agg(*sums, F.max("right").alias("right"))
        blocks = added.select("corpus", "key", F.array(*[f"g{j}" for j in range(CELLS)]).alias("g"), F.coalesce("right", flat).alias("right"))
        spectral_step(blocks, steps).write.parquet(f"{folder}/state-{i}")
        state = spark.read.schema(STATE).parquet(f"{folder}/state-{i}")
        out.append(state)
    return out
