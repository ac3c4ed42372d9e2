"""Jump consistent hashing of stable keys to shards.

A key's shard depends on the key and the shard count alone: no ring table is kept, and going
from n to n + 1 shards moves about 1/(n+1) of the keys, all of them into the new shard.

Cases: a null key is one key like any other; repeated rows share a shard and get slots of
their own; an empty table gives an empty result; a null text has 0 bytes and CRC 0. Columns
other than the key and the text are ignored.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

#: Bytes of framing that a stored row takes besides its text.
ROW_BYTES = 16
#: Slices in which a shard's rows are numbered, so that no task needs a whole shard.
SLICES = 64
#: Multiplier of the published generator (fixed value of the jump hash).
_STEP = np.uint64(2862933555777941757)


def jump(keys: np.ndarray, shards: int) -> np.ndarray:
    """Shard of each 64-bit key, for all keys at once."""
    if shards < 1:
        raise ValueError("at least one shard is needed")
    state = keys.astype(np.uint64, copy=True)
    landed = np.zeros(len(state), dtype=np.int64)
    live = np.arange(len(state))
    target = np.zeros(len(state), dtype=np.int64)
    while len(live):
        landed[live] = target[live]
        state[live] = state[live] * _STEP + np.uint64(1)
        draw = ((state[live] >> np.uint64(33)) + np.uint64(1)).astype(np.float64)
        target[live] = np.floor((landed[live] + 1) * (float(1 << 31) / draw)).astype(np.int64)
        live = live[target[live] < shards]
    return landed


def shard_of(key: str, shards: int):
    """Column expression: the jump-hash shard of a column."""

    @F.pandas_udf("int")
    def udf(mixed: pd.Series) -> pd.Series:
        return pd.Series(jump(mixed.to_numpy().view(np.uint64), shards).astype(np.int32))

    return udf(F.xxhash64(key))


def assign(docs: DataFrame, shards: int, key: str = "doc_id", text: str = "text") -> DataFrame:
    """key, size, text_crc32, shard, slot (gapless from 0 in each shard), grown_shard (the
    shard if there were one more).

    Slots come from counts of (shard, slice), at most shards x SLICES rows, added up and
    broadcast; rows are then numbered within their slice, so a task never holds a shard.
    """
    part = F.pmod(F.xxhash64(F.lit(7), F.col(key)), F.lit(SLICES)).cast("int")
    counts = docs.select(shard_of(key, shards).alias("shard"), part.alias("_slice")).groupBy("shard", "_slice").count()
    before = Window.partitionBy("shard").orderBy("_slice").rowsBetween(Window.unboundedPreceding, -1)
    bases = counts.select("shard", "_slice", F.coalesce(F.sum("count").over(before), F.lit(0)).alias("_base"))
    body = F.coalesce(F.col(text), F.lit(""))
    rows = docs.select(
        F.col(key).alias(key),
        (F.octet_length(body) + F.lit(ROW_BYTES)).cast("long").alias("size"),
        F.crc32(body).alias("text_crc32"),
        shard_of(key, shards).alias("shard"),
        shard_of(key, shards + 1).alias("grown_shard"),
        part.alias("_slice"),
    )
    order = Window.partitionBy("shard", "_slice").orderBy(key, "size", "text_crc32")
    return (
        rows.join(F.broadcast(bases), ["shard", "_slice"])
        .withColumn("slot", (F.col("_base") + F.row_number().over(order) - 1).cast("long"))
        .select(key, "size", "text_crc32", "shard", "slot", "grown_shard")
    )


def write_shards(docs: DataFrame, path: str, shards: int, key: str = "doc_id", tasks_per_shard: int = 4) -> None:
    """Write every row, with its columns, into path/shard=N. Each shard is written by
    several tasks."""
    salt = F.pmod(F.xxhash64(F.lit(11), F.col(key)), F.lit(tasks_per_shard))
    docs.withColumn("shard", shard_of(key, shards)).repartition(shards * tasks_per_shard, "shard", salt).write.partitionBy("shard").parquet(path)
