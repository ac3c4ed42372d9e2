"""Consecutive numbers in a total order, without a window over the whole table."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

_BEFORE = (Window.unboundedPreceding, -1)


def numbered(df: DataFrame, key: str, bucket: Column, major: Column | None = None, name: str = "idx") -> DataFrame:
    """``df`` with a long column ``name``: 0, 1, ... by ``major``, then by ``key``.

    ``bucket`` must not decrease along ``key`` (its first letters, a number divided). Rows are
    sorted within a (major, bucket) only; where a bucket starts comes from the buckets' sizes, and
    one task sees the distinct majors and no row. Neither column may be null; rows that tie in both
    get their numbers in any order. An empty table stays empty."""
    rows = df.withColumn("_major", F.lit(0) if major is None else major).withColumn("_bucket", bucket)
    sizes = rows.groupBy("_major", "_bucket").agg(F.count(F.lit(1)).alias("_n"))
    inner = Window.partitionBy("_major").orderBy("_bucket").rowsBetween(*_BEFORE)
    heads = sizes.select("_major", "_bucket", F.coalesce(F.sum("_n").over(inner), F.lit(0)).alias("_head"))
    outer = Window.orderBy("_major").rowsBetween(*_BEFORE)
    starts = sizes.groupBy("_major").agg(F.sum("_n").alias("_total"))
    starts = starts.select("_major", F.coalesce(F.sum("_total").over(outer), F.lit(0)).alias("_start"))
    place = F.row_number().over(Window.partitionBy("_major", "_bucket").orderBy(key)) - 1
    met = rows.join(heads, ["_major", "_bucket"]).join(starts, "_major")
    return met.select(*df.columns, (F.col("_start") + F.col("_head") + place).cast("long").alias(name))


def tile(idx: Column, total: Column, tiles: int) -> Column:
    """The number (from 1) of the one of ``tiles`` even parts that row ``idx`` of ``total`` is in;
    the first parts are larger by one where the total doesn't divide."""
    small = F.floor(total / tiles)
    large = total % tiles
    split = large * (small + 1)
    later = large + F.floor((idx - split) / F.greatest(small, F.lit(1)))
    return (F.when(idx < split, F.floor(idx / (small + 1))).otherwise(later) + 1).cast("int")
