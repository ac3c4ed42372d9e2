"""Helpers shared by the training-data operators."""

from __future__ import annotations

import ctypes
import tempfile
import uuid
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, DataFrameWriter, SparkSession
from pyspark.sql import functions as F

#: The separators 0x20 and 0x09-0x0D, as a Java regular expression class body.
BLANK = r"\x20\x09-\x0D"
_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
_CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
#: Cells of the coarse membership filter; at most so many longs are broadcast (about 32 MB).
FILTER_CELLS = 1 << 20


def shared_dir(spark: SparkSession) -> str:
    """The folder all executors share: spark.checkpoint.dir, or in local mode a folder of our own
    where the session names none. On a cluster there is no such folder to make up."""
    known = spark.conf.get("spark.checkpoint.dir", None)
    if known:
        return known
    if not spark.sparkContext.master.startswith("local"):
        raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
    own = spark.conf.get("spark.rankloom.dir", None)
    if not own:
        own = "file://" + tempfile.mkdtemp(prefix="rankloom-")
        spark.conf.set("spark.rankloom.dir", own)
    return own


def new_path(spark: SparkSession, label: str) -> str:
    """A fresh folder in the shared one, removed when the application ends."""
    path = f"{shared_dir(spark).rstrip('/')}/rankloom/{label}-{uuid.uuid4().hex}"
    hadoop = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    hadoop.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).deleteOnExit(hadoop)
    return path


def small_batches(spark: SparkSession) -> None:
    """Keep what is handed to a Python worker at once to about two megabytes, whatever the rows'
    length (settings of the session, not of the cluster; plans read them when they run)."""
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "512")
    spark.conf.set("spark.sql.execution.arrow.maxBytesPerBatch", str(2 << 20))


def tidied(work: Callable[[Iterator], Iterator]) -> Callable[[Iterator], Iterator]:
    """A batch function that hands freed memory back to the system when its task ends: workers
    live on, and what one stage needed for a moment should not count against the next."""

    def run(batches: Iterator) -> Iterator:
        try:
            yield from work(batches)
        finally:
            hand_back()

    return run


def tidied_group(work: Callable[[pa.Table], pa.Table]) -> Callable[[pa.Table], pa.Table]:
    """The same for a function of a group, after each."""

    def run(table: pa.Table) -> pa.Table:
        try:
            return work(table)
        finally:
            hand_back()

    return run


def hand_back() -> None:
    """Give freed memory of this process back to the system."""
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)  # glibc only
    if trim:
        trim(0)


def fresh(df: DataFrame, *names: str) -> list[str]:
    """The names, or longer ones where the table has such columns (in any case)."""
    taken = {c.lower() for c in df.columns}
    out = []
    for name in names:
        while name.lower() in taken:
            name += "_"
        taken.add(name.lower())
        out.append(name)
    return out


def all_of(df: DataFrame) -> list[Column]:
    """Every column by its quoted name."""
    return [F.col(quoted(c)) for c in df.columns]


def quoted(name: str) -> str:
    return "`" + name.replace("`", "``") + "`"


def stage(df: DataFrame, label: str, *partition_by: str) -> DataFrame:
    """Write a table once and read it again: cuts lineage, survives lost executors, and
    makes work that several plans share happen once."""
    path = new_path(df.sparkSession, label)
    write(df.write.partitionBy(*partition_by), path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def write(writer: DataFrameWriter, path: str) -> None:
    """Write Parquet; the shuffle files that only this write needed go at its end."""
    conf = writer._spark.conf
    before = conf.get(_CLEANUP, None)
    conf.set(_CLEANUP, "true")
    try:
        writer.parquet(path)
    finally:
        conf.unset(_CLEANUP) if before is None else conf.set(_CLEANUP, before)


def ascii_lower(c: Column) -> Column:
    """Lower-case A-Z only. Texts of one byte a character take the built-in lower()."""
    return F.when(F.octet_length(c) == F.char_length(c), F.lower(c)).otherwise(F.translate(c, _UPPER, _LOWER))


def word_count(c: Column) -> Column:
    """Number of words (runs without separators); null has none."""
    return F.coalesce(F.regexp_count(c, F.lit(f"[^{BLANK}]+")), F.lit(0)).cast("long")


def broadcast_if_small(df: DataFrame, limit: int) -> DataFrame:
    """The table with a broadcast hint if it has at most ``limit`` rows; else as it is, for
    a shuffled join."""
    return F.broadcast(df) if df.limit(limit + 1).count() <= limit else df


def _cell(key: str) -> Column:
    return F.pmod(F.xxhash64(key), F.lit(FILTER_CELLS))


def near_semi(df: DataFrame, keys: DataFrame, key: str, anti: bool = False) -> DataFrame:
    """Rows of ``df`` whose key shares a hash cell with a key of ``keys``: a superset of the
    semi-join (``anti``: its exact complement) that moves no row of ``df``. What is broadcast
    holds FILTER_CELLS longs at most, however many keys there are; with many more keys than cells
    nothing is left out, so an exact join must follow where exactness matters."""
    (cell,) = fresh(df, "_cell")
    cells = F.broadcast(keys.select(_cell(key).alias(cell)).distinct())
    return df.withColumn(cell, _cell(key)).join(cells, cell, "left_anti" if anti else "left_semi").drop(cell)


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")
