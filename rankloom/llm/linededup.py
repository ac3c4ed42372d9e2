"""Line deduplication over levelled sorted runs of line hashes.

The store is a set of runs: tables of (line hash, number of documents) sorted by hash. A batch
of documents is reduced to its own run, after a merge anti-join with the hashes that the runs
have already settled (found in enough documents), so a line that everybody repeats costs
nothing once settled. A level that has FAN_IN runs is compacted into one run of the next level.

Cases: a null or empty text is one empty line; lines whose key is shorter than ``min_chars``
are never dropped; a line repeated within a document counts once, and all its copies go;
rows alike in
identifier and text are one document, other rows documents of their own; an empty table gives an
empty result. Other columns pass through ``clean`` unchanged, whatever their names, but those that
are called as its three results, which these replace.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import BLANK, all_of, ascii_lower, fresh, near_semi, new_path, stage, write

FAN_IN = 4
MIN_DOCS = 10
MIN_CHARS = 1
BATCHES = 4
SALTS = 8
_HASH = ("h1", "h2")


def lines(text: str = "text") -> Column:
    return F.split(F.coalesce(F.col(text), F.lit("")), "\n", -1)


def line_key(line: Column) -> Column:
    """The line without separators at its ends, A-Z lower-cased."""
    return ascii_lower(F.btrim(line, F.lit(" \t\n\x0b\f\r")))


def key_hash(key: Column) -> list[Column]:
    """128 bits of hash; two seeds, as neither half is a function of the other."""
    return [F.xxhash64(key).alias("h1"), F.xxhash64(F.lit(1), key).alias("h2")]


class LineRuns:
    """Levelled runs under a folder. ``levels[k]`` lists the runs of level k, newest last; a run
    of level k stands for FAN_IN ** k batches."""

    def __init__(self, spark: SparkSession, root: str | None = None, min_docs: int = MIN_DOCS, fan_in: int = FAN_IN):
        self.spark, self.min_docs, self.fan_in = spark, min_docs, fan_in
        self.root = root or new_path(spark, "line-runs")
        self.levels: list[list[str]] = [[]]
        self.written = 0

    schema = "h1 long, h2 long, n_docs long"

    def _write(self, df: DataFrame) -> str:
        path = f"{self.root}/run={self.written:05d}"
        self.written += 1
        # the counts come hashed by key from their aggregation; sorting makes the run
        write(df.sortWithinPartitions(*_HASH).write, path)
        return path

    def _read(self, paths: list[str]) -> DataFrame:
        if not paths:
            return self.spark.createDataFrame([], self.schema)
        return self.spark.read.schema(self.schema).parquet(*paths)

    def counts(self) -> DataFrame:
        """All hashes with their documents. Runs of a settled hash hold what was counted until
        it settled, which is enough."""
        return self._read([p for level in self.levels for p in level]).groupBy(*_HASH).agg(F.sum("n_docs").alias("n_docs"))

    def settled(self) -> DataFrame:
        return self.counts().where(F.col("n_docs") >= self.min_docs).select(*_HASH)

    def unseen(self, keys: DataFrame) -> DataFrame:
        """The rows of ``keys`` whose hash no run has: a merge anti-join."""
        return keys.join(self.counts().select(*_HASH).hint("merge"), list(_HASH), "left_anti")

    def append(self, keys: DataFrame) -> None:
        """keys: one row for each (document, distinct line hash) of a batch."""
        if self.written:
            keys = keys.join(self.settled().hint("merge"), list(_HASH), "left_anti")
        self.levels[0].append(self._write(keys.groupBy(*_HASH).agg(F.count(F.lit(1)).alias("n_docs"))))
        level = 0
        while len(self.levels[level]) >= self.fan_in:
            merged = self._read(self.levels[level]).groupBy(*_HASH).agg(F.sum("n_docs").alias("n_docs"))
            run = self._write(merged)
            self.levels[level] = []
            if level + 1 == len(self.levels):
                self.levels.append([])
            level += 1
            self.levels[level].append(run)


def without(found: Column, gone: Column) -> Column:
    """An array without the places in a sorted array: the stretches between these, one after
    another, so that a text of very many lines takes time in proportion."""
    last = lambda i: F.coalesce(F.get(gone, i - 1), F.lit(-1))
    stretch = lambda a, i: F.slice(a, last(i) + 2, F.coalesce(F.get(gone, i), F.size(a)) - last(i) - 1)
    # the array is made once, where a plain reference would be inlined in every stretch
    return F.transform(F.array(found), lambda a: F.flatten(F.transform(F.sequence(F.lit(0), F.size(gone)), lambda i: stretch(a, i))))[0]


def row_identity(key: str, text: str) -> Column:
    return F.struct(F.col(key).alias("k"), F.xxhash64(text).alias("h"))


def line_table(docs: DataFrame, key: str = "doc_id", text: str = "text", min_chars: int = MIN_CHARS) -> DataFrame:
    """_id, pos, h1, h2 of every line whose key is long enough."""
    found = docs.select(row_identity(key, text).alias("_id"), F.posexplode(F.transform(lines(text), line_key)).alias("pos", "_key"))
    return found.where(F.char_length("_key") >= min_chars).select("_id", "pos", *key_hash(F.col("_key")))


def clean(docs: DataFrame, key: str = "doc_id", text: str = "text", min_docs: int = MIN_DOCS, min_chars: int = MIN_CHARS, batches: int = BATCHES, names: tuple[str, str, str] = ("_kept", "_n_lines", "_n_dropped")) -> DataFrame:
    """The documents with their text without the lines found in min_docs documents or more (null if
    nothing goes), their number of lines, and how many of these go; ``names`` names the three."""
    number = F.pmod(F.xxhash64(F.lit(5), "_id"), F.lit(batches)).cast("int")
    keys = stage(line_table(docs, key, text, min_chars).withColumn("_batch", number), "line-keys", "_batch")
    runs = LineRuns(docs.sparkSession, min_docs=min_docs)
    for b in range(batches):
        runs.append(keys.where(F.col("_batch") == b).select("_id", *_HASH).distinct())
    # a line that a large share of all documents holds is joined in SALTS parts
    salt = F.pmod(F.xxhash64(F.lit(11), "_id"), F.lit(SALTS)).cast("int")
    settled = runs.settled().select(*_HASH, F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))).alias("_salt"))
    gone = keys.withColumn("_salt", salt).join(settled, [*_HASH, "_salt"])
    hits = stage(gone.groupBy("_id").agg(F.array_sort(F.collect_set("pos")).alias("_gone")), "line-hits")

    ident, places, rest = fresh(docs, "_id", "_gone", "_rest")
    kept, n_lines, n_dropped = names
    total = F.size(lines(text)).cast("long")
    own = [c for c, name in zip(all_of(docs), docs.columns, strict=True) if name not in names]
    tagged = docs.withColumn(ident, row_identity(key, text))
    hits = hits.select(F.col("_id").alias(ident), F.col("_gone").alias(places))
    # only the documents that share a cell with an affected one are moved
    still = near_semi(tagged, hits, ident, anti=True).select(*own, F.lit(None).cast("string").alias(kept), total.alias(n_lines), F.lit(0).cast("long").alias(n_dropped))
    left = F.when(F.col(places).isNotNull(), without(lines(text), F.col(places)))
    moved = near_semi(tagged, hits, ident).join(hits, ident, "left").withColumn(rest, left)
    fewer = F.when(F.col(rest).isNull(), F.lit(0)).otherwise(F.size(lines(text)) - F.size(rest)).cast("long")
    moved = moved.select(*own, F.when(F.col(rest).isNotNull(), F.array_join(rest, "\n")).alias(kept), total.alias(n_lines), fewer.alias(n_dropped))
    return still.unionByName(moved)
