"""Tagged-line corpora: one ``token<TAB>label`` a line, an empty line after each sequence.

Reading and writing go through Spark's text source with a blank line as the record separator, so
files are split, read and written in the JVM. TaggedLines is the same format as a named data
source (``spark.dataSource.register(TaggedLines)``), one partition per file.

Cases: lines without a tab have a null label; empty records are skipped; a sequence without tokens
is written as nothing.
"""

from __future__ import annotations

import glob
import os
from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

BREAK = "\n\n"


def read_tagged(spark: SparkSession, path: str) -> DataFrame:
    """file, tokens, labels: one row a sequence."""
    record = spark.read.option("lineSep", BREAK).text(path).select("value", F.col("_metadata.file_path").alias("file"))
    lines = F.filter(F.split("value", "\n", -1), lambda x: x != "")
    part = lambda i: F.transform("lines", lambda x: F.get(F.split(x, "\t", 2), F.lit(i)))
    return record.select("file", lines.alias("lines")).where(F.size("lines") > 0).select("file", part(0).alias("tokens"), part(1).alias("labels"))


def write_tagged(seqs: DataFrame, path: str, tokens: str = "tokens", labels: str = "labels", mode: str = "error") -> None:
    """Writes sequences; labels are written as text. Tokens can't hold a tab or a line end."""
    pair = F.zip_with(F.col(tokens), F.col(labels), lambda t, y: F.concat(t, F.lit("\t"), y.cast("string")))
    seqs.where(F.size(tokens) > 0).select(F.array_join(pair, "\n").alias("value")).write.mode(mode).option("lineSep", BREAK).text(path)


class _File(InputPartition):
    def __init__(self, path: str):
        self.path = path


class _Reader(DataSourceReader):
    def __init__(self, path: str):
        self.path = path

    def partitions(self):
        found = sorted(glob.glob(os.path.join(self.path, "*"))) if os.path.isdir(self.path) else sorted(glob.glob(self.path))
        return [_File(p) for p in found if os.path.isfile(p) and not os.path.basename(p).startswith((".", "_"))]

    def read(self, partition: _File) -> Iterator[tuple]:
        tokens: list[str] = []
        labels: list[str | None] = []
        with open(partition.path, encoding="utf-8", newline="\n") as lines:
            for line in lines:
                line = line.rstrip("\n")
                if line:
                    token, _, label = line.partition("\t")
                    tokens.append(token)
                    labels.append(label if _ else None)
                elif tokens:
                    yield partition.path, tokens, labels
                    tokens, labels = [], []
        if tokens:
            yield partition.path, tokens, labels


class TaggedLines(DataSource):
    """format("tagged_lines"), option path: a folder, a file or a pattern on a file system that
    every worker sees."""

    @classmethod
    def name(cls) -> str:
        return "tagged_lines"

    def schema(self) -> str:
        return "file string, tokens array<string>, labels array<string>"

    def reader(self, schema) -> DataSourceReader:
        return _Reader(self.options["path"])
