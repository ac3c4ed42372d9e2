"""Table functions and their SQL names."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf


@udtf(returnType="start long, end long")
class LabelSpans:
    """label_spans(labels): half-open word spans, counted from 1, of the four-label scheme. Null
    or empty labels give no row."""

    def eval(self, labels):
        start = 1
        for i, label in enumerate(labels or [], 1):
            if i > 1 and label in (0, 3):
                yield start, i
                start = i
        if labels:
            yield start, len(labels) + 1


def register(spark: SparkSession) -> None:
    spark.udtf.register("label_spans", LabelSpans)
