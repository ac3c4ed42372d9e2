"""Sinks and sources of trained models and predictions."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def save_model(model: DataFrame, path: str, version: int) -> None:
    """Rows of operators.training.MODEL_SCHEMA in a folder per version and corpus. Writing a
    version again replaces it; other versions stay."""
    model.write.mode("overwrite").partitionBy("corpus").parquet(f"{path}/version={version}")


def load_model(spark: SparkSession, path: str, version: int) -> DataFrame:
    return spark.read.parquet(f"{path}/version={version}").select("corpus", "key", "left", "right", "gain")


def save_predictions(pred: DataFrame, path: str) -> None:
    pred.write.mode("overwrite").partitionBy("lang").parquet(path)


def append_log(runs: DataFrame, path: str) -> None:
    """Run tables of operators.training.runs, with the time of writing."""
    runs.withColumn("written", F.current_timestamp()).write.mode("append").parquet(path)
