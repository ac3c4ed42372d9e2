"""Exact deduplication by a stateful stream.

A streaming aggregation keyed by digest keeps, in a disk-backed state store and without
expiry, the digest, the stable identifier of the row that stays, the number of rows seen and
a locator of the content (its file). Later arrivals update it. Full texts are compared on
every hit; digests whose texts differ are regrouped by whole text.

Cases: null text counts as empty; empty texts are equal to each other; of equal texts the
largest identifier stays; rows that repeat an identifier share its decision; null
identifiers lose to any other. An empty table gives an empty result. Extra columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import ascii_lower, near_semi, new_path

_PROVIDER = "spark.sql.streaming.stateStore.providerClass"
#: many small stores: no space is set aside for their logs in advance
_LEAN = "spark.sql.streaming.stateStore.rocksdb.allowFAllocate"
_ROCKS = "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider"


#: Files of a micro-batch; later ones meet the state that earlier ones left.
FILES_AT_ONCE = 1_000


def normalised(text: str = "text"):
    return ascii_lower(F.coalesce(F.col(text), F.lit("")))


def run_stream(arrivals: DataFrame, checkpoint: str, out: str, key: str = "doc_id", text: str = "text", locator=None) -> None:
    """Feed what has arrived in a streaming DataFrame into the digest state (kept under
    ``checkpoint``) and append the changed entries to the table ``out``; call it again with the
    same places for more arrivals."""
    spark = arrivals.sparkSession
    settings = {_PROVIDER: _ROCKS, _LEAN: "false"}
    before = {k: spark.conf.get(k, None) for k in settings}
    where = F.input_file_name() if locator is None else locator
    state = (
        arrivals.select(F.col(key).alias("_id"), F.unhex(F.sha2(normalised(text), 256)).alias("digest"), where.alias("_at"))
        .groupBy("digest")
        .agg(F.max("_id").alias("keep_id"), F.max_by("_at", "_id").alias("locator"), F.count(F.lit(1)).alias("group_size"))
    )

    def put(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{out}/batch={number}")  # a repeated batch replaces itself

    try:
        for k, v in settings.items():
            spark.conf.set(k, v)
        query = state.writeStream.outputMode("update").option("checkpointLocation", checkpoint).trigger(availableNow=True).foreachBatch(put).start()
        query.awaitTermination()
    finally:
        for k, v in before.items():
            spark.conf.unset(k) if v is None else spark.conf.set(k, v)


def state_table(spark: SparkSession, out: str) -> DataFrame:
    """The newest entry of each digest."""
    entries = spark.read.schema("digest binary, keep_id long, locator string, group_size long, batch int").parquet(out)
    newest = F.max_by(F.struct("keep_id", "locator", "group_size"), "batch").alias("e")
    return entries.groupBy("digest").agg(newest).select("digest", "e.*")


def decide(docs: DataFrame, state: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """One row per document: key, keep_id, group_size, kept, text_sha256. ``state`` tells the
    groups; whole texts are compared within every group of two or more."""
    rows = docs.select(F.col(key).alias(key), F.unhex(F.sha2(normalised(text), 256)).alias("digest"), normalised(text).alias("_body"))
    hits = state.where("group_size > 1").select("digest")
    by_text = near_semi(rows, hits, "digest").join(hits, "digest", "left_semi").groupBy("digest", "_body").agg(F.count(F.lit(1)).alias("_n"))
    clashing = by_text.groupBy("digest").agg(F.count(F.lit(1)).alias("_texts")).where("_texts > 1").select("digest")
    result = rows.drop("_body").join(state.select("digest", "keep_id", "group_size"), "digest")
    if not clashing.isEmpty():
        odd = near_semi(rows, clashing, "digest").join(clashing, "digest", "left_semi")
        groups = odd.groupBy("digest", "_body").agg(F.max(key).alias("keep_id"), F.count(F.lit(1)).alias("group_size"))
        fixed = odd.join(groups, ["digest", "_body"]).select(result.columns)
        result = result.join(clashing, "digest", "left_anti").unionByName(fixed)
    return result.select(
        key, "keep_id", F.col("group_size").cast("long").alias("group_size"),
        F.coalesce(F.col(key) == F.col("keep_id"), F.col("keep_id").isNull()).alias("kept"),
        F.lower(F.hex("digest")).alias("text_sha256"),
    )


def dedup_path(spark: SparkSession, path: str, key: str = "doc_id", text: str = "text", files_at_once: int = FILES_AT_ONCE) -> DataFrame:
    """Stream a parquet path through a fresh state, ``files_at_once`` of its files a micro-batch, and
    decide every row."""
    docs = spark.read.parquet(path)
    if docs.limit(1).count() == 0:
        return docs.select(F.col(key).alias(key), F.lit(None).cast("long").alias("keep_id"), F.lit(0).cast("long").alias("group_size"), F.lit(True).alias("kept"), F.lit("").alias("text_sha256"))
    # a pattern, since the stream source takes a plain path for a folder, and a table may be one file
    arrivals = spark.readStream.schema(docs.schema).option("maxFilesPerTrigger", files_at_once).parquet(f"{path[:-1]}[{path[-1]}]")
    out = new_path(spark, "dedup-entries")
    run_stream(arrivals, new_path(spark, "dedup-state"), out, key, text)
    return decide(docs, state_table(spark, out), key, text)
