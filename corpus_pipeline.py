"""Corpus pipeline: documents in, packed training sequences out.

STAGES are (name, function); a function takes (spark, docs, sf_dir) and returns a DataFrame,
which ``run`` writes as Parquet and reads back as the next one's input.

1. language: documents whose language can't be told go (no letter, or a score under
   MIN_SCORE); the others keep their columns.
2. lines: lines found in ten documents or more are cut out; a document of which nothing is left
   goes.
3. near_duplicates: of each group of near-equal documents the one with the least identifier stays.
4. mixture: documents are repeated or left out so that the sources near their target weights.
5. packing: what is left is packed into windows of 2048 tokens.

Cases: ``docs`` has doc_id, text, lang and source, and may have any other columns, which the first
four stages hand on unchanged whatever their names (n_chars, if there, follows a text that is
cut). A null or empty text has no letter and goes at the first stage. Rows that repeat an
identifier are documents of their own; where their component keeps that identifier all of them
stay, and a null identifier is never a near duplicate. An empty table gives an empty result. Ties
go to the least identifier. Rows alike in every column share the copies that the mix gives them.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from rankloom.llm import jaccardjoin, langid, linededup, mixing, packing
from rankloom.llm.common import all_of, documents, fresh, near_semi, stage
from rankloom.llm.queries import tokenizer_path

MIN_SCORE = 0.5


def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    told, score = fresh(docs, "lang_pred", "score")
    net = langid.fit(docs)
    out = langid.predict(docs, net, carry=tuple(c for c in docs.columns if c != "doc_id"), names=(told, score))
    return out.where((F.col(told) != langid.UNKNOWN) & (F.col(score) >= MIN_SCORE)).select(*all_of(docs))


def lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    kept, total, dropped = fresh(docs, "_kept", "_n_lines", "_n_dropped")
    out = linededup.clean(docs, names=(kept, total, dropped)).withColumn("text", F.coalesce(kept, "text"))
    if "n_chars" in docs.columns:
        length = F.char_length("text").cast(docs.schema["n_chars"].dataType)
        out = out.withColumn("n_chars", F.when(F.col(dropped) > 0, length).otherwise(F.col("n_chars")))
    return out.where(F.col("text").rlike(r"[^\x20\x09-\x0D]")).select(*all_of(docs))


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    groups = stage(jaccardjoin.near_duplicates(docs), "groups")
    gone = groups.where("doc_id > component_id").select("doc_id").distinct()
    # documents that share no cell with a dropped one stay where they are
    stay = near_semi(docs, gone, "doc_id", anti=True)
    maybe = near_semi(docs, gone, "doc_id").join(gone, "doc_id", "left_anti")
    return stay.select(*all_of(docs)).unionByName(maybe.select(*all_of(docs)))


def mixture(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return mixing.mixed_rows(docs)


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return packing.pack_documents(docs, tokenizer_path())


STAGES = [("language", language), ("lines", lines), ("near_duplicates", near_duplicates), ("mixture", mixture), ("packing", pack)]

#: SQL can't express the trained classifier, the random rounding and the packing.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    for name, step in STAGES[:-1]:
        docs = stage(step(spark, docs, sf_dir), f"pipeline-{name}")
    return STAGES[-1][1](spark, docs, sf_dir)
