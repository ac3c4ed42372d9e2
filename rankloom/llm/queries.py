"""The registered queries of this subpackage: thin layers over the operators that derive the
digest columns, with the SQL that states the same rows where SQL can."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import exactdedup, jaccardjoin, katz, langid, linededup, mixing, packing, quality, sharding, substrings
from .common import documents, stage

SHARDS = 40


def tokenizer_path() -> str:
    from rankloom import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


def op1_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = quality.judge(documents(spark, sf_dir), spark.read.parquet(f"{sf_dir}/labels.parquet"))
    return out.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept")


def op2_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = linededup.clean(documents(spark, sf_dir).select("doc_id", "text"))
    kept = F.coalesce(F.col("_kept"), F.col("text"), F.lit(""))
    return out.select("doc_id", F.col("_n_lines").alias("n_lines"), F.col("_n_dropped").alias("n_dropped"), F.sha2(kept, 256).alias("kept_sha256"))


def op3_jump_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = sharding.assign(documents(spark, sf_dir), SHARDS)
    return out.select("doc_id", "size", "text_crc32", F.lit("key").alias("law"), "shard", "slot", "grown_shard")


def op4_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack_documents(documents(spark, sf_dir), tokenizer_path()).select("doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset")


def op5_pivotal_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = mixing.mix(documents(spark, sf_dir))
    return out.select("doc_id", "size", F.col("source_size").cast("long").alias("source_size"), "target", (F.col("copies") * F.col("size")).cast("long").alias("taken"))


def op6_byte_langid(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    net = langid.fit(docs)
    return langid.predict(docs.withColumn("held_out", langid.held_out()), net, carry=("held_out",)).select("doc_id", "held_out", "lang_pred", "score")


def op7_parity_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return jaccardjoin.near_duplicates(documents(spark, sf_dir))


def op8_streaming_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exactdedup.dedup_path(spark, f"{sf_dir}/documents.parquet").select("doc_id", "keep_id", "group_size", "kept", "text_sha256")


def op9_katz_scoring(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    held = katz.held_out()
    return katz.score(docs, katz.fit(docs.where(~held)), held)


def op10_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return substrings.remove_repeats(documents(spark, sf_dir))


def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


QUERIES = {f.__name__: f for f in (op1_quality_rules, op2_line_dedup, op3_jump_sharding, op4_best_fit_packing, op5_pivotal_mixing, op6_byte_langid, op7_parity_jaccard_join, op8_streaming_exact_dedup, op9_katz_scoring, op10_substring_dedup, pipeline)}

_LINES = """WITH line AS (SELECT doc_id, unnest(range(1, len(l) + 1)) AS pos, unnest(l) AS line FROM (SELECT doc_id, string_split(coalesce(text, ''), chr(10)) AS l FROM documents)),
keyed AS (SELECT *, translate(trim(line, ' ' || chr(9) || chr(10) || chr(11) || chr(12) || chr(13)), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS k FROM line),
common AS (SELECT k FROM keyed WHERE length(k) >= 1 GROUP BY k HAVING count(DISTINCT doc_id) >= 10),
flagged AS (SELECT keyed.*, common.k IS NOT NULL AS gone FROM keyed LEFT JOIN common ON keyed.k = common.k)
SELECT doc_id, count(*)::BIGINT AS n_lines, count(*) FILTER (gone)::BIGINT AS n_dropped,
  sha256(coalesce(string_agg(line, chr(10) ORDER BY pos) FILTER (NOT gone), '')) AS kept_sha256 FROM flagged GROUP BY doc_id"""

_EXACT = """WITH t AS (SELECT doc_id, translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS body FROM documents)
SELECT doc_id, max(doc_id) OVER w AS keep_id, count(*) OVER w AS group_size, doc_id = max(doc_id) OVER w AS kept, sha256(body) AS text_sha256
FROM t WINDOW w AS (PARTITION BY body)"""

_REPEATS = """WITH w AS (SELECT doc_id, regexp_extract_all(coalesce(text, ''), '[^\\x20\\x09-\\x0D]+') AS w FROM documents),
win AS (SELECT doc_id, unnest(range(1, len(w) - 33)) AS pos, len(w) AS n, w FROM w WHERE len(w) >= 35),
h AS (SELECT doc_id, pos, n, md5(array_to_string(w[pos:pos + 34], ' ')) AS g FROM win),
rep AS (SELECT doc_id, pos FROM h WHERE g IN (SELECT g FROM h GROUP BY g HAVING count(*) > 1)),
gone AS (SELECT DISTINCT doc_id, pos + o AS pos FROM rep, (SELECT unnest(range(35)) AS o)),
word AS (SELECT doc_id, unnest(range(1, len(w) + 1)) AS pos, unnest(w) AS word FROM w),
left_ AS (SELECT word.doc_id, count(*) AS kept, string_agg(word, ' ' ORDER BY word.pos) AS body FROM word ANTI JOIN gone ON word.doc_id = gone.doc_id AND word.pos = gone.pos GROUP BY word.doc_id)
SELECT w.doc_id, len(w.w)::BIGINT AS n_words, (len(w.w) - coalesce(kept, 0))::BIGINT AS n_removed, sha256(coalesce(body, '')) AS kept_sha256 FROM w LEFT JOIN left_ ON w.doc_id = left_.doc_id"""

ORACLE_SQL = {"op2_line_dedup": _LINES, "op8_streaming_exact_dedup": _EXACT, "op10_substring_dedup": _REPEATS}
