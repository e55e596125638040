"""Thin queries of the training-data operators over their whole tables, and SQL for those that SQL can express."""

from __future__ import annotations

from growcp import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from growcp.llm import sql_text
from growcp.llm import byte_bpe, chat_formats, embedding_dedup, jaccard_join, language_id, mixing, pii, quality_rules, sharding, token_counts


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    coded = byte_bpe.transcode(_table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN)
    return coded.select("doc_id", "n_tokens", F.sha2("ids", 256).alias("ids_sha256"), F.sha2("decoded", 256).alias("decoded_sha256"), "exact")


def op2_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    mixed = mixing.mix(_table(spark, sf_dir, "documents"))
    return mixed.select("doc_id", "size", "source_size", "target", (F.col("copies") * F.col("size")).alias("taken"), "copies")


def op3_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    held_out = F.coalesce(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 4 == 2, F.lit(False))
    docs = _table(spark, sf_dir, "documents")
    model = language_id.fit(docs.where(~held_out & F.col("doc_id").isNotNull()))
    found = language_id.identify(docs, model)
    return found.select("doc_id", held_out.alias("held_out"), "lang_pred", "score", "spans")


def op4_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = pii.find(_table(spark, sf_dir, "documents"), [F.col("doc_id")])
    written = pii.written(F.col("spans")).alias("spans")
    return found.select("doc_id", "n_email", "n_ip", "n_card", "n_phone", F.sha2(pii.written(F.col("base_spans")), 256).alias("base_sha256"), written, F.size("spans").cast("long").alias("n_spans"))


def op5_embedding_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return embedding_dedup.near_duplicates(_table(spark, sf_dir, "embeddings"))


def op6_chat_formats(spark: SparkSession, sf_dir: str) -> DataFrame:
    views = chat_formats.rotate(_table(spark, sf_dir, "conversations"))
    spans = F.array_join(F.transform("mask", lambda m: F.concat_ws(":", m["start"], m["end"])), ",")
    return views.select("conv_id", "perspective", "part", "start", "n_turns", "rendered", spans.alias("mask"), "n_masked")


def op7_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    counted = token_counts.prefix_counts(_table(spark, sf_dir, "documents"), _tokenizer_assets.path("piece_bpe_32k.model"))
    return counted.select("doc_id", "n_bytes", "n_tokens", token_counts.over(4096).alias("over_limit"))


def op8_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _table(spark, sf_dir, "documents")
    rules = quality_rules.fit(docs, _table(spark, sf_dir, "labels"))
    judged = quality_rules.judge(docs, rules, [F.col("doc_id")])
    return judged.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept")


def op9_kd_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    placed = sharding.shard_documents(_table(spark, sf_dir, "documents"), shards=8)
    return placed.select("doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))


def op10_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return jaccard_join.jaccard_components(_table(spark, sf_dir, "documents"))


QUERIES = {
    "op1_byte_bpe": op1_byte_bpe,
    "op2_mixing": op2_mixing,
    "op3_language_id": op3_language_id,
    "op4_pii": op4_pii,
    "op5_embedding_dedup": op5_embedding_dedup,
    "op6_chat_formats": op6_chat_formats,
    "op7_token_counts": op7_token_counts,
    "op8_quality_rules": op8_quality_rules,
    "op9_kd_sharding": op9_kd_sharding,
    "op10_jaccard_join": op10_jaccard_join,
}
ORACLES: dict[str, str] = {"op5_embedding_dedup": sql_text.EMBEDDING_LINKS, "op6_chat_formats": sql_text.CHAT_VIEWS, "op10_jaccard_join": sql_text.SHINGLE_LINKS}
