"""The corpus pipeline: quality rules, near-duplicate removal, personal data, mixing, tokens.

Each stage takes (spark, docs, sf_dir) and works on all that the stage before kept; all but the last return
the columns of documents. Null and repeated rows follow the operators' docstrings; rows without an id are
never removed as duplicates, as nothing could name them.
"""

from __future__ import annotations

from growcp import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window
from pyspark.sql import functions as F

from growcp.llm import byte_bpe, jaccard_join, mixing, pii, quality_rules
from growcp.llm.columns import WORD
from growcp.session import discard, stage, staged_paths

#: Ids up to which a list of documents to remove is broadcast; a longer one is joined by shuffle.
BROADCAST_IDS = 1_000_000


def _row(docs: DataFrame):
    return F.struct(*(F.col(f"`{c}`") for c in docs.columns)).alias("row")


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that pass the base rules and the learnt rules."""
    rules = quality_rules.fit(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    judged = quality_rules.judge(docs, rules, [_row(docs)]).select("row", "kept", F.monotonically_increasing_id().alias("at"))
    return judged.where("kept and at >= 0").select("row.*")  # the row number keeps the filter above the statistics


def _listed(ids: DataFrame) -> DataFrame:
    return F.broadcast(ids) if ids.limit(BROADCAST_IDS + 1).count() <= BROADCAST_IDS else ids


def _same(docs: DataFrame, rows: DataFrame):
    return (docs["doc_id"] == rows["doc_id"]) & (F.xxhash64(docs["text"].cast("string")) == rows["text_hash"])


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near duplicates: the one of the smallest id (and text hash, if texts share it)."""
    groups = stage(jaccard_join.jaccard_components(docs, keyed=True), "groups")
    alone = F.when(F.col("component").isNull(), F.col("text_hash"))
    heads = groups.where("doc_id = component_id").groupBy("doc_id", "component", alone.alias("alone")).agg(F.min("text_hash").alias("first"), F.count(F.lit(1)).alias("count")).where("count > 1")
    again = stage(heads.select("doc_id", "component", "alone", F.col("first").alias("text_hash")), "again")
    lost = groups.where("doc_id <> component_id").select("doc_id", "text_hash")
    some = bool(again.limit(1).count())
    if some:
        firsts = again.select("doc_id", "component", F.col("text_hash").alias("first"))
        others = groups.where("doc_id = component_id").join(_listed(firsts), ["doc_id", "component"]).where("text_hash <> first")
        lost = lost.union(others.select("doc_id", "text_hash"))
    lost = stage(lost.distinct(), "lost")
    rest = docs.join(_listed(lost), _same(docs, lost), "left_anti").select(docs.columns)
    if not some:
        return rest
    twice = again.select("doc_id", "text_hash").distinct()
    once = rest.join(_listed(twice), _same(rest, twice), "left_semi").select(docs.columns).dropDuplicates(["doc_id", "text"])
    return rest.join(_listed(twice), _same(rest, twice), "left_anti").select(docs.columns).union(once)


def personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, with personal data replaced by the name of its kind."""
    found = pii.find(docs, [_row(docs), F.col("text").alias("clear")])
    clean = found.select("row", pii.redacted(F.col("clear"), F.col("spans")).alias("clean"))
    new = {"text": F.col("clean"), "n_chars": F.when(F.col("clean").isNull(), F.col("row.n_chars")).otherwise(F.length("clean").cast("long"))}
    return clean.select(*(new[c].alias(c) if c in new else F.col(f"row.`{c}`") for c in docs.columns))


def mixed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Each document as often as the mix takes it."""
    given = lambda c: F.coalesce(F.concat(F.lit("="), F.col(c).cast("string")), F.lit("~"))
    key = F.concat_ws("|", given("doc_id"), "size", given("source"))
    text = F.col("text").cast("string")
    named = F.xxhash64("doc_id", text).alias("doc_id")  # rows of one key are equal in id and text
    taken = mixing.mix(docs.select(named, "text", "source")).groupBy(key.alias("key")).agg(F.sum("copies").alias("copies"), F.count(F.lit(1)).alias("rows"))
    size = F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")
    rest = F.xxhash64(*(c for c in ("lang", "n_chars") if c in docs.columns), F.lit(0))
    keyed = docs.select(_row(docs), size.alias("size"), named, "source", rest.alias("order")).select("row", key.alias("mine"), "order")
    met = keyed.join(taken, F.col("mine") == F.col("key")).withColumn("rank", F.row_number().over(Window.partitionBy("mine").orderBy("order")))
    own = F.floor(F.col("copies") / F.col("rows")) + (F.col("rank") <= F.col("copies") % F.col("rows")).cast("long")
    return met.select("row", F.explode(F.array_repeat(F.lit(1), own.cast("int")))).select("row.*")


def tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """doc_id, n_tokens and ids (little-endian unsigned 32-bit integers) of each document of the mix, the SHA-256 of the
    bytes that the ids decode to, and exact: whether these are the text."""
    coded = byte_bpe.transcode(docs, _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN)
    return coded.select("doc_id", "n_tokens", "ids", F.sha2("decoded", 256).alias("decoded_sha256"), "exact")


STAGES = [("quality_rules", quality), ("jaccard_join", near_duplicates), ("personal_data", personal_data), ("mixing", mixed), ("byte_bpe", tokens)]

#: Learnt rules, hashed draws and merges of a vocabulary are beyond SQL; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows of the last stage; what a stage has written is deleted once the next one's documents are written."""
    docs, old = spark.read.parquet(f"{sf_dir}/documents.parquet"), []
    for name, step in STAGES[:-1]:
        with staged_paths() as made:
            out = step(spark, docs, sf_dir)
        with staged_paths() as kept:
            docs = stage(out, name)
        discard(spark, made + old)
        old = kept
    return STAGES[-1][1](spark, docs, sf_dir)
