"""From raw documents to packed training windows: five stages, each written and read again."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from chronoclust.llm import decontamination, near_duplicates, packing, quality_rules, secret_scans
from chronoclust.plans.durable import cut, shared_folder

COLUMNS = ("doc_id", "text", "lang", "source", "n_chars")
#: Keys (8 bytes each) up to which a list of rejected documents is broadcast; longer lists are joined.
INLINE_KEYS = 1_000_000


def without(docs: DataFrame, gone: DataFrame, key: str) -> DataFrame:
    """``docs`` without the rows whose ``key`` is in ``gone``; a null key is in no list."""
    gone = cut(gone.select(key).distinct())
    return docs.join(F.broadcast(gone) if gone.count() <= INLINE_KEYS else gone, key, "left_anti")


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rows that the rules of their language and source keep, each by its own verdict.

    Rows equal in all that the rules read are judged alike, so a 64-bit hash of that names the verdict. Null and empty texts go (fewer than 50 words). Null languages and sources are groups of their own. Ids are not read, so
    null and repeated ones are judged row by row; repeated rows are judged alike. An empty table stays empty."""
    read = ("text", "lang", "source")
    keyed = docs.withColumn("verdict", F.xxhash64(*read, *[F.isnull(c) for c in read]))
    found = quality_rules.quality_verdicts(keyed, id_col="verdict")
    return without(keyed, found.where("not kept").select(F.col("doc_id").alias("verdict")), "verdict").select(*COLUMNS)


def near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near copies: the one with the smallest id.

    Rows that repeat an id are one document and stay or go together; rows with a null id cannot be named as a copy and
    stay; so do texts without words. An empty table stays empty."""
    return without(docs, near_duplicates.near_duplicates(docs).where("not kept"), "doc_id").select(*COLUMNS)


def decontaminate(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without a passage of the benchmark.

    Judged by text (named by a hash of it), so rows with null or repeated ids go by their own text; null and empty
    texts stay. An empty benchmark takes nothing."""
    keyed = docs.withColumn("body", F.xxhash64(F.coalesce("text", F.lit(""))))
    leaks = decontamination.contaminated(keyed, spark.read.parquet(f"{sf_dir}/benchmark.parquet"), id_col="body")
    return without(keyed, leaks.select(F.col("doc_id").alias("body")), "body").select(*COLUMNS)


def secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, with secrets replaced by the name of their kind; ``n_chars`` is counted anew (null texts stay null)."""
    clean = secret_scans.without_secrets(docs.select(*COLUMNS))
    return clean.withColumn("n_chars", F.length("text").cast("long"))


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of windows of 4096 tokens, of every row; rows that repeat an id are packed each on its own."""
    from chronoclust import _tokenizer_assets

    return packing.packed(docs, str(_tokenizer_assets.path("word_bpe_49k.json")))


STAGES = [("quality_rules", quality), ("near_dedup", near_dedup), ("decontamination", decontaminate), ("secret_scans", secrets), ("packing", pack)]

#: Token ids of a vocabulary file can't be computed in SQL.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Apply the stages to ``documents``; each result is written as Parquet in the shared checkpoint
    folder and read again."""
    folder, docs = f"{shared_folder(spark)}/stages-{uuid.uuid4().hex}", spark.read.parquet(f"{sf_dir}/documents.parquet")
    for number, (name, stage) in enumerate(STAGES):
        path = f"{folder}/{number}-{name}"
        stage(spark, docs, sf_dir).write.parquet(path)
        docs = spark.read.parquet(path)
    return docs
