"""From raw documents to token ids: five stages, each written and read again before the next."""

from __future__ import annotations

from intervalcube import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from intervalcube.llm import language_id, line_dedup, mixing, near_duplicates, sentence_pieces
from intervalcube.llm.common import stored


def languages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without text of a known language go."""
    found = language_id.documents_language(spark, docs)
    gone = found.where(~F.col("keep")).select(F.col("doc_id").alias("__id"), F.col("digest").alias("__digest")).distinct()
    own = docs.withColumn("__own", F.xxhash64(F.coalesce("text", F.lit(""))))
    return own.join(gone, F.col("doc_id").eqNullSafe(F.col("__id")) & (F.col("__own") == F.col("__digest")), "left_anti").select(*docs.columns)


def lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Later copies of runs of lines go, and documents that had nothing else."""
    found = line_dedup.dedup_lines(docs)
    kept = found.where((F.col("n_deleted") == 0) | F.col("text").rlike(r"[^\x20\x09-\x0D]"))
    return kept.withColumn("n_chars", F.when(F.col("n_deleted") > 0, F.char_length("text").cast("long")).otherwise(F.col("n_chars"))).select(*docs.columns)


def near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each component of similar documents the row with the least id stays; equal ids with equal texts are one document."""
    found = near_duplicates.linked_rows(docs)
    first = F.col("doc_id").eqNullSafe(F.col("first.id")) & (F.col("digest") == F.col("first.digest"))
    gone = found.where(~first).select(F.col("doc_id").alias("__id"), F.col("digest").alias("__digest")).distinct()
    own = docs.withColumn("__own", F.xxhash64("text"))
    kept = own.join(gone, F.col("doc_id").eqNullSafe(F.col("__id")) & (F.col("__own") == F.col("__digest")), "left_anti")
    # where no id repeats there is nothing to drop, and texts need no shuffle
    repeats = not docs.groupBy("doc_id").count().where("count > 1").isEmpty()
    return (kept.dropDuplicates(["doc_id", "__own"]) if repeats else kept).select(*docs.columns)


def sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Sources to target weights; a document that is taken several times is several rows."""
    return mixing.take(docs)


def pieces(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token ids of each document."""
    return sentence_pieces.encode(docs, _tokenizer_assets.path("piece_bpe_32k.model"), keep=("lang", "source", "n_chars"))


STAGES = [("language_id", languages), ("line_dedup", lines), ("near_duplicates", near_copies), ("mixing", sources), ("sentence_pieces", pieces)]

#: Segmenting by a vocabulary can't be expressed in SQL; tests compare the pipeline with a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES:
        docs = stored(stage(spark, docs, sf_dir), f"pipeline-{name}")
    return docs
