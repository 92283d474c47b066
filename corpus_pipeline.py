"""Corpus pipeline: five stages over ``documents``, each on all that the one before it kept.

Quality rules reject documents; repeated lines go, and documents that they were all of; of each group of near
duplicates the one with the smallest id stays; documents with benchmark items go; the rest is encoded into pieces.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from paircover.llm import decontaminate, line_align, nbest_pieces, partenum, quality_list
from paircover.llm.common import read_table, written

#: Near duplicates: shingles of so many words, this similarity in percent.
SHINGLE_WORDS, SIMILARITY = 5, 80


def keep_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return quality_list.filter_documents(docs, read_table(spark, sf_dir, "labels", "doc_id", "quality"))


def drop_repeated_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    trimmed = line_align.dedup_lines(docs).where("n_words_left > 0")
    if "n_chars" in docs.columns:
        trimmed = trimmed.withColumn("n_chars", F.length("text").cast(docs.schema["n_chars"].dataType))
    return trimmed.select(*docs.columns)


def keep_one_of_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The row of the smallest id, and of these that of the smallest text digest, stands for its group.

    Rows without words are in no group and stay, repeated ones once; rows without an id can't stand for a group and stay.
    """
    digest = F.unhex(F.md5(F.coalesce("text", F.lit(""))))
    linked = partenum.link_components(docs.select("doc_id", "text", digest.alias("digest")), SHINGLE_WORDS, SIMILARITY, "digest")
    alone = F.when(F.col("n_shingles") == 0, F.col("digest"))
    first = linked.where("doc_id is not null").groupBy("component_id", alone.alias("alone")).agg(F.min(F.struct("doc_id", "digest")).alias("f")).select("f.*")
    first = first.select(F.col("doc_id").alias("first_id"), F.col("digest").alias("first_digest"))
    named = docs.where("doc_id is not null").select(F.struct(*docs.columns).alias("row"), "doc_id", digest.alias("digest"))
    kept = named.join(first, (F.col("doc_id") == F.col("first_id")) & (F.col("digest") == F.col("first_digest")), "left_semi").dropDuplicates(["doc_id", "digest"])
    return kept.select("row.*").union(docs.where("doc_id is null"))


def drop_benchmark_leaks(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    leaks = written(decontaminate.find_leaks(docs, read_table(spark, sf_dir, "benchmark", "item_id", "text")), "leaks")
    return decontaminate.clean(docs, leaks).select(*docs.columns)


def encode_pieces(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return nbest_pieces.encode(docs)


STAGES = [
    ("quality_rules", keep_quality),
    ("line_dedup", drop_repeated_lines),
    ("ngram_jaccard_join", keep_one_of_near_duplicates),
    ("benchmark_decontamination", drop_benchmark_leaks),
    ("sentencepiece", encode_pieces),
]

#: The learned rules and the piece search have no SQL twin; tests hold the stages against plain versions.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES:
        docs = written(stage(spark, docs, sf_dir), name)
    return docs
