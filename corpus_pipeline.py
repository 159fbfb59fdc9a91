"""The corpus pipeline: five stages over `documents`, each written and read again before the next.

language ID -> SimHash near-duplicates -> suffix-array dedup -> benchmark decontamination -> mixing.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from votemine.llm import decontaminate, language_id, mixing, simhash, suffix_dedup
from votemine.llm.common import ensure_checkpoint_dir, table


def language_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose language can be told; those without letters or without a clear best go."""
    return language_id.keep_identified(docs)


def near_duplicate_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near-duplicates (five-word shingles, similarity 0.8), the one with the smallest doc_id.

    Each row is judged by its own text: rows of the group that share the smallest doc_id stay together, rows of one doc_id
    with texts of other groups are judged there. Rows with a null doc_id go if their group has an id; of a group
    without any, one row stays.
    """
    grouped = simhash.similar_rows(docs)
    nameless = F.col("doc_id").isNull() & F.col("component_id").isNull()
    least = grouped.where(nameless).groupBy("root").agg(F.min("text_hash").alias("kept_hash"))
    gone = grouped.where("doc_id != component_id or (doc_id is null and component_id is not null)").select("doc_id", "text_hash").distinct()
    judged = docs.withColumn("_hash", F.xxhash64("text"))
    kept = judged.join(gone, judged["doc_id"].eqNullSafe(gone["doc_id"]) & (judged["_hash"] == gone["text_hash"]), "left_anti")
    named = kept.where("doc_id is not null").select(*docs.columns)
    first = kept.where("doc_id is null").dropDuplicates(["_hash"]).join(least.select(F.col("kept_hash").alias("_hash")), "_hash", "left_semi")
    return named.unionByName(first.select(*docs.columns))


def repeated_passage_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Every passage of 50 words or more that several documents share is kept in the first alone."""
    return suffix_dedup.drop_repeats(docs)


def benchmark_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold a benchmark item, as it is or with other numbers and names, go."""
    return decontaminate.drop_leaks(docs, table(spark, sf_dir, "benchmark"))


def mixing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """doc_id, text, lang, source, size, target and words taken of the documents that the mix takes."""
    return mixing.mix_rows(docs).where("taken > 0")


STAGES = [
    ("language_id", language_stage),
    ("simhash_near_dedup", near_duplicate_stage),
    ("suffix_array_dedup", repeated_passage_stage),
    ("benchmark_decontamination", benchmark_stage),
    ("mixing", mixing_stage),
]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages in turn, each written as Parquet in the shared checkpoint folder and read back."""
    ensure_checkpoint_dir(spark)
    home = f"{spark.sparkContext.getCheckpointDir().rstrip('/')}/pipeline-{uuid.uuid4().hex}"
    docs = table(spark, sf_dir, "documents")
    for number, (name, stage) in enumerate(STAGES):
        path = f"{home}/{number}-{name}"
        stage(spark, docs, sf_dir).write.parquet(path)
        docs = spark.read.parquet(path)
    return docs


#: SQL cannot express the stages; tests hold them against brute force.
ORACLE_SQL = None
