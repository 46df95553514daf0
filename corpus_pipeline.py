"""A training corpus in five stages: quality rules, near-duplicates, personal data, mixing, piece ids.

Each stage takes (spark, docs, sf_dir), works on all that its predecessor kept, and returns the columns of documents; the last returns
the token ids in place of the text. ``run`` writes each stage's result as Parquet below the shared checkpoint folder, where the next reads it.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from pagesort.llm import mixing, near_duplicates, pieces, pii, quality_rules
from pagesort.sources.tables import shared_folder


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the base rule or the learned decision list rejects go."""
    return quality_rules.apply(docs, quality_rules.learn(docs, spark.read.parquet(f"{sf_dir}/labels.parquet")))


def near_duplicate(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each class of near-duplicates stays (five-word shingles, similarity 0.8)."""
    return near_duplicates.deduplicate(docs)


def personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Personal data in the texts give way to the names of their kinds."""
    return pii.redact(docs, pii.fit(docs))


def mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Sources by their target weights; repeats are rows of their own, shuffled over the output shards."""
    return mixing.mix(docs)


def encode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Piece ids of each whole text."""
    return pieces.encode(docs, pieces.Pieces.load())


STAGES = [("quality_rules", quality), ("near_duplicates", near_duplicate), ("personal_data", personal_data), ("mixing", mix), ("sentencepiece", encode)]

#: Learned rules, hashes and seeded draws: SQL can't express the stages; tests hold them against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, folder = spark.read.parquet(f"{sf_dir}/documents.parquet"), shared_folder(spark)
    for name, stage in STAGES:
        docs = stage(spark, docs, sf_dir)
        if name != STAGES[-1][0]:
            docs.write.parquet(f"{folder}/{name}")
            docs = spark.read.parquet(f"{folder}/{name}")
    return docs
