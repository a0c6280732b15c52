"""A training corpus from raw documents: five stages, each one operator's work on all that the one before kept.

toxicity (documents scored toxic go), near_duplicates (of each group the least id stays),
repeated_passages (later copies of long passages are cut), decontamination (words of
benchmark passages are cut), packing (token pieces in training windows).
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from tallspan.llm import decontaminate, neardup, packing, substrings
from tallspan.llm import toxicity as toxic
from tallspan.storage import written

#: Near copies have this percent of their five-word shingles in common, or more.
NEAR_PERCENT = 80


def toxicity(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Without the documents that score as toxic; the lexicon is learned from the tables in sf_dir."""
    return toxic.without_toxic(docs, toxic.fitted(spark, sf_dir))


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near copies."""
    return neardup.without_copies(docs, NEAR_PERCENT)


def repeated_passages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Texts without passages that a document of smaller id has; what has nothing left goes."""
    return substrings.without_repeats(docs)


def decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Texts without passages of the benchmark."""
    return decontaminate.decontaminated(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of token ids with their sequences."""
    return packing.packed(docs)


STAGES = [
    ("toxicity", toxicity),
    ("near_duplicates", near_duplicates),
    ("repeated_passages", repeated_passages),
    ("decontamination", decontamination),
    ("packing", pack),
]

#: The toxicity stage fits a model, which SQL cannot express.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages on the documents of sf_dir, each written as Parquet in the shared folder and read again."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        docs = written(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    """run() without the ids themselves."""
    return run(spark, sf_dir).drop("ids")
