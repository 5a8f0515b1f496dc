"""Training-data pipeline: toxicity filter, near-dedup, substring dedup, source mixing, tokens.

Each stage takes (spark, docs, sf_dir) and works on all rows its predecessor kept; run() writes every result as Parquet
in the shared folder and reads it back for the next stage. All but the last return the columns of documents.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from echotrace.llm import bpe, minhash, mixing, substrings, toxicity
from echotrace.llm.common import stored


def toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that score as toxic go; the model is fitted on the labelled rows of the input."""
    model = toxicity.fit(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    return toxicity.filter_toxic(docs, model)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The least doc_id of each near-duplicate class stays."""
    return minhash.keep_one(docs)


def repeated_substrings(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Bytes of long strings that start twice or more go from every text; rows stay."""
    return substrings.remove_repeats(docs)


def mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents are replicated to the target weights of their sources and shuffled globally."""
    columns = docs.columns
    return mixing.replicate(docs, mixing.TARGETS).select(*columns)


def tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token counts and digests of the ids and of the decoded bytes of every copy."""
    return bpe.round_trip(docs)


STAGES = [
    ("toxicity", toxic),
    ("minhash_near_dedup", near_duplicates),
    ("suffix_array_dedup", repeated_substrings),
    ("mix_sources", mix),
    ("byte_bpe", tokens),
]

#: The toxicity and near-duplicate stages cannot be written in SQL; tests/llm/test_pipeline.py holds run() to brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES:
        docs = stored(stage(spark, docs, sf_dir), f"pipeline-{name}")
    return docs
