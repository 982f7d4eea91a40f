"""Five stages from raw documents to packed sequences.

Each stage takes ``(spark, docs, sf_dir)`` and returns a DataFrame that is written before the next stage starts.  The
tables that a stage writes on its way are deleted when the next one begins.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from keyless import workspace
from keyless.llm import exact_dedup, language, mixing, packing, shingle_join


def _begin(spark: SparkSession) -> None:
    workspace.release(spark, "stage")
    workspace.enter("stage")


def identify_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without a language (no text, no letters) go."""
    _begin(spark)
    return language.keep_known(docs)


def drop_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of equal texts the document with the largest id stays."""
    _begin(spark)
    return exact_dedup.deduplicate(docs)


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of documents linked by five-word shingles at similarity 0.8 the one with the least id stays."""
    _begin(spark)
    return shingle_join.keep_one(docs)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents are repeated or left out so that sources meet their targets."""
    _begin(spark)
    return mixing.mixture(docs)


def pack_sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of all documents in sequences of at most 2048 tokens."""
    _begin(spark)
    return packing.pack(docs, packing.default_tokenizer())


STAGES = [
    ("language identification", identify_language),
    ("exact duplicates", drop_copies),
    ("near duplicates", drop_near_copies),
    ("mixing", mix_sources),
    ("packing", pack_sequences),
]
#: The stages hash, iterate and tokenize; the tests hold them against brute force instead.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES:
        made = stage(spark, docs, sf_dir)
        workspace.enter("pipeline")
        docs = workspace.written(made, name.replace(" ", "_"))
    workspace.enter("default")
    return docs
