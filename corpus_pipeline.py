"""The corpus pipeline: quality rules, near-duplicates, secrets, mixing, encoding.

Each stage works on all documents that the one before kept. All but the last return
the columns of documents; the last gives the digest of a BPE round trip.
"""

from __future__ import annotations

from loomgraph import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession

from loomgraph.llm import byte_bpe, order_minhash, quality_model, raking, secret_links
from loomgraph.llm.common import documents
from loomgraph.sources.session import stored


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that pass the base rule and the calibrated model."""
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet")
    return quality_model.kept_documents(docs, quality_model.train(docs, labels))


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each near-duplicate class."""
    return order_minhash.kept_documents(docs)


def secret_scan(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, with secrets masked in their texts."""
    return secret_links.redact_documents(docs)


def mixing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents drawn by the probabilities of the raked mix."""
    return raking.kept_documents(docs)


def byte_encoding(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token counts and digests of every document that is left."""
    return byte_bpe.round_trip(docs, _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN)


STAGES = [
    ("quality_rules", quality_rules),
    ("near_duplicates", near_duplicates),
    ("secret_scan", secret_scan),
    ("mixing", mixing),
    ("byte_encoding", byte_encoding),
]

#: Alignment, a trained model and a tokenizer are beyond SQL; tests compare with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages on the documents; each result is written and read again."""
    docs = documents(spark, sf_dir)
    for name, stage in STAGES[:-1]:
        docs = stored(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
