"""Queries of the corpus operators over the given tables, with production parameters."""

from __future__ import annotations

from loomgraph import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from loomgraph.llm import (
    byte_bpe,
    feistel_shards,
    impact_topk,
    license_rules,
    order_minhash,
    quality_model,
    raking,
    secret_links,
    token_counts,
    token_files,
)
from loomgraph.llm.common import documents


def op1_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Counts and digests of a BPE round trip of every document."""
    return byte_bpe.round_trip(documents(spark, sf_dir), _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN)


def op2_secret_links(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Spans of secrets of every document, weak ones only where linked."""
    return secret_links.scan_documents(documents(spark, sf_dir))


def op3_quality_model(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Measures and verdict of every document."""
    docs = documents(spark, sf_dir)
    return quality_model.judge_documents(docs, quality_model.train(docs, spark.read.parquet(f"{sf_dir}/labels.parquet")))


def op4_feistel_shards(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Shard and slot of every document under a keyed permutation."""
    return feistel_shards.shard_documents(documents(spark, sf_dir))


def op5_raking(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Probability and fate of every document in the raked mix."""
    return raking.mix_documents(documents(spark, sf_dir))


def op6_order_minhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Near-duplicate class of every document."""
    return order_minhash.classes(documents(spark, sf_dir))


def op7_impact_topk(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The five highest inner products for every fiftieth vector."""
    vectors = spark.read.parquet(f"{sf_dir}/embeddings.parquet")
    return impact_topk.top_k(vectors, F.col("vec_id") % 50 == 0)


def op8_rans_tokens(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What the token files of all documents say of each when read back."""
    return token_files.write_and_read(documents(spark, sf_dir), _tokenizer_assets.path("word_bpe_49k.json"))


def op9_license_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    """License labels of every document."""
    return license_rules.scan_documents(documents(spark, sf_dir))


def op10_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Token counts of every document by the whole-token shortcut."""
    return token_counts.count_tokens(documents(spark, sf_dir), _tokenizer_assets.path("word_bpe_49k.json"))


QUERIES = {
    "op1_byte_bpe": op1_byte_bpe,
    "op2_secret_links": op2_secret_links,
    "op3_quality_model": op3_quality_model,
    "op4_feistel_shards": op4_feistel_shards,
    "op5_raking": op5_raking,
    "op6_order_minhash": op6_order_minhash,
    "op7_impact_topk": op7_impact_topk,
    "op8_rans_tokens": op8_rans_tokens,
    "op9_license_rules": op9_license_rules,
    "op10_token_counts": op10_token_counts,
}

ORACLES: dict[str, str] = {
    "op5_raking": raking.oracle(),
    "op7_impact_topk": """
WITH v AS (
  SELECT vec_id, list_transform(embedding, lambda x: floor(256.0 * CAST(x AS DOUBLE))) AS x
  FROM embeddings
  WHERE embedding IS NOT NULL AND vec_id IS NOT NULL
    AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0
), s AS (
  SELECT q.vec_id AS query_id, v.vec_id, CAST(list_inner_product(q.x, v.x) AS BIGINT) AS score
  FROM v AS q JOIN v ON q.vec_id <> v.vec_id
  WHERE q.vec_id % 50 = 0
)
SELECT query_id, CAST(row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS INTEGER) AS rank, vec_id, score
FROM s QUALIFY rank <= 5
""",
}
