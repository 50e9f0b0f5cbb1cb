"""The corpus pipeline: quality rules, exact and near dedup, mixing of sources, encoding. Each stage is one operator."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from planar.llm import byte_bpe, exact_dedup, mixing, quality_rules, simhash_dedup

STAGES = [
    ("quality rules", lambda spark, docs, sf_dir: quality_rules.drop_poor(docs)),
    ("exact dedup", lambda spark, docs, sf_dir: exact_dedup.drop_copies(docs)),
    ("near dedup", lambda spark, docs, sf_dir: simhash_dedup.drop_near_copies(docs)),
    ("mixing", lambda spark, docs, sf_dir: mixing.apply_mix(docs)),
    ("encoding", lambda spark, docs, sf_dir: byte_bpe.encode(docs)),
]

#: SimHash, the merges and their ids have no SQL form; tests hold run() against a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The stages applied to documents, one after the other."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for _, stage in STAGES:
        docs = stage(spark, docs, sf_dir)
    return docs
