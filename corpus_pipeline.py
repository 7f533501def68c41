"""Corpus pipeline: quality, exact and near dedup, mixing, tokens."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from latticespark.llm import op1_quality, op2_exact_dedup, op6_bpe, op7_minhash, op9_mixing
from latticespark.runtime import ensure_checkpoint_dir

STAGES = [
    ("quality", op1_quality.stage),
    ("exact_dedup", op2_exact_dedup.stage),
    ("near_dedup", op7_minhash.stage),
    ("mixing", op9_mixing.stage),
    ("tokens", op6_bpe.stage),
]

ORACLE_SQL = None



def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages in order, each written as Parquet in the shared folder and read again as the next one's documents."""
    import uuid

    folder = f"{ensure_checkpoint_dir(spark)}/pipeline-{uuid.uuid4().hex}"
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, function in STAGES:
        function(spark, docs, sf_dir).write.parquet(f"{folder}/{name}")
        docs = spark.read.parquet(f"{folder}/{name}")
    return docs
