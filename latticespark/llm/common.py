"""Small helpers shared by the training-data operators."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def fold(doc_id: str, k: int) -> Column:
    """crc32 of the id written as text, modulo ``k``."""
    return F.crc32(F.coalesce(F.col(doc_id).cast("string"), F.lit("")).cast("binary")) % k


def labelled_sample(docs: DataFrame, labels: DataFrame, target: str, train: Column, bound: int) -> list:
    """At most ``bound`` (text, label) rows of ``labels`` joined with ``docs``, chosen by a hash of the id.

    ``bound`` caps what the driver fits on; it never touches what is scored. Null ids, labels and repeated label rows are
    left out; of rows with one id the smallest text counts; the order is fixed by the hash and the id, so that each run fits the same.
    """
    known = (
        labels.where(F.col("doc_id").isNotNull() & F.col(target).isNotNull())
        .where(train)
        .groupBy("doc_id")
        .agg(F.max(target).alias("y"))
        .orderBy(F.xxhash64("doc_id"), "doc_id")
        .limit(bound)
    )
    held = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text")).join(F.broadcast(known), "doc_id")  # at most ``bound`` ids
    rows = held.groupBy("doc_id").agg(F.min("text").alias("text"), F.max("y").alias("y")).collect()
    return sorted((r.doc_id, r.text, int(r.y)) for r in rows)
