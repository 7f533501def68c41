"""Exact dedup through a bucketed minimal perfect hash over digests of an earlier history.

Distinct historical digests are dealt to buckets of about ``BUCKET`` keys. In each bucket, hash-and-displace gives every digest its own
slot of exactly as many slots as keys; a slot holds the full digest, the winner's id and the group's size. A lookup joins the
bucket, computes the slot and compares all digest bytes: a member is a repeat of the slot's winner, a nonmember is not in
the history, and nonmembers are grouped by their own digest. Buckets are dealt by digest, so that no bucket grows with the copies of
a text; a hot digest only repeats on the lookup side, which the skew join splits, and counts are combined before their shuffle.

A history is given as (sha, keep_id, group_size). Without one, the table's older rows, those with ids up to the middle of the id range, are
the history of the others; then the winner is the smallest id of all. Null text counts as empty; rows with equal ids are rows of
their own in group_size; null ids lose to any other id, and of texts under null ids only, all stay. Ties go to the smaller id; very long
texts are digested in the JVM; an empty table gives no rows; other columns are not read.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from latticespark.llm.common import table
from latticespark.runtime import cut

BUCKET = 12
PRIME = 2147483647
BLANKS = r"[\x20\x09-\x0D]+"


def digest(text):
    return F.sha2(F.regexp_replace(F.coalesce(text, F.lit("")), BLANKS, " ").cast("binary"), 256)


def _word(hex_col: str, at: int, n: int):
    return F.conv(F.substring(hex_col, at, n), 16, 10).cast("long")


def _displace(keys: list[str]) -> tuple[list[int], list[int]]:
    """Displacements of the key groups and the slot of each key, slots being a permutation of 0..n-1."""
    n = len(keys)
    groups = max(1, (n + 1) // 2)
    a = [int(k[15:22], 16) for k in keys]
    b = [int(k[22:29], 16) | 1 for k in keys]
    held: list[list[int]] = [[] for _ in range(groups)]
    for i, k in enumerate(keys):
        held[int(k[29:36], 16) % groups].append(i)
    shifts, slots, free = [0] * groups, [0] * n, [True] * n
    for g in sorted(range(groups), key=lambda g: -len(held[g])):
        d = 0
        while True:
            at = [(a[i] + d * b[i]) % PRIME % n for i in held[g]]
            if len(set(at)) == len(at) and all(free[s] for s in at):
                break
            d += 1
            if d > 1 << 30:
                raise RuntimeError("no displacement: two equal digests in one bucket")
        shifts[g] = d
        for i, s in zip(held[g], at):
            slots[i], free[s] = s, False
    return shifts, slots


def _build(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    for part in parts:
        out = []
        for bucket, entries in zip(part["bucket"], part["entries"]):
            rows = [(e["sha"], e["keep_id"], e["group_size"]) for e in entries]
            shifts, slots = _displace([r[0] for r in rows])
            order = np.argsort(slots)
            out.append((bucket, shifts, [{"sha": rows[i][0], "keep_id": rows[i][1], "group_size": rows[i][2]} for i in order]))
        yield pd.DataFrame(out, columns=["bucket", "shifts", "slots"])


def build_index(history: DataFrame) -> tuple[DataFrame, int]:
    """Index rows (bucket, shifts, slots) of a table of distinct (sha, keep_id, group_size), and the number of buckets."""
    history = cut(history.select("sha", "keep_id", "group_size"))
    buckets = max(1, -(-history.count() // BUCKET))
    kind = dict(history.dtypes)
    return (
        history.withColumn("bucket", _word("sha", 1, 15) % buckets)
        .groupBy("bucket")
        .agg(F.collect_list(F.struct("sha", "keep_id", "group_size")).alias("entries"))
        .mapInPandas(_build, f"bucket long, shifts array<long>, slots array<struct<sha:string,keep_id:{kind['keep_id']},group_size:long>>"),
        buckets,
    )


def lookup(rows: DataFrame, index: DataFrame, buckets: int) -> DataFrame:
    """``rows`` with ``hit`` (the slot's digest, winner and size) where all digest bytes agree, else null."""
    n, g = F.size("slots"), F.size("shifts")
    shift = F.get("shifts", (_word("sha", 30, 7) % g).cast("int"))
    slot = F.get("slots", ((_word("sha", 16, 7) + shift * _word("sha", 23, 7).bitwiseOR(F.lit(1).cast("long"))) % PRIME % n).cast("int"))
    return (
        rows.withColumn("bucket", _word("sha", 1, 15) % buckets)
        .join(index, "bucket", "left")
        .withColumn("hit", F.when(slot["sha"] == F.col("sha"), slot))
        .drop("bucket", "shifts", "slots")
    )


def digests(docs: DataFrame) -> DataFrame:
    """Distinct digests of ``docs`` with winner and group size, the form of a history."""
    return docs.groupBy("sha").agg(F.min("doc_id").alias("keep_id"), F.count("*").alias("group_size"))


def dedup(docs: DataFrame, history: DataFrame | None = None) -> DataFrame:
    """(doc_id, keep_id, group_size, kept, text_sha256) for each row of ``docs``; group_size counts the history's rows too."""
    rows = docs.select("doc_id", digest(F.col("text")).alias("sha"))
    if history is None:
        ends = docs.agg(F.min("doc_id").alias("lo"), F.max("doc_id").alias("hi")).first()
        rows = cut(rows.withColumn("older", F.coalesce(F.col("doc_id") <= (ends.lo + (ends.hi - ends.lo) // 2 if ends.lo is not None else 0), F.lit(False))))
        history = digests(rows.where("older"))
    else:
        rows = cut(rows.withColumn("older", F.lit(False)))
    index, buckets = build_index(history)
    newer = digests(rows.where("not older")).select("sha", F.col("keep_id").alias("new_keep"), F.col("group_size").alias("new_size"))
    found = lookup(rows, index, buckets).join(newer, "sha", "left")
    member = F.col("hit").isNotNull()
    keep = F.when(member, F.col("hit.keep_id")).otherwise(F.col("new_keep"))
    size = F.coalesce(F.col("hit.group_size"), F.lit(0)) + F.coalesce("new_size", F.lit(0))
    return found.select("doc_id", keep.alias("keep_id"), size.cast("long").alias("group_size"), F.col("doc_id").eqNullSafe(keep).alias("kept"), F.col("sha").alias("text_sha256"))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return dedup(table(spark, sf_dir, "documents"))


SQL = r"""
WITH n AS (SELECT doc_id, sha256(regexp_replace(coalesce(text, ''), '[\x20\x09-\x0D]+', ' ', 'g')) AS s FROM documents),
g AS (SELECT s, min(doc_id) AS keep_id, count(*) AS group_size FROM n GROUP BY s)
SELECT n.doc_id, g.keep_id, g.group_size, n.doc_id = g.keep_id AS kept, n.s AS text_sha256 FROM n JOIN g USING (s)
"""


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document per text; rows go by id and text, and rows that share the winner's id and text all stay."""
    drop = dedup(docs).where("not kept").select(F.col("doc_id").alias("gone_id"), F.col("text_sha256").alias("gone_sha")).distinct()
    return docs.join(drop, docs["doc_id"].eqNullSafe(drop["gone_id"]) & (digest(docs["text"]) == drop["gone_sha"]), "left_anti")
