"""Mixing sources by temperature: weights are token shares to the power ``a``, normalised.

``a`` is bisected until the weights' entropy meets a target, or until no source is repeated more than a limit when the budget
lets every source through at least once. Sums over the sources are taken by Spark, several exponents in one pass, so that the driver
holds no row per source. A budget of tokens is shared by the weights; without one it is the least that reads every source once.

The shares are realised as epochs of block permutations. A source's documents fall into blocks of about BLOCK_TOKENS by a seeded hash;
each epoch puts the blocks, and the rows inside them, in an order of its own. Whole epochs take all blocks, the last part of a source's
share takes blocks in that epoch's order while their running token sum stays within it, and the block at the edge is cut at a
row. Ordering by (mix_epoch, mix_order, mix_key) gives the permutation; a share below one epoch drops the rest of the source.

A null source is a source of its own; a document's tokens are ceil(bytes / 4) unless a column is given, and at least one; rows
with equal id and text share a place in the order and are taken or left together at the edge; null ids and texts are values like
others; long texts are only measured; own columns named mix_epoch, mix_block, mix_order or mix_key are replaced; an empty table gives no rows.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from latticespark.llm.common import table
from latticespark.runtime import cut

REPEAT_LIMIT = 1.5
BLOCK_TOKENS = 1 << 20
SECTIONS = 24
SALTS = 64
SEED = 17


def tokens():
    return F.greatest(F.lit(1), F.ceil(F.octet_length(F.coalesce("text", F.lit(""))) / 4)).cast("long")


def weights(counts: list[int], a: float) -> list[float]:
    top = max(counts)
    raw = [(c / top) ** a for c in counts]
    s = math.fsum(raw)
    return [x / s for x in raw]


def entropy(w: list[float]) -> float:
    return -math.fsum(x * math.log(x) for x in w if x > 0)


def repeats(counts: list[int], a: float) -> list[float]:
    """How often each source is read if the one with the least pull is read exactly once."""
    pull = [w / c for w, c in zip(weights(counts, a), counts)]
    return [p / min(pull) for p in pull]


def bisect_exponent(counts: list[int], target_entropy: float | None = None, repeat_limit: float | None = None) -> float:
    """The smallest exponent in [0, 1] that keeps the repetition limit, or the one from 0 up whose entropy is the target's.

    Entropy falls from log(sources) at 0 towards log(sources of the largest count); a target outside is an error.
    """
    if (target_entropy is None) == (repeat_limit is None):
        raise ValueError("give a target entropy or a repetition limit")
    fits = (lambda a: max(repeats(counts, a)) <= repeat_limit) if target_entropy is None else (lambda a: entropy(weights(counts, a)) <= target_entropy + 1e-12)
    if target_entropy is not None:
        most, least = math.log(len(counts)), math.log(counts.count(max(counts)))
        if target_entropy > most + 1e-9 or target_entropy < least - 1e-9 or target_entropy <= least and least < most:
            raise ValueError(f"no exponent gives entropy {target_entropy}: it lies above {least} and up to {most}")
    if fits(0.0):
        return 0.0
    lo, hi = 0.0, 1.0
    while target_entropy is not None and not fits(hi):
        lo, hi = hi, 2 * hi
    for _ in range(60):
        mid = (lo + hi) / 2
        lo, hi = (lo, mid) if fits(mid) else (mid, hi)
    return hi


def search_exponent(totals: DataFrame, target_entropy: float) -> float:
    """The exponent whose weights over the rows of ``totals`` (total) have the target entropy, by sections of one aggregation each."""
    held = totals.select(F.log(F.col("total") / F.lit(float(totals.agg(F.max("total")).first()[0]))).alias("x"))

    def entropies(exponents: list[float]) -> list[float]:
        sums = [f(F.exp(a * F.col("x")) * g).alias(f"{n}{i}") for i, a in enumerate(exponents) for n, f, g in (("s", F.sum, F.lit(1.0)), ("t", F.sum, F.col("x")))]
        r = held.agg(*sums).first()
        return [math.log(r[f"s{i}"]) - a * r[f"t{i}"] / r[f"s{i}"] for i, a in enumerate(exponents)]

    n, ties = held.agg(F.count("*"), F.sum((F.col("x") == 0).cast("long"))).first()
    most, least = math.log(n), math.log(ties)
    if target_entropy > most + 1e-9 or target_entropy < least - 1e-9 or target_entropy <= least and least < most:
        raise ValueError(f"no exponent gives entropy {target_entropy}: it lies above {least} and up to {most}")
    if target_entropy >= most - 1e-12:
        return 0.0
    lo, hi = 0.0, 1.0
    while entropies([hi])[0] > target_entropy:
        lo, hi = hi, 2 * hi
    while hi - lo > 1e-12 * max(hi, 1):
        steps = [lo + (hi - lo) * i / SECTIONS for i in range(1, SECTIONS)]
        below = [i for i, e in enumerate(entropies(steps)) if e <= target_entropy]
        new_hi = steps[below[0]] if below else hi
        new_lo = (steps[below[0] - 1] if below[0] else lo) if below else steps[-1]
        if (new_lo, new_hi) == (lo, hi):
            break
        lo, hi = new_lo, new_hi
    return hi


def shares(totals: DataFrame, budget: int | None, repeat_limit: float | None, target_entropy: float | None) -> DataFrame:
    """(mix_source, epochs, part) of (mix_source, total): whole epochs, and the tokens to read of one more."""
    ends = totals.agg(F.min("total").alias("lo"), F.max("total").alias("hi")).first()
    # the repetition of any source lies between those of the smallest and the largest one
    a = bisect_exponent([ends.lo, ends.hi], None, repeat_limit) if target_entropy is None else search_exponent(totals, target_entropy)
    pull = F.pow(F.col("total") / F.lit(float(ends.hi)), F.lit(a))
    if budget is None:
        least = 1.0 if a <= 1 else (ends.lo / ends.hi) ** (a - 1)
        read = F.pow(F.col("total") / F.lit(float(ends.hi)), F.lit(a - 1)) / least
    else:
        read = pull * (budget / totals.agg(F.sum(pull)).first()[0]) / F.col("total")
    epochs = F.floor(read + 1e-9)
    part = F.round(F.greatest(read - epochs, F.lit(0.0)) * F.col("total"))
    return totals.select("mix_source", epochs.cast("int").alias("epochs"), part.cast("long").alias("part"))


def mix(docs: DataFrame, repeat_limit: float | None = REPEAT_LIMIT, target_entropy: float | None = None, seed: int = SEED, budget: int | None = None, own_tokens: Column | None = None) -> DataFrame:
    """``docs`` with mix_epoch, mix_block, mix_order and mix_key: each row as often as its source's share of the budget asks."""
    if target_entropy is not None:
        repeat_limit = None
    marks = ("mix_epoch", "mix_block", "mix_order", "mix_key")
    own = F.coalesce(F.concat(F.lit("="), "source"), F.lit("null"))
    size = tokens() if own_tokens is None else F.greatest(F.lit(1), F.coalesce(own_tokens, F.lit(1))).cast("long")
    row = F.struct(*[F.col(f"`{c}`") for c in docs.columns if c not in marks]).alias("row")
    keyed = docs.select(row, own.alias("mix_source"), size.alias("size"), F.xxhash64(F.lit(seed), "doc_id", "text").alias("place"))
    totals = cut(keyed.groupBy("mix_source").agg(F.sum("size").alias("total")))
    if totals.isEmpty():
        return docs.drop(*marks).withColumns({"mix_epoch": F.lit(0), "mix_block": F.lit(0).cast("long"), "mix_order": F.lit(0).cast("long"), "mix_key": F.lit(0).cast("long")})
    plan = cut(shares(totals, budget, repeat_limit, target_entropy).join(totals, "mix_source").select("mix_source", "epochs", "part", F.ceil(F.col("total") / BLOCK_TOKENS).alias("blocks")))
    # a hot source meets its row of the plan in SALTS tasks
    salted = plan.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1)))).select("mix_source", "salt", "epochs", "part", "blocks")
    placed = keyed.withColumn("salt", F.pmod(F.xxhash64("place"), F.lit(SALTS)).cast("int")).join(salted, ["mix_source", "salt"]).withColumn("mix_block", F.pmod("place", F.col("blocks")))
    sums = cut(placed.groupBy("mix_source", "mix_block").agg(F.sum("size").alias("t"), F.first("epochs").alias("epochs"), F.first("part").alias("part")))
    shuffled = lambda epoch, *of: F.xxhash64(F.lit(seed + 1), epoch, *of)
    run = Window.partitionBy("mix_source").orderBy(shuffled("epochs", "mix_source", "mix_block"), "mix_block")
    before = F.sum("t").over(run) - F.col("t")
    blocks = sums.select("mix_source", "mix_block", (F.col("part") - before).alias("room"), "t")
    edge = blocks.where("0 < room and room < t").select("mix_source", F.col("mix_block").alias("edge_block"), F.col("room").alias("edge_room"))
    key = shuffled("epochs", "place")
    cutting = placed.select("mix_source", "mix_block", key.alias("k"), "size").join(edge.withColumnRenamed("edge_block", "mix_block"), ["mix_source", "mix_block"])
    upto = F.sum("size").over(Window.partitionBy("mix_source").orderBy("k"))  # rows of one key together
    last = cutting.withColumn("upto", upto).groupBy("mix_source").agg(F.max(F.when(F.col("upto") <= F.col("edge_room"), F.col("k"))).alias("last_key"))
    whole = blocks.where("room >= t").select("mix_source", "mix_block", F.lit(True).alias("whole"))
    taken = blocks.select("mix_source", "mix_block").join(whole, ["mix_source", "mix_block"], "left").join(edge.join(last, "mix_source"), "mix_source", "left")
    taken = cut(taken.select("mix_source", "mix_block", F.coalesce("whole", F.lit(False)).alias("whole"), F.when(F.col("mix_block") == F.col("edge_block"), F.col("last_key")).alias("last_key")))
    out = placed.join(taken, ["mix_source", "mix_block"])
    more = F.col("whole") | F.coalesce(key <= F.col("last_key"), F.lit(False))
    times = F.col("epochs") + F.when(more, 1).otherwise(0)
    out = out.where(times > 0).withColumn("mix_epoch", F.explode(F.sequence(F.lit(0), times - 1)))
    return out.select("row.*", "mix_epoch", "mix_block", shuffled("mix_epoch", "mix_source", "mix_block").alias("mix_order"), shuffled("mix_epoch", "place").alias("mix_key"))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mix(table(spark, sf_dir, "documents")).select("doc_id", "source", "mix_epoch", "mix_block")


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Every document once, those of small sources again as far as their weight asks."""
    return mix(docs).select(*[F.col(f"`{c}`") for c in docs.columns])
