"""Reduction of label pairs to roots by three methods with their work counted, stored random numbers, and generator quality."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from latticespark.functions import generators
from latticespark.operators import references
from latticespark.operators.components import components
from latticespark.operators.lattice import u32
from latticespark.runtime import cut

SINGLE_TASK_PAIRS = 1 << 20


def lower(table: dict[int, int], at: int, value: int) -> int:
    """Keep the smaller of a table's entry and ``value`` and return the entry as it was: the minimum that concurrent workers use."""
    old = table.get(at, at)
    if value < old:
        table[at] = value
    return old


def merge_pair(table: dict[int, int], a: int, b: int) -> int:
    """Make labels a and b equal; returns the number of table updates.

    The larger one's entry is lowered to the smaller. If the entry was that label already, nothing is left to do; if it was larger, the displaced
    one must still meet the smaller; if it was smaller, the one given must meet it.
    """
    updates = 0
    while a != b:
        a, b = max(a, b), min(a, b)
        old = lower(table, a, b)
        if old == b:
            break
        updates += b < old
        a = old if old != a else b
    return updates


def _single_task(pairs: DataFrame) -> tuple[DataFrame, dict]:
    n = pairs.count()
    if n > SINGLE_TASK_PAIRS:
        raise ValueError(f"{n} pairs are too many for one task; take the alternating reduction")

    def run(_: tuple, part: pd.DataFrame) -> pd.DataFrame:
        table: dict[int, int] = {}
        updates = sum(merge_pair(table, a, b) for a, b in zip(part["hi"].tolist(), part["lo"].tolist()))
        names = sorted(set(part["hi"]) | set(part["lo"]))
        out = []
        for x in names:  # ascending, so that a parent is resolved before its children
            table[x] = table.get(table.get(x, x), table.get(x, x))
            out.append((x, table[x], updates))
        return pd.DataFrame(out, columns=["label", "root", "updates"])

    done = cut(pairs.groupBy().applyInPandas(run, "label long, root long, updates long"))
    return done.select("label", "root"), {"rounds": 1, "updates": done.agg(F.max("updates")).first()[0] or 0}


def _hook(pairs: DataFrame, max_rounds: int) -> tuple[DataFrame, dict]:
    """Minimum hooking until the pairs rest, then pointer jumping over the chains it leaves."""
    state, rounds, updates = cut(pairs.select("hi", "lo").distinct()), 0, 0
    while True:
        step = cut(references.hook_min(state))
        moved = step.join(state, ["hi", "lo"], "left_anti").count()
        rounds += 1
        updates += moved
        if not moved:
            break
        if rounds >= max_rounds:
            raise RuntimeError("pairs did not settle")
        state = step
    both = state.select(F.col("hi").alias("label"), F.col("lo").alias("parent"))
    tops = state.select(F.col("lo").alias("label")).distinct().join(both.select("label"), "label", "left_anti").select("label", F.col("label").alias("parent"))
    roots, jumps = references.roots(both.union(tops), "jump")
    return roots, {"rounds": rounds + jumps, "updates": updates}


def _alternating(pairs: DataFrame) -> tuple[DataFrame, dict]:
    work: dict = {}
    found = components(pairs, "hi", "lo", work=work)
    return found.select(F.col("id").alias("label"), F.col("component").alias("root")), work


def reduce_labels(pairs: DataFrame, method: str = "alternating", max_rounds: int = 10_000) -> tuple[DataFrame, dict]:
    """((label, root), {rounds, updates}) of distinct (hi, lo) pairs; ``hook`` is the literal minimum hooking, ``single_task`` is for few pairs."""
    if method == "alternating":
        return _alternating(pairs)
    if method == "hook":
        return _hook(pairs, max_rounds)
    if method == "single_task":
        return _single_task(pairs)
    raise ValueError(method)


def random_table(sites: DataFrame, dims: int, seed: int = 7, sweep: int = 0) -> DataFrame:
    """(site_id, axis, u): stored random numbers, the alternative to drawing them where they are used."""
    axes = F.array(*[F.struct(F.lit(a).alias("axis"), u32(seed, sweep, "bond", F.col("site_id"), a).alias("u")) for a in range(1, dims + 1)])
    return sites.select("site_id", F.explode(axes).alias("x")).select("site_id", "x.axis", "x.u")


def generator_quality(spark: SparkSession, n_blocks: int = 64, draws: int = 4096, seed: int = 7) -> DataFrame:
    """(generator, chi_square, correlation, low_bit_period) over the draws of many blocks; 255 is the expected chi-square."""
    kinds = ("counter", "twister", "carry_shift", "carry", "congruent")

    def run(key: tuple, part: pd.DataFrame) -> pd.DataFrame:
        import numpy as np

        kind, out = key[0], []
        for block in part["block"].sort_values().tolist():
            if kind == "counter":
                out.append(generators.counter(seed, 0, "bond", np.arange(block * draws, (block + 1) * draws), 1))
            else:
                out.append(generators.Stream(kind, seed, block, 1 if kind == "congruent" else 256).draw(draws))
        x = np.concatenate(out)
        return pd.DataFrame([(kind, generators.chi_square(x), generators.serial_correlation(x), generators.low_bit_period(out[0]))], columns=["generator", "chi_square", "correlation", "low_bit_period"])

    jobs = spark.range(n_blocks).select(F.col("id").alias("block"), F.explode(F.array(*map(F.lit, kinds))).alias("generator"))
    return jobs.groupBy("generator").applyInPandas(run, "generator string, chi_square double, correlation double, low_bit_period int")
