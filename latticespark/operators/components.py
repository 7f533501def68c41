"""Connected components of an edge table by alternating star contractions (label = smallest id of the component)."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from latticespark.runtime import cut


def _large_star(edges: DataFrame) -> DataFrame:
    both = edges.select("hi", "lo").union(edges.select(F.col("lo").alias("hi"), F.col("hi").alias("lo")))
    least = both.groupBy("hi").agg(F.min("lo").alias("m"))
    return (
        both.join(least, "hi")
        .where(F.col("lo") > F.col("hi"))
        .select(F.col("lo").alias("hi"), F.least("hi", "m").alias("lo"))
        .distinct()
    )


def _small_star(edges: DataFrame) -> DataFrame:
    least = edges.groupBy("hi").agg(F.min("lo").alias("m"))
    moved = edges.join(least, "hi").where(F.col("lo") != F.col("m")).select(F.col("lo").alias("hi"), F.col("m").alias("lo"))
    return moved.union(least.select("hi", F.col("m").alias("lo"))).distinct()


def _state(edges: DataFrame) -> tuple:
    return tuple(edges.agg(F.count("*"), F.bit_xor(F.xxhash64("hi", "lo")), F.sum(F.col("lo").cast("decimal(38,0)"))).first())


def components(edges: DataFrame, a: str, b: str, max_rounds: int = 100, work: dict | None = None) -> DataFrame:
    """(id, component) for every id that occurs in an edge; self-loops and repeated edges are allowed, null ends are ignored.

    Every round contracts all stars at once; minima are combined on the map side, so that a hub of any degree costs one row a
    task in the aggregation. The state is one edge per non-root vertex at the end, each pointing at its root. ``work``, where given, takes the
    number of rounds and of edges that were new after a round.
    """
    e = edges.where(F.col(a).isNotNull() & F.col(b).isNotNull())
    own = e.where(F.col(a) == F.col(b)).select(F.col(a).alias("id"))
    state = cut(e.where(F.col(a) != F.col(b)).select(F.greatest(a, b).alias("hi"), F.least(a, b).alias("lo")).distinct())
    before = _state(state)
    rounds = updates = 0
    for _ in range(max_rounds):
        step = cut(_small_star(_large_star(state)))
        rounds += 1
        if work is not None:
            updates += step.join(state, ["hi", "lo"], "left_anti").count()
            work |= {"rounds": rounds, "updates": updates}
        state = step
        after = _state(state)
        if after == before:
            break
        before = after
    else:
        raise RuntimeError("components did not settle; raise max_rounds")
    roots = state.select(F.col("lo").alias("id")).union(own).distinct().select("id", F.col("id").alias("component"))
    leaves = state.select(F.col("hi").alias("id"), F.col("lo").alias("component"))
    return leaves.union(roots.join(leaves, "id", "left_anti"))
