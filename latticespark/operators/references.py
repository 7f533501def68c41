"""Reference tables (label, parent) with parent <= label: one round of minimum hooking, and three ways to find every root."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from latticespark.runtime import cut


def hook_min(pairs: DataFrame) -> DataFrame:
    """One round over distinct (hi, lo): each hi keeps its smallest lo, and its other lows are paired with that one."""
    least = pairs.groupBy("hi").agg(F.min("lo").alias("m"))
    kept = least.select("hi", F.col("m").alias("lo"))
    moved = pairs.join(least, "hi").where("lo <> m").select(F.col("lo").alias("hi"), F.col("m").alias("lo"))
    return kept.union(moved).distinct()


def nearest_parent(sites: DataFrame, bonds: DataFrame) -> DataFrame:
    """(label, parent): every site refers to the smallest of itself and the sites it has a bond with."""
    both = bonds.select(F.col("src").alias("label"), F.col("dst").alias("o")).union(bonds.select("dst", "src"))
    least = both.groupBy("label").agg(F.min("o").alias("m"))
    return sites.select(F.col("site_id").alias("label")).join(least, "label", "left").select("label", F.least("label", "m").alias("parent"))


def roots(refs: DataFrame, method: str = "jump", max_rounds: int = 10_000) -> tuple[DataFrame, int]:
    """(label, root) and the number of rounds.

    ``jump`` replaces every parent by its parent's parent; ``chase`` follows one reference of the original table a round;
    ``chase_compress`` follows one, then what the followed label already knows.
    """
    if method not in ("jump", "chase", "chase_compress"):
        raise ValueError(method)
    first = cut(refs.select("label", "parent"))
    state, rounds = first, 0
    look = lambda t: t.select(F.col("label").alias("parent"), F.col("parent").alias("next"))
    while rounds < max_rounds:
        rounds += 1
        step = state.join(look(state if method == "jump" else first), "parent")
        if method == "chase_compress":
            step = step.select("label", F.col("parent").alias("old"), F.col("next").alias("parent")).join(look(state), "parent").select("label", F.col("old").alias("parent"), "next")
        step = cut(step.select("label", F.col("next").alias("parent"), (F.col("next") < F.col("parent")).alias("moved")))
        state = step.select("label", "parent")
        if step.where("moved").isEmpty():
            return state.withColumnRenamed("parent", "root"), rounds
    raise RuntimeError("references did not settle")


def compact(labels: DataFrame, top: int, stride: int, part: int = 4096) -> DataFrame:
    """(site_id, slice_id, label, compact): roots numbered densely in order of slice and site id, members by their root.

    A slice holds ``top`` layers of ``stride`` sites. Roots are numbered within runs of ``part`` ids, whose offsets come from prefix
    sums over runs inside a slice and over slices, so that no task orders more than a slice's runs.
    """
    width = top * stride
    found = labels.where("site_id = label").select("label", F.expr(f"label div {width}").alias("slice_id"), F.expr(f"label % {width} div {part}").alias("part"))
    inside = found.withColumn("rank", F.row_number().over(Window.partitionBy("slice_id", "part").orderBy("label")) - 1)
    counts = found.groupBy("slice_id", "part").agg(F.count("*").alias("n"))
    before = counts.withColumn("before", F.coalesce(F.sum("n").over(Window.partitionBy("slice_id").orderBy("part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))
    numbers = inside.join(before.drop("n"), ["slice_id", "part"]).join(F.broadcast(offsets(labels, top, stride).select("slice_id", "label_offset")), "slice_id")
    numbers = numbers.select("label", (F.col("label_offset") + F.col("before") + F.col("rank")).alias("compact"))
    return labels.join(numbers, "label").select("site_id", F.expr(f"site_id div {width}").alias("slice_id"), "label", "compact")


def offsets(labels: DataFrame, top: int, stride: int) -> DataFrame:
    """(slice_id, label_offset, num_labels): exclusive prefix sum of root counts, one row a slice that owns a root."""
    counts = labels.where("site_id = label").groupBy(F.expr(f"label div {top * stride}").alias("slice_id")).agg(F.count("*").alias("num_labels"))
    before = F.sum("num_labels").over(Window.orderBy("slice_id").rowsBetween(Window.unboundedPreceding, -1))
    return counts.select("slice_id", F.coalesce(before, F.lit(0)).alias("label_offset"), "num_labels")


def owners(compacted: DataFrame, table: DataFrame) -> DataFrame:
    """(site_id, compact, owner): the slice whose range of numbers holds a compact label; the table has one row a slice."""
    t = F.broadcast(table.select(F.col("slice_id").alias("owner"), "label_offset", "num_labels"))
    at = (F.col("compact") >= F.col("label_offset")) & (F.col("compact") < F.col("label_offset") + F.col("num_labels"))
    return compacted.join(t, at).select("site_id", "compact", "owner")


def pack_label(label, flipped, width: int = 31):
    """Label in the low ``width`` bits, flip flag above them."""
    return label + F.when(flipped, F.lit(2**width)).otherwise(F.lit(0)).cast("long")
