"""Cluster labels of a bond table: three-step (blocks, border reduction, lookup), and the methods it is compared with.

All give (site_id, label) with label = smallest site id of the cluster.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from latticespark.operators.components import components
from latticespark.operators.lattice import LatticeSpec
from latticespark.runtime import cut


def _label_block(compress: bool):
    def run(key: tuple, part: pd.DataFrame) -> pd.DataFrame:
        sites = np.sort(part["site_id"].to_numpy())
        held = part[part["inner"].notna()]
        n = held["inner"].map(len).to_numpy()
        a = np.searchsorted(sites, np.repeat(held["site_id"].to_numpy(), n))
        b = np.searchsorted(sites, np.concatenate([np.empty(0, np.int64), *held["inner"]]))
        label, passes = lower_ends(len(sites), a, b, compress)
        return pd.DataFrame({"site_id": sites, "block_id": int(key[0]), "label": sites[label], "passes": passes})

    return run


def lower_ends(n: int, a: np.ndarray, b: np.ndarray, compress: bool = False) -> tuple[np.ndarray, int]:
    """Labels by place, by taking the smaller label over each bond a-b until nothing changes, and the number of passes."""
    label, passes = np.arange(n), 0
    while True:
        before = label.copy()
        low = np.minimum(label[a], label[b])
        np.minimum.at(label, a, low)
        np.minimum.at(label, b, low)
        if compress:
            label = label[label]
        passes += 1
        if (label == before).all():
            return label, passes


def self_label(sites: np.ndarray, a: np.ndarray, b: np.ndarray, compress: bool = False) -> tuple[np.ndarray, int]:
    """Labels as ids and the number of passes, for ids in any order; ``a`` and ``b`` are places in ``sites``."""
    order = np.argsort(sites, kind="stable")
    rank = np.empty_like(order)
    rank[order] = np.arange(len(sites))
    label, passes = lower_ends(len(sites), rank[a], rank[b], compress)
    return sites[order[label[rank]]], passes


def block_labels(sites: DataFrame, bonds: DataFrame, spec: LatticeSpec, shape: tuple[int, ...], compress: bool = False) -> DataFrame:
    """(site_id, block_id, label, passes): labels by bonds inside each block only; a block is one bounded kernel call."""
    owner = sites.select("site_id", spec.block(shape).alias("block_id"))
    inner = bonds.where(spec.block(shape, "src") == spec.block(shape, "dst"))  # blocks are arithmetic on the ids
    held = inner.groupBy(F.col("src").alias("site_id")).agg(F.collect_list("dst").alias("inner"))
    return owner.join(held, "site_id", "left").groupBy("block_id").applyInPandas(_label_block(compress), "site_id long, block_id long, label long, passes int")


def border_pairs(bonds: DataFrame, blocks: DataFrame) -> DataFrame:
    """Distinct (hi, lo) pairs of block labels that a bond over a border joins."""
    x = blocks.select(F.col("site_id").alias("src"), F.col("label").alias("ls"), F.col("block_id").alias("bs"))
    y = blocks.select(F.col("site_id").alias("dst"), F.col("label").alias("ld"), F.col("block_id").alias("bd"))
    over = bonds.join(x, "src").join(y, "dst").where("bs <> bd and ls <> ld")
    return over.select(F.greatest("ls", "ld").alias("hi"), F.least("ls", "ld").alias("lo")).distinct()


def three_step(sites: DataFrame, bonds: DataFrame, spec: LatticeSpec, shape: tuple[int, ...], compress: bool = False) -> DataFrame:
    blocks = cut(block_labels(sites, bonds, spec, shape, compress))
    roots = components(border_pairs(bonds, blocks), "hi", "lo").withColumnRenamed("id", "label")
    return blocks.join(roots, "label", "left").select("site_id", F.coalesce("component", "label").alias("label"))


def wavefront(sites: DataFrame, bonds: DataFrame, max_rounds: int = 10_000) -> DataFrame:
    """Baseline: the front, the sites whose label has just fallen, offers it over its bonds; the sites that take it are the next front.

    Only the front is joined with the bonds, yet a round is needed for every step of the longest path, and all sites' labels are kept up to date.
    """
    both = cut(bonds.select("src", "dst").union(bonds.select("dst", "src")).distinct())
    state = cut(sites.select("site_id", F.col("site_id").alias("label")))
    front = state
    for _ in range(max_rounds):
        offers = both.join(front.withColumnRenamed("site_id", "src"), "src").where("label < dst").groupBy(F.col("dst").alias("site_id")).agg(F.min("label").alias("near"))
        step = cut(state.join(offers, "site_id", "left").select("site_id", F.least("label", "near").alias("label"), F.coalesce(F.col("near") < F.col("label"), F.lit(False)).alias("moved")))
        state, front = step.select("site_id", "label"), step.where("moved").select("site_id", "label")
        if front.isEmpty():
            return state
    raise RuntimeError("labels did not settle")


def _union_find(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    up: dict = {}

    def root(x):
        while up.setdefault(x, x) != x:
            up[x] = up[up[x]]
            x = up[x]
        return x

    for part in parts:
        for a, b in zip(part["src"].tolist(), part["dst"].tolist()):
            x, y = sorted((root(a), root(b)))
            up[y] = x
    yield pd.DataFrame([(x, root(x)) for x in up], columns=["site_id", "found"]).astype("int64")


def _breadth_first(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    near: dict = {}
    for part in parts:
        for a, b in zip(part["src"].tolist(), part["dst"].tolist()):
            near.setdefault(a, []).append(b)
            near.setdefault(b, []).append(a)
    out: dict = {}
    for start in sorted(near):
        queue = [] if start in out else [start]
        for x in queue:
            if x not in out:
                out[x] = start
                queue += near[x]
    yield pd.DataFrame(list(out.items()), columns=["site_id", "found"]).astype("int64")


def serial(sites: DataFrame, bonds: DataFrame, method: str) -> DataFrame:
    """The serial baselines, by definition in one task: ``union_find`` or ``breadth_first``. Only for comparison on small lattices."""
    kernel = {"union_find": _union_find, "breadth_first": _breadth_first}[method]
    found = bonds.select("src", "dst").coalesce(1).mapInPandas(kernel, "site_id long, found long")
    return sites.join(found, "site_id", "left").select("site_id", F.coalesce("found", "site_id").alias("label"))
