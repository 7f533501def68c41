"""Updates of a whole configuration: local checkerboard sweeps, the single-cluster step, and chains of many small replicas."""

from __future__ import annotations

import math

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from latticespark.functions.generators import counter
from latticespark.operators.lattice import LatticeSpec, pairs, u32
from latticespark.runtime import cut


def acceptance(beta: float, dims: int) -> dict[int, int]:
    """32-bit thresholds of exp(-beta dE) for every positive energy change of one spin; other changes are always accepted."""
    return {4 * k: math.floor(math.exp(-4 * beta * k) * 2**32) for k in range(1, dims + 1)}


def parity(spec: LatticeSpec) -> Column:
    total: Column = F.lit(0)
    for axis in range(1, len(spec.extents) + 1):
        total = total + spec.coord(axis)
    return total % 2


def colours(spec: LatticeSpec) -> tuple[Column, int]:
    """(colour of a site, number of colours): no two different neighbours have one colour. Two colours where all extents are even.

    Round an odd axis the last site gets a third colour; the sum over the axes modulo three then still differs between neighbours.
    """
    if all(e % 2 == 0 for e in spec.extents):
        return parity(spec), 2
    total: Column = F.lit(0)
    for axis, e in enumerate(spec.extents, 1):
        x = spec.coord(axis)
        total = total + (F.when(x == e - 1, 2).otherwise(x % 2) if e % 2 and e > 1 else x % 2)
    return total % 3, 3


def half_sweep(sites: DataFrame, spec: LatticeSpec, beta: float, colour: int, seed: int = 7, sweep: int = 0) -> DataFrame:
    """(site_id, spin) after accept-or-reject of every site of one of the lattice's colours, all at once."""
    p = pairs(sites, spec)
    # an axis of extent one pairs a site with itself: its turn does not change that pair, which is no part of the field
    other = lambda c: F.when(F.col("src") == F.col("dst"), 0).otherwise(F.col(c)).alias("o")
    around = p.select(F.col("src").alias("site_id"), other("t")).union(p.select("dst", other("s"))).groupBy("site_id").agg(F.sum("o").alias("field"))
    change = 2 * F.col("spin") * F.col("field")
    draw = u32(seed, sweep, "local", F.col("site_id"), colour)
    taken = change <= 0
    for step, threshold in acceptance(beta, len(spec.extents)).items():
        taken = taken | ((change == step) & (draw < threshold))
    turned = F.when((colours(spec)[0] == colour) & taken, -F.col("spin")).otherwise(F.col("spin"))
    return sites.select("site_id", "spin").join(around, "site_id").select("site_id", turned.cast("int").alias("spin"))


def local_sweep(sites: DataFrame, spec: LatticeSpec, beta: float, seed: int = 7, sweep: int = 0) -> DataFrame:
    """(site_id, spin) after one half sweep for each colour: every site of any lattice is tried once."""
    for colour in range(colours(spec)[1]):
        sites = half_sweep(sites, spec, beta, colour, seed, sweep)
    return sites


def gauge(sites: DataFrame, spec: LatticeSpec) -> DataFrame:
    """(site_id, spin) with every second sublattice turned: maps a negative coupling on even extents to the positive one."""
    if any(e % 2 for e in spec.extents):
        raise ValueError("a periodic lattice has two sublattices only for even extents")
    return sites.select("site_id", F.when(parity(spec) == 0, F.col("spin")).otherwise(-F.col("spin")).cast("int").alias("spin"))


def local_update_serial(sites: DataFrame, spec: LatticeSpec, beta: float, steps: int, seed: int = 7) -> DataFrame:
    """(site_id, spin) after ``steps`` accept-or-reject updates of hashed sites, one after the other: by definition one task, for comparison only."""

    def run(_: tuple, part: pd.DataFrame) -> pd.DataFrame:
        part = part.sort_values("site_id")
        spin = part["spin"].to_numpy().copy()
        at = np.arange(steps)
        site, draw = counter(seed, 0, "seed", at, 0) % np.uint32(spec.sites), counter(seed, 0, "local", at, 0)
        limits = acceptance(beta, len(spec.extents))
        for i, u in zip(site.tolist(), draw.tolist()):
            around = 0
            for axis, e in enumerate(spec.extents, 1):
                s = spec.stride(axis)
                x = i // s % e
                around += spin[i + (s if x < e - 1 else -(e - 1) * s)] + spin[i - (s if x else -(e - 1) * s)]
            change = int(2 * spin[i] * around)
            if change <= 0 or u < limits[change]:
                spin[i] = -spin[i]
        return pd.DataFrame({"site_id": part["site_id"], "spin": spin})

    return sites.select("site_id", "spin").groupBy().applyInPandas(run, "site_id long, spin int")


def single_cluster(sites: DataFrame, bonds: DataFrame, spec: LatticeSpec, seed: int = 7, step: int = 0, max_rounds: int = 100_000) -> DataFrame:
    """(site_id, spin): one cluster is grown from a hashed site by its bonds and turned, always.

    Each round joins the front with the bonds and leaves out what is in the cluster already, so the work follows the cluster, not the lattice.
    """
    both = cut(bonds.select("src", "dst").union(bonds.select(F.col("dst").alias("src"), F.col("src").alias("dst"))))
    front = cut(sites.sparkSession.range(1).select((u32(seed, step, "seed", F.lit(0), 0) % spec.sites).alias("site_id")))
    grown = front
    for _ in range(max_rounds):
        front = cut(both.join(front.withColumnRenamed("site_id", "src"), "src").select(F.col("dst").alias("site_id")).distinct().join(grown, "site_id", "left_anti"))
        if front.isEmpty():
            break
        grown = cut(grown.union(front))
    else:
        raise RuntimeError("the cluster did not stop growing")
    turned = sites.join(grown.withColumn("grown", F.lit(True)), "site_id", "left")
    return turned.select("site_id", F.when(F.col("grown"), -F.col("spin")).otherwise(F.col("spin")).cast("int").alias("spin"))


GENERATORS = {"mt19937": np.random.MT19937, "pcg64": np.random.PCG64, "philox": np.random.Philox}


def _label(same: np.ndarray, near: np.ndarray) -> np.ndarray:
    """Smallest id of each cluster; ``same[a, i]`` tells whether site i is bonded to ``near[a, i]``."""
    lab = np.arange(near.shape[1])
    ends = [(np.flatnonzero(k), n[k]) for k, n in zip(same, near)]
    while True:
        before = lab.copy()
        for a, b in ends:
            low = np.minimum(lab[a], lab[b])
            np.minimum.at(lab, lab[a], low)
            np.minimum.at(lab, lab[b], low)
            np.minimum.at(lab, a, low)
            np.minimum.at(lab, b, low)
        lab = lab[lab]
        if (lab == before).all():
            return lab


def chain(spec: LatticeSpec, beta: float, sweeps: int, warm: int, method: str, seed: int, replica: int, generator: str = "mt19937", start: np.ndarray | None = None) -> np.ndarray:
    """Energies of one replica after each kept sweep; ``method`` is multi_cluster, single_cluster or local. Without ``start`` it starts cold."""
    rng = np.random.Generator(GENERATORS[generator](np.random.SeedSequence([seed, replica])))
    n, d = spec.sites, len(spec.extents)
    site = np.arange(n)
    near = np.empty((d, n), np.int64)
    colour = np.zeros(n, np.int64)
    for a, e in enumerate(spec.extents):
        s = spec.stride(a + 1)
        x = site // s % e
        near[a] = np.where(x == e - 1, site - (e - 1) * s, site + s)
        colour += x
    back = np.argsort(near, axis=1)
    spin = np.ones(n, np.int64) if start is None else start.astype(np.int64)
    keep = -math.expm1(-2 * beta)
    out = np.empty(sweeps, np.int64)
    for k in range(-warm, sweeps):
        if method == "local":
            for c in (0, 1):
                change = 2 * spin * (spin[near].sum(0) + spin[back].sum(0))
                spin = np.where((colour % 2 == c) & (rng.random(n) < np.exp(-beta * np.maximum(change, 0))), -spin, spin)
        else:
            root = _label((spin == spin[near]) & (rng.random((d, n)) < keep), near)
            turn = rng.random(n) < 0.5 if method == "multi_cluster" else site == root[rng.integers(n)]
            spin = np.where(turn[root], -spin, spin)
        if k >= 0:
            out[k] = -(spin * spin[near]).sum()
    return out


def block_spins(sites: DataFrame, sizes: list[int], replicas: int) -> DataFrame:
    """(sites, replica, site, spin): starts of small lattices from all rows of a large one, for each of ``sizes`` and each replica.

    Row i counts for place i modulo ``replicas * size``, whose spin is the sign of the sum over its rows (up, where that is 0 or has no rows).
    """
    at = F.pmod("site_id", F.col("sites") * replicas)
    each = sites.select("spin", "site_id", F.explode(F.array(*[F.lit(n) for n in sorted(set(sizes))])).alias("sites"))
    summed = each.groupBy("sites", at.alias("place")).agg(F.sum("spin").alias("total"))
    grid = sites.sparkSession.createDataFrame([(n,) for n in sorted(set(sizes))], "sites int").select("sites", F.explode(F.sequence(F.lit(0).cast("long"), (F.col("sites") * replicas - 1).cast("long"))).alias("place"))
    spin = F.when(F.coalesce("total", F.lit(0)) < 0, -1).otherwise(1)
    return grid.join(summed, ["sites", "place"], "left").select("sites", F.floor(F.col("place") / F.col("sites")).cast("int").alias("replica"), F.pmod("place", "sites").cast("int").alias("site"), spin.alias("spin"))


def replica_series(spark: SparkSession, runs: list[tuple], sweeps: int | dict[str, int], warm: int | dict[str, int], replicas: int, seed: int = 7, generator: str = "mt19937", starts: DataFrame | None = None) -> DataFrame:
    """(run, replica, sweep, energy) of ``runs`` = (name, extents, beta, method); every replica has its own generator, and there are as many tasks as replicas.

    For lattices that fit one task; larger ones go through the site form. The stream depends on (seed, replica) only, so a rerun task gives the same rows.
    ``starts`` has the first spins as ``block_spins`` gives them. ``sweeps`` and ``warm`` hold for all runs or are given by name.
    """
    of = lambda v, name: v[name] if isinstance(v, dict) else v
    spec_of = {name: (LatticeSpec(tuple(extents)), beta, method, of(sweeps, name), of(warm, name)) for name, extents, beta, method in runs}
    for spec, _, method, _, _ in spec_of.values():
        if method == "local" and any(e % 2 for e in spec.extents):
            raise ValueError("a periodic checkerboard needs even extents")

    def run(key: tuple, part: pd.DataFrame) -> pd.DataFrame:
        spec, beta, method, keep, before = spec_of[key[0]]
        energy = chain(spec, beta, keep, before, method, seed, int(key[1]), generator, part.sort_values("site")["spin"].to_numpy() if "spin" in part else None)
        return pd.DataFrame({"run": key[0], "replica": int(key[1]), "sweep": np.arange(keep), "energy": energy})

    jobs = spark.createDataFrame([(name, s[0].sites) for name, s in spec_of.items()], "run string, sites int").withColumn("replica", F.explode(F.sequence(F.lit(0), F.lit(replicas - 1))))
    if starts is not None:
        jobs = starts.join(F.broadcast(jobs), ["sites", "replica"])  # one row a run and replica
    # a given number of partitions is not merged for being small: the rows are few, the work on them is not
    return jobs.repartition(len(runs) * replicas, "run", "replica").groupBy("run", "replica").applyInPandas(run, "run string, replica int, sweep long, energy long")
