"""Given tables read as periodic lattices: dense keys, constant spin thresholds, extents by row count (fastest axis first)."""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from latticespark.operators.lattice import LatticeSpec


@dataclass(frozen=True)
class Fixture:
    table: str
    key: str
    up: str
    extents: dict[int, tuple[int, ...]]
    threshold: int


# Thresholds floor(p_add * 2**32) at the two critical couplings.
T2D, T3D = 2515933592, 1537990154

FIXTURES = {
    "events_2d": Fixture("events", "event_id", "value >= 35", {1000: (50, 20), 10000: (100, 100), 100000: (400, 250)}, T2D),
    "events_3d": Fixture("events", "event_id", "value >= 35", {1000: (10, 10, 10), 10000: (50, 20, 10), 100000: (50, 50, 40)}, T3D),
    "orders_2d": Fixture("orders", "o_orderkey", "o_totalprice >= 250000", {1500: (50, 30), 15000: (150, 100), 150000: (500, 300)}, T2D),
    "customer_3d": Fixture("customer", "c_custkey", "c_acctbal >= 4300", {150: (6, 5, 5), 1500: (15, 10, 10), 15000: (30, 25, 20)}, T3D),
    "part_3d": Fixture("part", "p_partkey", "p_size >= 26", {200: (10, 5, 4), 2000: (20, 10, 10), 20000: (40, 25, 20)}, T3D),
    "supplier_2d": Fixture("supplier", "s_suppkey", "s_acctbal >= 4300", {10: (5, 2), 100: (10, 10), 1000: (40, 25)}, T2D),
    "nation_2d": Fixture("nation", "n_nationkey", "n_regionkey % 2 = 0", {25: (5, 5)}, T2D),
    "embeddings_2d": Fixture("embeddings", "vec_id", "embedding[pos] > 0", {32000: (64, 500), 128000: (64, 2000)}, T2D),
}


def extents_of(sites: int, dims: int) -> tuple[int, ...]:
    """Extents for any number of sites, as near to a square or cube as its divisors allow, longest axis first."""
    if dims == 1:
        return (sites,)
    side = max(d for d in range(1, math.isqrt(sites) + 1 if dims == 2 else round(sites ** (1 / 3)) + 2) if sites % d == 0 and d**dims <= sites)
    return tuple(sorted((*extents_of(sites // side, dims - 1), side), reverse=True))


def spec_of(name: str, sites: int) -> LatticeSpec:
    """The lattice of a fixture: fixed extents for the given sizes, any other row count by ``extents_of``."""
    known = FIXTURES[name].extents
    if name == "embeddings_2d":
        return LatticeSpec((64, sites // 64))
    return LatticeSpec(known.get(sites) or extents_of(sites, len(next(iter(known.values())))))


def load(spark: SparkSession, sf_dir: str, name: str) -> tuple[DataFrame, LatticeSpec]:
    """(site_id, spin) and the lattice. One aggregate over the key column checks that it runs from 0 without gaps, repeats or nulls."""
    f = FIXTURES[name]
    rows = spark.read.parquet(f"{sf_dir}/{f.table}.parquet")
    k = F.col(f.key).cast("decimal(19,0)")
    r = rows.agg(F.count("*").alias("n"), F.count(f.key).alias("held"), F.min(f.key).alias("lo"), F.max(f.key).alias("hi"), F.sum(k).alias("s"), F.sum((k * k).cast("decimal(38,0)")).alias("q")).first()
    n = r.n
    # first and second moments of 0..n-1; a repeat with a gap changes one of them
    if not n or r.held != n or r.lo != 0 or r.hi != n - 1 or r.s != n * (n - 1) // 2 or r.q != (n - 1) * n * (2 * n - 1) // 6:
        raise ValueError(f"{name}: the key must be dense, unique and not null, and the table not empty")
    if name == "embeddings_2d":
        up = F.when(F.col("x") > 0, 1).otherwise(-1)
        sites = rows.select(f.key, F.posexplode("embedding").alias("pos", "x")).select((F.col(f.key) * 64 + F.col("pos")).alias("site_id"), up.alias("spin"))
        return sites, spec_of(name, n * 64)
    return rows.select(F.col(f.key).cast("long").alias("site_id"), F.when(F.expr(f.up), 1).otherwise(-1).alias("spin")), spec_of(name, n)
