"""Site form of a periodic lattice: one row per site, neighbours by id arithmetic, counter-based random numbers.

Extents are written fastest axis first. A site owns the bond to its +1 neighbour along each axis, wrapped; an extent of two
therefore has two bonds between the same sites.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

CRITICAL_2D = math.log(1 + math.sqrt(2)) / 2
CRITICAL_3D = 0.22165455


def add_threshold(beta: float, coupling: float = 1.0) -> int:
    """Integer form of the bond probability 1 - exp(-2 J beta): a bond is kept where a 32-bit uniform is below it."""
    return math.floor(-math.expm1(-2 * coupling * beta) * 2**32)


@dataclass(frozen=True)
class LatticeSpec:
    extents: tuple[int, ...]

    def __post_init__(self) -> None:
        if not self.extents or min(self.extents) < 1:
            raise ValueError("extents must be positive")

    @property
    def sites(self) -> int:
        return math.prod(self.extents)

    def stride(self, axis: int) -> int:
        return math.prod(self.extents[: axis - 1])

    def coord(self, axis: int, site: str = "site_id") -> Column:
        return F.expr(f"pmod({site} div {self.stride(axis)}, {self.extents[axis - 1]})")

    def neighbour(self, axis: int, site: str = "site_id") -> Column:
        n, s = self.extents[axis - 1], self.stride(axis)
        return F.col(site) + F.when(self.coord(axis, site) == n - 1, -(n - 1) * s).otherwise(s)

    def block(self, shape: tuple[int, ...], site: str = "site_id") -> Column:
        """Row-major number of the block of ``shape`` (fastest axis first) that holds a site; edge blocks may be ragged."""
        out, width = F.lit(0).cast("long"), 1
        for a, b in enumerate(shape, 1):
            out = out + F.floor(self.coord(a, site) / b) * width
            width *= -(-self.extents[a - 1] // b)
        return out


def u32(seed: int, sweep: int, purpose: str, site: Column, axis: int) -> Column:
    """Uniform 32-bit integer, a pure function of its arguments (first eight hex digits of an md5)."""
    text = F.concat(F.lit(f"{seed}:{sweep}:{purpose}:"), site.cast("string"), F.lit(f":{axis}"))
    return F.conv(F.substring(F.md5(text), 1, 8), 16, 10).cast("long")


def pairs(sites: DataFrame, spec: LatticeSpec) -> DataFrame:
    """(src, dst, axis, s, t): every owned neighbour pair with both spins; one equi-join on the neighbour's id for all axes."""
    axes = F.array(*[F.struct(F.lit(a).alias("axis"), spec.neighbour(a).alias("dst")) for a in range(1, len(spec.extents) + 1)])
    own = sites.select(F.col("site_id").alias("src"), F.col("spin").alias("s"), F.explode(axes).alias("n"))
    other = sites.select(F.col("site_id").alias("dst"), F.col("spin").alias("t"))
    return own.select("src", "s", "n.axis", "n.dst").join(other, "dst").select("src", "dst", "axis", "s", "t")


def bonds(sites: DataFrame, spec: LatticeSpec, threshold: int, seed: int = 7, sweep: int = 0) -> DataFrame:
    """(src, dst, axis) of the aligned pairs whose random number is below the threshold."""
    draw = F.lit(None).cast("long")
    for a in range(len(spec.extents), 0, -1):
        draw = F.when(F.col("axis") == a, u32(seed, sweep, "bond", F.col("src"), a)).otherwise(draw)
    return pairs(sites, spec).where("s = t").where(draw < threshold).select("src", "dst", "axis")


def flip(sites: DataFrame, labels: DataFrame, seed: int = 7, sweep: int = 0) -> DataFrame:
    """(site_id, spin, label): clusters whose coin is below 2**31 are turned; the coin depends on the root only."""
    coin = u32(seed, sweep, "coin", F.col("label"), 0) < 2**31
    return sites.join(labels, "site_id").select("site_id", F.when(coin, -F.col("spin")).otherwise(F.col("spin")).cast("int").alias("spin"), "label")


def energy(sites: DataFrame, spec: LatticeSpec, field: int = 0) -> DataFrame:
    """Integer energy: minus the sum over pairs of both spins, plus the field times the sum of spins."""
    e = pairs(sites, spec).agg((-F.coalesce(F.sum(F.col("s") * F.col("t")), F.lit(0))).cast("long").alias("energy"))
    if not field:
        return e
    return e.join(F.broadcast(sites.agg(F.sum("spin").cast("long").alias("m"))), F.lit(True)).select((F.col("energy") + field * F.col("m")).alias("energy"))
