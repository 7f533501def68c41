"""Functions registered for SQL: expressions that the optimiser inlines, one vectorised check, and a table function over block words."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf

EXPRESSIONS = (
    "site_stride(axis INT, extents ARRAY<BIGINT>) RETURNS BIGINT RETURN aggregate(slice(extents, 1, axis - 1), 1L, (acc, x) -> acc * x)",
    "site_coord(id BIGINT, axis INT, extents ARRAY<BIGINT>) RETURNS BIGINT RETURN pmod(id div aggregate(slice(extents, 1, axis - 1), 1L, (acc, x) -> acc * x), extents[axis - 1])",
    "neighbour_id(id BIGINT, axis INT, extents ARRAY<BIGINT>) RETURNS BIGINT RETURN id + aggregate(slice(extents, 1, axis - 1), 1L, (acc, x) -> acc * x) * "
    "if(pmod(id div aggregate(slice(extents, 1, axis - 1), 1L, (acc, x) -> acc * x), extents[axis - 1]) = extents[axis - 1] - 1, 1 - extents[axis - 1], 1L)",
    "block_of(id BIGINT, extents ARRAY<BIGINT>, shape ARRAY<BIGINT>) RETURNS BIGINT RETURN aggregate(sequence(size(extents), 1, -1), 0L, "
    "(acc, a) -> acc * ((extents[a - 1] + shape[a - 1] - 1) div shape[a - 1]) + pmod(id div aggregate(slice(extents, 1, a - 1), 1L, (p, x) -> p * x), extents[a - 1]) div shape[a - 1])",
    "p_add(coupling DOUBLE, beta DOUBLE) RETURNS DOUBLE RETURN -expm1(-2 * coupling * beta)",
    "u32(purpose STRING, site BIGINT, axis INT) RETURNS BIGINT RETURN cast(conv(substring(md5(concat('7:0:', purpose, ':', site, ':', axis)), 1, 8), 16, 10) AS BIGINT)",
    "pack_label(label BIGINT, flipped BOOLEAN) RETURNS BIGINT RETURN label + if(flipped, 2147483648L, 0L)",
    "label_part(packed BIGINT) RETURNS BIGINT RETURN packed & 2147483647L",
    "flag_part(packed BIGINT) RETURNS BOOLEAN RETURN (packed & 2147483648L) <> 0",
)


class BlockBonds:
    """(src, dst, axis) of the bond bits in a block's words; extents and shape are comma-separated."""

    def eval(self, block_id: int, cells: bytes, extents: str, shape: str) -> Iterator[tuple]:
        import numpy as np

        from latticespark.operators.blocks import Layout
        from latticespark.operators.lattice import LatticeSpec

        layout = Layout(LatticeSpec(tuple(map(int, extents.split(",")))), tuple(map(int, shape.split(","))))
        word, sites = np.frombuffer(cells, np.uint8), layout.sites(block_id)
        for axis, (extent, stride) in enumerate(((e, layout.spec.stride(a)) for a, e in enumerate(layout.spec.extents, 1)), 1):
            src = sites[(word >> (axis + 1)) & 1 == 1]
            dst = src + np.where(src // stride % extent == extent - 1, -(extent - 1) * stride, stride)
            yield from ((s, d, axis) for s, d in zip(src.tolist(), dst.tolist()))


class LatticeSites:
    """(site_id, coords) of all sites of a box."""

    def eval(self, extents: str) -> Iterator[tuple]:
        import math

        sizes = list(map(int, extents.split(",")))
        for i in range(math.prod(sizes)):
            at, rest = [], i
            for e in sizes:
                at.append(rest % e)
                rest //= e
            yield i, at


def tau_int(values):
    """Integrated autocorrelation time of a group's series in row order: a grouped aggregate for Arrow batches."""
    import numpy as np

    x = np.asarray(values, float) - np.mean(values)
    g0, tau = float((x * x).mean()), 0.5
    for w in range(1, len(x)):
        if g0 <= 0:
            return 0.5
        tau += float((x[w:] * x[:-w]).mean()) / g0
        if w >= 6 * tau:
            break
    return tau


def register(spark: SparkSession) -> None:
    """Make all functions known to ``spark`` under their names."""
    from pyspark.sql.functions import pandas_udf

    for text in EXPRESSIONS:
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {text}")
    spark.udtf.register("block_bonds", udtf(BlockBonds, returnType="src long, dst long, axis int"))
    spark.udtf.register("lattice_sites", udtf(LatticeSites, returnType="site_id long, coords array<int>"))

    @pandas_udf("double")
    def series_tau(v: pd.Series) -> float:
        return tau_int(v)

    spark.udf.register("series_tau", series_tau)
