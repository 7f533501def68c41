"""Exact references, estimates and their errors: enumeration, the finite torus, the energy series and its autocorrelation."""

from __future__ import annotations

import math

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from latticespark.operators.lattice import LatticeSpec
from latticespark.runtime import cut

ENUMERATION_BITS = 24


def _state_energy(spec: LatticeSpec) -> Column:
    """Energy of the state whose bits are the column ``id``."""
    n = spec.sites
    unlike: Column = F.lit(0)
    for i in range(n):
        for axis, extent in enumerate(spec.extents, 1):
            s = spec.stride(axis)
            j = i + (s if i // s % extent < extent - 1 else -(extent - 1) * s)
            unlike = unlike + F.expr(f"((id >> {i}) ^ (id >> {j})) & 1")
    return (2 * unlike - len(spec.extents) * n).cast("long")


def state_counts(spark: SparkSession, spec: LatticeSpec) -> DataFrame:
    """(energy, n_states) over all 2**N spin states; a state is the bits of one integer."""
    n = spec.sites
    if n > ENUMERATION_BITS:
        raise ValueError(f"{n} sites are too many to enumerate")
    return spark.range(2**n).select(_state_energy(spec).alias("energy")).groupBy("energy").agg(F.count("*").alias("n_states"))


def seen_counts(sites: DataFrame, spec: LatticeSpec) -> DataFrame:
    """(energy, n_seen): states of the lattice that follow each other in a series of spins, N sites each; sites that fill no state are left over."""
    n = spec.sites
    bit = F.when(F.col("spin") > 0, F.expr(f"shiftleft(1L, CAST(site_id % {n} AS int))")).otherwise(0)
    states = sites.groupBy(F.expr(f"site_id div {n}").alias("state")).agg(F.sum(bit).alias("id"), F.count("*").alias("held")).where(F.col("held") == n)
    return states.select(_state_energy(spec).alias("energy")).groupBy("energy").agg(F.count("*").alias("n_seen"))


def thermal(counts: DataFrame, beta: float, sites: int) -> DataFrame:
    """One row (mean_e, cv) per site at ``beta``; weights are taken relative to the ground state, so that none overflows."""
    low = counts.agg(F.min("energy").alias("low"))
    w = F.col("n_states") * F.exp(-beta * (F.col("energy") - F.col("low")))
    sums = counts.join(F.broadcast(low), F.lit(True)).agg(F.sum(w).alias("z"), F.sum(w * F.col("energy")).alias("e"), F.sum(w * F.col("energy") * F.col("energy")).alias("ee"))
    mean = F.col("e") / F.col("z")
    return sums.select((mean / sites).alias("mean_e"), ((F.col("ee") / F.col("z") - mean * mean) * beta * beta / sites).alias("cv"))


def exact_torus(n: int, m: int, k: float) -> tuple[float, float]:
    """Energy and specific heat per site of the n x m torus at coupling ``k``, from the closed finite-lattice partition function.

    The four terms are held as logarithms with their first and second derivatives; the one factor that vanishes at the critical
    coupling is kept apart and multiplied in as a plain number.
    """
    sh, ch = math.sinh(2 * k), math.cosh(2 * k)
    odd, even = np.arange(1, 2 * n, 2), np.arange(2, 2 * n, 2)

    def gamma(l: np.ndarray) -> tuple:
        c = ch * ch / sh - np.cos(np.pi * l / n)
        c1 = 2 * ch * (2 - ch * ch / sh**2)
        c2 = 4 * sh * (2 - ch * ch / sh**2) - 8 * ch * ch / sh * (1 - ch * ch / sh**2)
        g = np.arccosh(c)
        g1 = c1 / np.sinh(g)
        return g, g1, (c2 - c * g1 * g1) / np.sinh(g)

    def product(g: tuple, sign: int) -> np.ndarray:
        """Logarithm and two derivatives of the product of 2 cosh (sign 1) or 2 sinh (sign -1) of m g / 2."""
        x, x1, x2 = (m / 2 * v for v in g)
        t = np.tanh(x) ** sign
        return np.array([(x + np.log1p(sign * np.exp(-2 * x))).sum(), (t * x1).sum(), (t * x2 + (1 - t * t) * x1 * x1).sum()])

    zero = (2 * k + math.log(math.tanh(k)), 2 + 2 / sh, -4 * ch / sh**2)
    x, x1, x2 = (m / 2 * v for v in zero)
    ends = {1: (2 * math.cosh(x), 2 * math.sinh(x) * x1, 2 * (math.cosh(x) * x1 * x1 + math.sinh(x) * x2)), -1: (2 * math.sinh(x), 2 * math.cosh(x) * x1, 2 * (math.sinh(x) * x1 * x1 + math.cosh(x) * x2))}
    terms = [(product(gamma(odd), s), (1.0, 0.0, 0.0)) for s in (1, -1)] + [(product(gamma(even), s), ends[s]) for s in (1, -1)]
    top = max(t[0][0] for t in terms)
    z = z1 = z2 = 0.0
    for (log, d1, d2), (f, f1, f2) in terms:
        w = math.exp(log - top)
        z += w * f
        z1 += w * (d1 * f + f1)
        z2 += w * ((d2 + d1 * d1) * f + 2 * d1 * f1 + f2)
    pre1, pre2 = n * m * ch / sh, -2 * n * m / sh**2
    first, second = pre1 + z1 / z, pre2 + z2 / z - (z1 / z) ** 2
    return -first / (n * m), k * k * second / (n * m)


def numbered(rows: DataFrame, *order: str) -> DataFrame:
    """``rows`` with ``at`` = 0, 1, ... in a total order, by a range sort and one offset a partition (no single-task window)."""
    part = F.shiftright(F.col("at_raw"), 33)
    held = cut(rows.orderBy(*order).withColumn("at_raw", F.monotonically_increasing_id()))
    sizes = held.groupBy(part.alias("p")).agg(F.count("*").alias("n"))  # one row a partition
    before = F.coalesce(F.sum("n").over(Window.orderBy("p").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    offsets = sizes.select("p", before.alias("before"))
    low = F.col("at_raw").bitwiseAND(2**33 - 1)
    return held.join(F.broadcast(offsets), part == F.col("p")).withColumn("at", low + F.col("before")).drop("at_raw", "p", "before")


def lag_sums(series: DataFrame, value: str, max_lag: int, block: int = 8192) -> DataFrame:
    """(lag, n_pairs, s_both, s_first, s_second): sums over pairs ``at``, ``at + lag`` of a column; exact for integers.

    Rows are dealt in blocks of the index with a halo of ``max_lag`` rows from the next block, so that one window per block holds every pair. All
    lags are summed side by side in one aggregate, and only the one row of sums is turned into a row per lag.
    """
    block = max(block, max_lag + 1)
    mine = F.expr(f"at div {block}")
    own = series.select("at", F.col(value).alias("v"), mine.alias("b"), F.lit(True).alias("own"))
    halo = series.where((F.col("at") % block < max_lag) & (F.col("at") >= block)).select("at", F.col(value).alias("v"), (mine - 1).alias("b"), F.lit(False).alias("own"))
    w = Window.partitionBy("b").orderBy("at")
    lags = range(max_lag + 1)
    later = own.union(halo).select("v", "own", *[F.lead("v", t).over(w).alias(f"o{t}") for t in lags]).where("own")
    both = lambda t: F.col(f"o{t}").isNotNull()
    sums = later.agg(*[f.alias(f"{n}{t}") for t in lags for n, f in (("n", F.count(f"o{t}")), ("b", F.sum(F.col("v") * F.col(f"o{t}"))), ("f", F.sum(F.when(both(t), F.col("v")))), ("s", F.sum(f"o{t}")))])
    rows = F.array(*[F.struct(F.lit(t).alias("lag"), F.col(f"n{t}").alias("n_pairs"), F.col(f"b{t}").alias("s_both"), F.col(f"f{t}").alias("s_first"), F.col(f"s{t}").alias("s_second")) for t in lags])
    return sums.select(F.explode(rows).alias("x")).select("x.*").where("n_pairs > 0")


def autocovariance(series: DataFrame, value: str, max_lag: int) -> DataFrame:
    """(lag, gamma) about the mean of the whole series; a constant series gives zeros, an empty one no rows."""
    s = cut(lag_sums(series, value, max_lag))
    mean = F.broadcast(s.where("lag = 0").select((F.col("s_first") / F.col("n_pairs")).alias("m")))
    gamma = (F.col("s_both") - F.col("m") * (F.col("s_first") + F.col("s_second"))) / F.col("n_pairs") + F.col("m") * F.col("m")
    return s.join(mean, F.lit(True)).select("lag", gamma.alias("gamma"), "n_pairs")


def integrated_time(covariance: DataFrame, factor: float = 1.5) -> DataFrame:
    """One row (tau_int, window, err): the first window of at least ``factor`` times its own tau_int; no row if max_lag is too small."""
    w = Window.orderBy("lag")  # max_lag + 1 rows
    zero = F.first("gamma").over(w)
    rows = covariance.withColumn("g0", zero).withColumn("n", F.first("n_pairs").over(w)).where("g0 > 0")
    tau = F.sum(F.when(F.col("lag") == 0, F.lit(0.5)).otherwise(F.col("gamma") / F.col("g0"))).over(w)
    ends = rows.withColumn("tau_int", tau).where((F.col("lag") > 0) & (F.col("lag") >= factor * F.col("tau_int")))
    return ends.orderBy("lag").limit(1).select("tau_int", F.col("lag").alias("window"), F.sqrt(2 * F.greatest(F.col("tau_int"), F.lit(0.0)) * F.col("g0") / F.col("n")).alias("err"))


def estimates(series: DataFrame, value: str, sites: int, beta: float) -> DataFrame:
    """One row (mean_e, cv) per site from an integer energy series; the sums are exact."""
    v = F.col(value).cast("decimal(19,0)")
    sums = series.agg(F.count(value).alias("n"), F.sum(v).alias("s"), F.sum((v * v).cast("decimal(38,0)")).alias("q"))
    n, s, q = (F.col(c).cast("double") for c in ("n", "s", "q"))
    return sums.select((s / n / sites).alias("mean_e"), ((q / n - s / n * (s / n)) * beta * beta / sites).alias("cv"))


def agreement(estimate: Column, error: Column, exact: Column) -> Column:
    """Distance from the exact value in error bars."""
    return F.abs(estimate - exact) / error


def reference_units_3d(energy: Column, cv: Column, beta: float) -> tuple[Column, Column]:
    """Energy and specific heat per bond and without the temperature's square, as the three-dimensional literature gives them."""
    return energy / 3, cv / (beta * beta) / 3


def derived_error(series: DataFrame, value: str, max_lag: int, scale: float = 1.0) -> DataFrame:
    """Error of the variance of ``value`` (a specific heat up to ``scale``): one row (tau_int, window, err).

    The variance's gradient in the first two moments projects each row on (v - mean)**2, and the projected series is treated as any other.
    """
    mean = series.agg((F.sum(value) / F.count(value)).alias("m")).first().m
    y = cut(series.select("at", ((F.col(value) - mean) * (F.col(value) - mean) * scale).alias("y")))
    centre = y.agg((F.sum("y") / F.count("y")).alias("m")).first().m
    s = lag_sums(y.select("at", (F.col("y") - centre).alias("y")), "y", max_lag)
    return integrated_time(s.select("lag", (F.col("s_both") / F.col("n_pairs")).alias("gamma"), "n_pairs"))


def windowed_error(x: np.ndarray, factor: float = 6.0) -> tuple[float, float] | tuple[None, None]:
    """(tau_int, error of the mean) of equally long replicas, one a row, about their common mean; the first window of at least ``factor`` times its own
    tau_int ends the sum. None where the replicas are too short for any window."""
    x = x - x.mean()
    g0, tau = float((x * x).mean()), 0.5
    if g0 <= 0:
        return tau, 0.0
    for w in range(1, x.shape[1]):
        tau += float((x[:, w:] * x[:, :-w]).mean()) / g0
        if w >= factor * tau:
            return tau, math.sqrt(2 * max(tau, 0.0) * g0 / x.size)
    return None, None


def replica_errors(series: DataFrame, factor: float = 6.0) -> DataFrame:
    """(run, tau, err, var_tau, var_err): integrated times and errors of the mean and of the variance of ``energy`` over a run's replicas.

    The variance is projected on its gradient as in ``derived_error``. A run's energies must fit one task.
    """

    def one(key: tuple, part: pd.DataFrame) -> pd.DataFrame:
        x = part.sort_values(["replica", "sweep"])["energy"].to_numpy(float).reshape(part["replica"].nunique(), -1)
        return pd.DataFrame([(key[0], *windowed_error(x, factor), *windowed_error((x - x.mean()) ** 2, factor))], columns=["run", "tau", "err", "var_tau", "var_err"])

    return series.groupBy("run").applyInPandas(one, "run string, tau double, err double, var_tau double, var_err double")


def digits(estimate: Column, exact: Column) -> Column:
    """Decimal places to which an estimate agrees; null where it equals the exact value."""
    return F.floor(-F.log10(F.nullif(F.abs(estimate - exact), F.lit(0.0)))).cast("int")


def finite_size_table(runs: DataFrame) -> DataFrame:
    """(extent, cv, growth): the specific heat by extent and its increase from the extent before; ``runs`` has one row an extent."""
    return runs.select("extent", "cv", (F.col("cv") - F.lag("cv").over(Window.orderBy("extent"))).alias("growth"))
