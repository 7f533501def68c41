"""Cost measures and scaling workloads: time per spin, speedup, efficiency, comparisons of methods, slowing down. Rows only: they hold timings."""

from __future__ import annotations

import statistics as plain
import time
from collections.abc import Callable
from functools import partial

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from latticespark.operators import blocks, clusters, lattice, slices, statistics, updates
from latticespark.operators.lattice import LatticeSpec
from latticespark.plans.workloads import QUERIES
from latticespark.runtime import cut
from latticespark.sources.fixtures import FIXTURES, load

TIMED = "workload string, method string, sites long, workers int, seconds double, ns_per_spin double, updates_per_ns double"


def wall(action: Callable[[], object]) -> float:
    began = time.perf_counter()
    action()
    return time.perf_counter() - began


def noop(df: DataFrame) -> None:
    df.write.format("noop").mode("overwrite").save()


def time_per_spin(seconds: float, sites: int, sweeps: int = 1) -> float:
    return seconds * 1e9 / (sites * sweeps)


def timed_row(workload: str, method: str, sites: int, workers: int, seconds: float) -> tuple:
    ns = time_per_spin(seconds, sites)
    return workload, method, sites, workers, round(seconds, 4), round(ns, 3), round(1 / ns, 6)


def synthetic(spark: SparkSession, extents: tuple, shape: tuple) -> tuple[DataFrame, blocks.Layout]:
    layout = blocks.Layout.of(LatticeSpec(extents), shape)
    return cut(blocks.start_blocks(spark, layout)), layout


def sweep_seconds(packed: DataFrame, layout: blocks.Layout, threshold: int, order: str = "hooks", rng: str = "counter") -> float:
    return wall(lambda: noop(blocks.sweep_blocks(packed, layout, threshold, rng=rng, order=order)))


def time_by_size(spark: SparkSession, sf: str, extents: tuple = ((512, 512), (1024, 1024), (2048, 2048), (128, 128, 64))) -> DataFrame:
    """Update time per spin of one whole sweep in block form against the lattice's size, two and three dimensions."""
    rows = []
    for e in extents:
        packed, layout = synthetic(spark, e, (256, 256) if len(e) == 2 else (64, 64, 32))
        t = FIXTURES["events_2d" if len(e) == 2 else "events_3d"].threshold
        sweep_seconds(packed, layout, t)  # starts the workers
        rows.append(timed_row("x".join(map(str, e)), "three_step_blocks", layout.spec.sites, spark.sparkContext.defaultParallelism, sweep_seconds(packed, layout, t)))
    return spark.createDataFrame(rows, TIMED)


def serial_kernel_seconds(extents: tuple, threshold: int) -> float:
    """One task's time for bonds, labels and flip of a whole lattice as one block, without Spark."""
    import numpy as np

    layout = blocks.Layout.of(LatticeSpec(extents), None)
    sites = layout.sites(0)
    cells = (blocks.counter(7, 0, "start", sites, 0) >> 31).astype(np.uint8)

    def run():
        halo = [blocks._low_face(cells, layout.box(0), a) for a in range(1, len(extents) + 1)]
        word = blocks.bond_words(cells, halo, layout, 0, threshold, 7, 0, "counter")
        label, _, _ = blocks.self_label(word, layout.box(0), "hooks", wrap=(True,) * len(extents))
        return cells ^ (blocks.counter(7, 0, "coin", label, 0) < 2**31)

    return wall(run)


def kernels_compared(spark: SparkSession, sf: str, extents: tuple = (512, 512)) -> DataFrame:
    """The kernel orders, with the serial whole-lattice kernel as baseline: seconds, time per spin, and speedup over the baseline."""
    t = FIXTURES["events_2d"].threshold
    base = serial_kernel_seconds(extents, t)
    n = extents[0] * extents[1]
    rows = [(*timed_row("512x512", "serial kernel", n, 1, base), 1.0)]
    for order, shape in (("plain", (32, 16)), ("row_fixpoint", (32, 16)), ("checkerboard", (32, 16)), ("hooks", (32, 16)), ("hooks", (128, 128)), ("hooks", (256, 256))):
        packed, layout = synthetic(spark, extents, shape)
        s = sweep_seconds(packed, layout, t, order)
        rows.append((*timed_row("512x512", f"{order} {shape[1]}x{shape[0]}", n, spark.sparkContext.defaultParallelism, s), round(base / s, 4)))
    return spark.createDataFrame(rows, TIMED + ", speedup double")


def strong_scaling(spark: SparkSession, sf: str, extents: tuple = (2048, 2048)) -> DataFrame:
    """Fused bonds and labels of one lattice in 1, 2, 4 and 8 tasks: seconds, speedup and efficiency against one task and between neighbours."""
    t = FIXTURES["events_2d"].threshold
    packed, layout = synthetic(spark, extents, (256, 256))
    haloed = cut(blocks.with_halo(packed, layout))
    rows, base, last = [], None, None
    for workers in (1, 2, 4, 8):
        own = cut(haloed.repartitionByRange(workers, "block_id"))
        noop(blocks.label_blocks(own, layout, t))
        s = wall(lambda own=own: noop(blocks.label_blocks(own, layout, t)))
        base = base or s
        rows.append((*timed_row("2048x2048", "label_blocks", layout.spec.sites, workers, s), round(base / s, 3), round(base / s / workers, 3), round(last / s, 3) if last else 1.0))
        last = s
    return spark.createDataFrame(rows, TIMED + ", speedup double, efficiency double, over_half_the_workers double")


def slices_by_count(spark: SparkSession, sf: str) -> DataFrame:
    """The slice method on one lattice for 1 to 32 slices: half steps until equal, entries sent, and seconds."""
    rows = []
    sites, spec = load(spark, sf, "orders_2d")
    bonds = cut(lattice.bonds(sites, spec, FIXTURES["orders_2d"].threshold))
    for wanted in (1, 2, 4, 8, 16, 32):
        held: list = []
        s = wall(lambda wanted=wanted, held=held: held.append(slices.sliced_sweep(sites, bonds, spec, wanted)))
        r = held[0][1].agg(F.count_distinct("half_step").alias("steps"), F.sum("entries").alias("entries"), F.sum("n_bytes").alias("n_bytes")).first()
        rows.append((wanted, slices.Slices(spec, wanted).count, r.steps or 0, r.entries or 0, r.n_bytes or 0, round(s, 3), round(time_per_spin(s, spec.sites), 1)))
    return spark.createDataFrame(rows, "wanted int, slices int, half_steps long, entries long, n_bytes long, seconds double, ns_per_spin double")


def methods_compared(spark: SparkSession, sf: str) -> DataFrame:
    """Labelling methods on one lattice of the tables: the wavefront's rounds follow the largest cluster's diameter, the others' do not."""
    sites, spec = load(spark, sf, "supplier_2d")
    bonds = cut(lattice.bonds(sites, spec, FIXTURES["supplier_2d"].threshold))
    ways = {
        "three_step_blocks": lambda: noop(blocks.sweep_blocks(blocks.to_blocks(sites, blocks.Layout.of(spec, "16x32")), blocks.Layout.of(spec, "16x32"), FIXTURES["supplier_2d"].threshold, rng="md5", keep_labels=True, flip=False)),
        "wavefront": lambda: noop(clusters.wavefront(sites, bonds)),
        "union_find": lambda: noop(clusters.serial(sites, bonds, "union_find")),
        "breadth_first": lambda: noop(clusters.serial(sites, bonds, "breadth_first")),
    }
    return spark.createDataFrame([timed_row("supplier_2d", m, spec.sites, spark.sparkContext.defaultParallelism, wall(f)) for m, f in ways.items()], TIMED)


def timer_spread(spark: SparkSession, sf: str, repeats: int = 5) -> DataFrame:
    """Spread of the time per spin over repeated sweeps of one start."""
    packed, layout = synthetic(spark, (512, 512), (256, 256))
    ns = [time_per_spin(sweep_seconds(packed, layout, FIXTURES["events_2d"].threshold), layout.spec.sites) for _ in range(repeats + 1)][1:]
    return spark.createDataFrame([(repeats, round(min(ns), 2), round(plain.mean(ns), 2), round(max(ns), 2), round(plain.stdev(ns) / plain.mean(ns), 4))], "repeats int, least double, mean_ns double, most double, relative_spread double")


def slowing_down(spark: SparkSession, sf: str) -> DataFrame:
    """Integrated autocorrelation time of the energy at the critical coupling by method and extent: it rises with the extent for local updates and hardly for clusters."""
    from latticespark.functions.sql import tau_int

    runs = [(f"{m} {n}", (n, n), lattice.CRITICAL_2D, m) for n in (4, 8, 16) for m in ("multi_cluster", "single_cluster", "local")]
    series = updates.replica_series(spark, runs, sweeps=3000, warm=200, replicas=4)

    def one(key: tuple, part):
        import pandas as pd

        return pd.DataFrame([(key[0], key[1], tau_int(part.sort_values("sweep")["energy"]))], columns=["run", "replica", "tau"])

    each = series.groupBy("run", "replica").applyInPandas(one, "run string, replica int, tau double")
    parts = F.split("run", " ")
    return each.groupBy(parts[0].alias("method"), parts[1].cast("int").alias("extent")).agg(F.round(F.avg("tau"), 3).alias("tau_int"), F.round(F.stddev("tau") / 2, 3).alias("err"))


def accuracy_3d(spark: SparkSession, sf: str) -> DataFrame:
    """Energy and specific heat of small cubes, started from the block spins of all events, at the two critical couplings, with errors; both specific heats grow with the extent and the coupling."""
    runs = [(f"{n} {b}", (n, n, n), b, "multi_cluster") for n in (4, 6, 8) for b in (0.22165, lattice.CRITICAL_3D)]
    starts = cut(updates.block_spins(load(spark, sf, "events_3d")[0], [e[0] ** 3 for _, e, _, _ in runs], 8))
    series = updates.replica_series(spark, runs, sweeps=600, warm=100, replicas=8, starts=starts)
    parts = F.split("run", " ")
    extent, beta = parts[0].cast("int"), parts[1].cast("double")
    each = series.groupBy("run", "replica").agg((F.avg("energy") / F.pow(extent, F.lit(3))).alias("e"), (F.var_pop("energy") * beta * beta / F.pow(extent, F.lit(3))).alias("c"))
    spread = lambda c: F.round(F.stddev(c) / F.sqrt(F.count("*")), 5)
    out = each.groupBy(extent.alias("extent"), beta.alias("beta")).agg(F.round(F.avg("e"), 5).alias("energy"), spread("e").alias("e_err"), F.round(F.avg("c"), 5).alias("cv"), spread("c").alias("cv_err"))
    m = starts.groupBy(F.round(F.cbrt("sites")).cast("int").alias("extent")).agg(F.round(F.avg("spin"), 5).alias("m_start"))
    out = out.join(F.broadcast(m), "extent")
    per_bond, no_square = statistics.reference_units_3d(F.col("energy"), F.col("cv"), 1.0)
    return out.withColumn("energy_per_bond", F.round(per_bond, 5)).withColumn("cv_reference", F.round(no_square / (F.col("beta") * F.col("beta")), 5))


def finite_size(spark: SparkSession, sf: str) -> DataFrame:
    """Exact specific heat of critical tori and its growth with the extent."""
    rows = [(n, float(statistics.exact_torus(n, n, lattice.CRITICAL_2D)[1])) for n in (4, 8, 16, 32, 64, 128, 256, 512)]
    return statistics.finite_size_table(spark.createDataFrame(rows, "extent int, cv double")).select("extent", F.round("cv", 6).alias("cv"), F.round("growth", 6).alias("growth"))


def run_series(spark: SparkSession, sf: str) -> DataFrame:
    """Ten sweeps in block form from the events lattice: one row of integers a sweep."""
    sites, spec = load(spark, sf, "events_2d")
    layout = blocks.Layout.of(spec, (64, 64))
    _, series = blocks.run_sweeps(blocks.to_blocks(sites, layout), layout, FIXTURES["events_2d"].threshold, 10)
    return series


def generator_energies(spark: SparkSession, sf: str) -> DataFrame:
    """Mean energy per site at a coupling below the critical one with each generator's bonds: the good ones stay near the exact value."""
    spec, beta = LatticeSpec((64, 64)), 0.3
    layout = blocks.Layout.of(spec, (32, 32))
    exact = float(statistics.exact_torus(64, 64, beta)[0])
    rows = []
    for rng in ("counter", "twister", "carry_shift"):
        _, series = blocks.run_sweeps(blocks.start_blocks(spark, layout), layout, lattice.add_threshold(beta), 8, rng=rng)
        e = series.where("sweep >= 3").agg(F.avg("energy")).first()[0] / spec.sites
        rows.append((rng, round(e, 5), round(exact, 5), round(abs(e - exact), 5)))
    return spark.createDataFrame(rows, "generator string, energy double, exact double, distance double")


def bytes_per_site(spark: SparkSession, sf: str) -> DataFrame:
    """What a site of the packed events lattice costs at rest and while a sweep runs, and the largest square and cube that fit into a given memory."""
    sites, spec = load(spark, sf, "events_2d")
    held = blocks.to_blocks(sites, blocks.Layout.of(spec, (256, 256))).agg(F.sum(F.octet_length("cells")).alias("held")).first().held
    word = held // spec.sites
    rows = [(name, word, label, word + label, spec.sites, spec.sites * (word + label), gb, int((gb * 1e9 / (word + label)) ** 0.5), int((gb * 1e9 / (word + label)) ** (1 / 3))) for name, label in (("at rest", 0), ("32-bit labels", 4), ("64-bit labels", 8)) for gb in (8, 100_000)]
    return spark.createDataFrame(rows, "form string, word_bytes int, label_bytes int, n_bytes int, table_sites long, table_bytes long, memory_gb long, square_extent long, cube_extent long")


def stage_metrics(spark: SparkSession, sf: str) -> DataFrame:
    """Jobs, stages and tasks of one sweep in block form, from the status tracker: they do not grow with the lattice, only with the rounds."""
    tracker, rows = spark.sparkContext.statusTracker(), []
    for e in ((256, 256), (1024, 1024)):
        packed, layout = synthetic(spark, e, (128, 128))
        group = f"sweep {e[0]}"
        spark.sparkContext.setJobGroup(group, group)
        noop(blocks.sweep_blocks(packed, layout, FIXTURES["events_2d"].threshold))
        jobs = [tracker.getJobInfo(j) for j in tracker.getJobIdsForGroup(group)]
        stages = [tracker.getStageInfo(s) for j in jobs if j for s in j.stageIds]
        rows.append((group, len(jobs), sum(s is not None for s in stages), sum(s.numTasks for s in stages if s)))
    spark.sparkContext.setLocalProperty("spark.jobGroup.id", None)
    return spark.createDataFrame(rows, "run string, jobs int, stages int, tasks int")


for _name, _query in (
    ("time_per_spin", time_by_size), ("kernels_compared", kernels_compared), ("strong_scaling", strong_scaling), ("slices_by_count", slices_by_count), ("methods_compared", methods_compared),
    ("timer_spread", timer_spread), ("slowing_down", slowing_down), ("accuracy_3d", accuracy_3d), ("finite_size_table", finite_size), ("run_series", run_series), ("generator_energies", generator_energies),
    ("bytes_per_site", bytes_per_site), ("stage_metrics", stage_metrics),
):
    QUERIES[_name] = partial(_query)
