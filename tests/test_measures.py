"""Updates, references, exact values and errors against SQL twins, closed forms and known processes."""

import duckdb
import numpy as np
import pytest

from latticespark.operators import lattice, references, statistics, updates
from latticespark.operators.components import components
from latticespark.plans import measures
from latticespark.sources.fixtures import load
from latticespark.streaming.series import merge_labels, windowed

SF = "/root/testdata/sf0.001"
TWINS = [
    "local_half_sweep_even", "local_sweep_1", "local_sweep_1_events_3d", "single_cluster_step", "roots_jump", "roots_chase_compress", "hook_min_round", "label_offsets", "compact_labels",
    "packed_labels_31", "owner_lookup", "bond_percolation_p40", "isolated_sites_anti", "autocorrelation_events", "tau_int_events", "energy_specific_heat_events", "enumerate_4x4", "enumerate_2x2x2", "border_sites_semi", "tumbling_energy",
]


@pytest.mark.parametrize("query", TWINS)
def test_equals_sql(spark, query):
    con = duckdb.connect()
    for t in ("events", "orders"):
        con.sql(f"create view {t} as select * from '{SF}/{t}.parquet'")
    want = con.sql(measures.SQL[query]).df()
    got = measures.QUERIES[query](spark, SF).toPandas()
    cols = sorted(want.columns)
    assert sorted(got.columns) == cols and len(got)
    assert sorted(map(tuple, got[cols].values.tolist())) == sorted(map(tuple, want[cols].values.tolist()))


def test_enumeration_equals_closed_form(spark):
    # Fixed values of FIXTURES.md: energy and specific heat of the critical 4x4 torus.
    r = statistics.thermal(statistics.state_counts(spark, lattice.LatticeSpec((4, 4))), lattice.CRITICAL_2D, 16).first()
    assert (r.mean_e, r.cv) == (pytest.approx(-1.565623787638, abs=1e-11), pytest.approx(0.783266825929, abs=1e-11))
    assert statistics.exact_torus(4, 4, lattice.CRITICAL_2D) == (pytest.approx(r.mean_e), pytest.approx(r.cv))
    e, c = statistics.exact_torus(480, 480, lattice.CRITICAL_2D)
    assert (round(-e, 6), round(c, 6)) == (1.415510, 3.190969)


@pytest.mark.parametrize("method", ["multi_cluster", "single_cluster", "local"])
def test_chains_agree_with_exact(method):
    got = [updates.chain(lattice.LatticeSpec((4, 4)), lattice.CRITICAL_2D, 2500, 100, method, 7, r).mean() / 16 for r in range(8)]
    assert abs(np.mean(got) + 1.565623787638) < 4 * np.std(got, ddof=1) / 8**0.5


def test_error_of_a_known_process(spark):
    rng, x = np.random.default_rng(3), [0.0]
    for _ in range(20000):
        x.append(0.5 * x[-1] + rng.normal())
    series = spark.createDataFrame([(i, int(1000 * v)) for i, v in enumerate(x)], "at long, v long")
    r = statistics.integrated_time(statistics.autocovariance(series, "v", 40), 6.0).first()
    assert r.tau_int == pytest.approx(1.5, abs=0.15)
    assert statistics.autocovariance(series.limit(0), "v", 5).count() == 0


def test_hooking_cases_and_root_rounds(spark):
    pairs = spark.createDataFrame([(9, 4), (9, 2), (5, 1)], "hi long, lo long")
    assert sorted(map(tuple, references.hook_min(pairs).collect())) == [(4, 2), (5, 1), (9, 2)]
    refs = spark.createDataFrame([(i, max(i - 1, 0)) for i in range(33)], "label long, parent long")
    for method, most in (("jump", 7), ("chase", 33), ("chase_compress", 33)):
        found, rounds = references.roots(refs, method)
        assert {r.root for r in found.collect()} == {0} and rounds <= most


def test_stream_windows_and_merged_labels(spark, tmp_path):
    rows = spark.read.parquet(f"{SF}/events.parquet")
    rows.write.parquet(str(tmp_path / "in"))
    stream = windowed(spark.readStream.schema(rows.schema).parquet(str(tmp_path / "in")), "1 hour")
    run = stream.writeStream.format("memory").queryName("w").outputMode("complete").trigger(availableNow=True).option("checkpointLocation", str(tmp_path / "c")).start()
    run.awaitTermination()
    assert sorted(map(tuple, spark.table("w").collect())) == sorted(map(tuple, windowed(rows, "1 hour").collect()))
    e = [(1, 2), (3, 4), (2, 3), (8, 9)]
    known = None
    for one in e:
        known = merge_labels(known, spark.createDataFrame([one], "a long, b long"), "a", "b")
    assert sorted(map(tuple, known.collect())) == sorted(map(tuple, components(spark.createDataFrame(e, "a long, b long"), "a", "b").collect()))


@pytest.mark.parametrize("extents", [(5, 3, 3), (4, 3, 2), (7, 1), (6, 4)])
def test_local_sweep_on_any_extents(spark, extents):
    """Site by site: no site meets a neighbour of its own colour, and each phase equals accept-or-reject one by one."""
    spec, beta = lattice.LatticeSpec(extents), 0.2
    of, n = updates.colours(spec)
    rows = spark.range(spec.sites).withColumnRenamed("id", "site_id")
    rows = rows.select("site_id", of.alias("of"), lattice.u32(7, 0, "start", rows.site_id, 0).alias("start"), *[lattice.u32(7, 0, "local", rows.site_id, c).alias(f"d{c}") for c in range(n)]).orderBy("site_id").collect()
    near = [[i + d for a, e in enumerate(extents, 1) for x in [i // spec.stride(a) % e] for d in ((spec.stride(a) if x < e - 1 else -(e - 1) * spec.stride(a)), (-spec.stride(a) if x else (e - 1) * spec.stride(a)))] for i in range(spec.sites)]
    assert all(rows[i].of != rows[j].of for i in range(spec.sites) for j in near[i] if i != j)
    spin = [1 if r.start % 3 else -1 for r in rows]
    sites = spark.createDataFrame(list(enumerate(spin)), "site_id long, spin int")
    limits = updates.acceptance(beta, len(extents))
    for c in range(n):
        for i in range(spec.sites):
            change = 2 * spin[i] * sum(spin[j] for j in near[i] if j != i)
            if rows[i].of == c and (change <= 0 or rows[i][f"d{c}"] < limits[change]):
                spin[i] = -spin[i]
    assert dict(map(tuple, updates.local_sweep(sites, spec, beta).collect())) == dict(enumerate(spin))


def test_block_spins_take_every_row(spark):
    """Each row counts for one place of each size; places without rows are up. A chain starts from what it is given."""
    n = 1003
    spin = [1 if (i * i + i // 7) % 5 < 2 else -1 for i in range(n)]
    sites = spark.createDataFrame(list(enumerate(spin)), "site_id long, spin int")
    got = {tuple(r)[:3]: r.spin for r in updates.block_spins(sites, [9, 4, 256, 9], 8).collect()}
    want = {(s, p // s, p % s): -1 if sum(spin[p :: s * 8]) < 0 else 1 for s in (4, 9, 256) for p in range(8 * s)}
    assert got == want
    series = updates.replica_series(spark, [("a", (2, 2), 50.0, "local")], 1, 0, 8, starts=updates.block_spins(sites, [4], 8))
    plain = {r: updates.chain(lattice.LatticeSpec((2, 2)), 50.0, 1, 0, "local", 7, r, start=np.array([want[4, r, i] for i in range(4)]))[0] for r in range(8)}
    assert {r.replica: r.energy for r in series.collect()} == plain


def test_accuracy_starts_from_the_events(spark):
    value = [r[0] for r in duckdb.sql(f"select value from '{SF}/events.parquet' order by event_id").fetchall()]
    sums = {n: [sum(1 if v >= 35 else -1 for v in value[p :: 8 * n * n]) for p in range(8 * n * n)] for n in (4, 8, 16)}
    got = {r.run: r.m_start for r in measures.accuracy(spark, SF).collect()}
    assert got == {f"{m}_{n}": pytest.approx(sum(-1 if x < 0 else 1 for x in s) / len(s)) for n, s in sums.items() for m in ("multi_cluster", "single_cluster", "local")}


def test_accuracy_table_is_whole(spark):
    """All extents up to 64, each with its distance from the exact values, digits, integrated times and the errors that follow from them."""
    methods = ("multi_cluster", "single_cluster", "local")
    rows = {r.run: r for r in measures.QUERIES["accuracy_table"](spark, SF).collect()}
    assert set(rows) == {f"{m}_{n}" for n in (4, 8, 16, 32, 64) for m in methods}
    for r in rows.values():
        assert (r.e_diff, r.cv_diff) == (r.energy - r.e_exact, r.cv - r.cv_exact)
        assert (r.e_digits, r.cv_digits) == tuple(int(np.floor(-np.log10(abs(x)))) for x in (r.e_diff, r.cv_diff))
        assert abs(r.e_diff) < 4 * r.e_err_tau and abs(r.cv_diff) < 4 * r.cv_err_tau
    tau = {m: [rows[f"{m}_{n}"].e_tau for n in (16, 32, 64)] for m in methods}
    assert tau["local"] == sorted(tau["local"]) and tau["local"][2] > 4 * max(tau["multi_cluster"])


def test_accuracy_takes_all_measurements(spark):
    """The specific heat is that of all replicas' measurements together, not the mean of what each one has inside."""
    runs = [("local_4", (4, 4), lattice.CRITICAL_2D, "local")]
    starts = updates.block_spins(load(spark, SF, "events_2d")[0], [16], 8)
    energy = updates.replica_series(spark, runs, {"local_4": 1500}, {"local_4": 200}, 8, starts=starts).toPandas().energy
    r = measures.accuracy(spark, SF, (4,)).where("run = 'local_4'").first()
    assert (r.energy, r.cv) == (pytest.approx(energy.mean() / 16), pytest.approx(energy.var(ddof=0) * lattice.CRITICAL_2D**2 / 16, rel=1e-9))


def test_replica_errors_of_known_processes(spark):
    """Replicas of a process with correlation 0.5 have time 1.5, its squares 5 / 6; constant ones no error, those of one measurement none that is known."""
    rng, x = np.random.default_rng(3), np.zeros((8, 4001))
    for i in range(4000):
        x[:, i + 1] = 0.5 * x[:, i] + rng.normal(size=8)
    known = [("ar", r, i, int(v)) for r in range(8) for i, v in enumerate((1000 * x[r]).tolist())]
    series = spark.createDataFrame(known + [("flat", r, i, 5) for r in (0, 1) for i in range(9)] + [("short", r, 0, r) for r in (0, 1)], "run string, replica int, sweep long, energy long")
    got = {r.run: r[1:] for r in statistics.replica_errors(series.repartition(5)).collect()}
    assert got["ar"][0] == pytest.approx(1.5, abs=0.1) and got["ar"][2] == pytest.approx(5 / 6, abs=0.1)
    assert got["ar"][1] == pytest.approx(1000 * (3 * 4 / 3 / 32008) ** 0.5, rel=0.05)
    assert got["flat"] == (0.5, 0.0, 0.5, 0.0) and got["short"][:2] == (None, None)


@pytest.mark.parametrize("query, sites", [("enumerate_4x4", 16), ("enumerate_2x2x2", 8), ("enumerate_3x3", 9)])
def test_enumeration_counts_all_events(spark, query, sites):
    rows = measures.QUERIES[query](spark, SF).collect()
    assert sum(r.n_states for r in rows) == 2**sites and sum(r.n_seen for r in rows) == 1000 // sites
    con = duckdb.connect()
    con.sql(f"create view events as select * from '{SF}/events.parquet'")
    assert sorted(map(tuple, rows)) == sorted(con.sql(measures.SQL[query]).fetchall())
