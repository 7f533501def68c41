"""Catalogue queries against their SQL twins, reductions case by case, the data source, SQL functions and streams."""

import time

import duckdb
import pytest
from pyspark.sql import functions as F

from latticespark.functions import sql as sql_functions
from latticespark.operators import lattice, reductions, updates
from latticespark.operators.lattice import LatticeSpec
from latticespark.plans import catalog, costs
from latticespark.sources import fixtures
from latticespark.streaming import series

SF = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
TWINS = [
    "lattice_conversation_chains", "lattice_nation_2d", "lattice_fixture_keys", "pack_words", "block_assignment", "energy_block_form", "energy_by_axis_rollup", "magnetisation_cube_nation", "alignment_fraction", "bond_density",
    "bonds_inner_vs_border", "rng_md5_values", "rng_bucket_chi2", "rng_lcg_serial", "rng_table_bytes", "block_labels_row_fixpoint", "block_labels_checkerboard", "block_labels_whole", "block_labels_2x4x16",
    "block_labels_4x4x32", "global_labels_of_blocks", "border_pairs", "exact_torus_small", "reference_units_3d", "error_derived_events", "agreement_table", "labels_blocks_supplier_2d", "sweep_1_blocks_events_3d", "sliced_sweep_1_p2",
    "slice_assignment", "slice_root_counts", "exchange_full", "exchange_predicted", "components_documents", "component_label_quality", "components_pages", "sublattice_gauge", "energy_moving_average", "energy_range_window",
    "asof_measurement", "pivot_label_counts", "map_block_labels", "json_props_lattice", "array_sign_energy", "date_trunc_energy", "string_site_keys", "sliding_energy", "session_energy", "datasource_lattice", "udtf_block_bonds", "sql_function_surface",
]


@pytest.mark.parametrize("query", TWINS)
def test_equals_sql(spark, query):
    con = duckdb.connect()
    for t in TABLES:
        con.sql(f"create view {t} as select * from '{SF}/{t}.parquet'")
    want = con.execute(catalog.SQL[query])
    names = [d[0] for d in want.description]
    got = catalog.QUERIES[query](spark, SF)
    cols = sorted(names)
    assert sorted(got.columns) == cols
    rows = sorted(repr([r[c] for c in cols]) for r in got.collect())
    assert rows and rows == sorted(repr([r[names.index(c)] for c in cols]) for r in want.fetchall())


def test_minimum_keeps_three_cases():
    table = {9: 4}
    assert reductions.lower(table, 9, 4) == 4 and table == {9: 4}
    assert reductions.lower(table, 9, 6) == 4 and table == {9: 4}
    assert reductions.lower(table, 9, 2) == 4 and table == {9: 2}
    table = {}
    for a, b in ((9, 4), (9, 2), (4, 4), (7, 9)):
        reductions.merge_pair(table, a, b)
    assert table[4] == 2 and table[9] == 2 and table[7] in (2, 9)


@pytest.mark.parametrize("method", ["alternating", "hook", "single_task"])
def test_reductions_agree(spark, method):
    import random

    rng = random.Random(4)
    pairs = {tuple(sorted((rng.randrange(80), rng.randrange(80)), reverse=True)) for _ in range(70)}
    pairs = [p for p in pairs if p[0] != p[1]]
    up = {x: x for p in pairs for x in p}
    for a, b in pairs * 2:
        lo = min(up[a], up[b])
        up = {k: lo if v in (up[a], up[b]) else v for k, v in up.items()}
    refs, work = reductions.reduce_labels(spark.createDataFrame(pairs, "hi long, lo long"), method)
    assert {r.label: r.root for r in refs.collect()} == up and work["rounds"] >= 1


def test_any_table_size_has_extents():
    for n in (1, 2, 7, 36, 97, 1000, 12345):
        for d in (1, 2, 3):
            e = fixtures.extents_of(n, d)
            assert len(e) == d and LatticeSpec(e).sites == n
    assert fixtures.extents_of(1000, 3) == (10, 10, 10) and fixtures.extents_of(36, 2) == (6, 6)
    assert fixtures.spec_of("orders_2d", 1501).sites == 1501


def test_fixture_keys_are_checked(spark, tmp_path):
    bad = [[0, 1, 1, 3], [0, 1, 2, 4], [0, 1, 2, None]]
    for i, keys in enumerate(bad):
        spark.createDataFrame([(k, 1.0) for k in keys], "event_id long, value double").write.parquet(f"{tmp_path}/{i}/events.parquet")
        with pytest.raises(ValueError, match="dense"):
            fixtures.load(spark, f"{tmp_path}/{i}", "events_2d")


def test_gauge_maps_couplings(spark):
    spec = LatticeSpec((6, 4))
    sites = spark.range(24).select(F.col("id").alias("site_id"), F.when(F.col("id") % 5 < 2, 1).otherwise(-1).cast("int").alias("spin"))
    assert lattice.energy(updates.gauge(sites, spec), spec).first()[0] == -lattice.energy(sites, spec).first()[0]
    with pytest.raises(ValueError):
        updates.gauge(sites, LatticeSpec((3, 8)))


def test_serial_local_update_lowers_the_energy(spark):
    spec = LatticeSpec((8, 8))
    sites = spark.range(64).select(F.col("id").alias("site_id"), F.when(lattice.u32(1, 0, "start", F.col("id"), 0) < 2**31, 1).otherwise(-1).cast("int").alias("spin"))
    out = updates.local_update_serial(sites, spec, 1.0, 4000)
    assert lattice.energy(out, spec).first()[0] < -90 and out.count() == 64


def test_series_functions(spark):
    sql_functions.register(spark)
    got = spark.sql("SELECT g, series_tau(CAST(v AS DOUBLE)) AS tau FROM (SELECT id % 2 AS g, CASE WHEN id % 2 = 0 THEN xxhash64(id) % 1000 ELSE id div 500 % 2 END AS v FROM range(8000)) GROUP BY g").toPandas().set_index("g").tau
    assert abs(got[0] - 0.5) < 0.2 and got[1] > 20
    assert spark.sql("SELECT count(*) AS n, max(coords[1]) AS y FROM lattice_sites('4,3')").first() == (12, 2)


def test_streams(spark, tmp_path):
    rows = [("a", 0, 5, "2024-01-01 00:00:00"), ("a", 0, 5, "2024-01-01 00:00:30"), ("a", 1, 7, "2024-01-01 01:00:00"), ("b", 0, -2, "2024-01-01 01:00:00")]
    spark.createDataFrame(rows, "run_id string, sweep long, energy long, at string").withColumn("ts", F.col("at").cast("timestamp")).drop("at").write.parquet(f"{tmp_path}/in")
    stream = spark.readStream.schema("run_id string, sweep long, energy long, ts timestamp").parquet(f"{tmp_path}/in")
    distinct = series.distinct_measurements(stream)
    presets = spark.createDataFrame([("a", 0.44)], "run_id string, beta double")
    moments = series.running_moments(series.with_presets(distinct, presets))
    q = moments.writeStream.format("memory").queryName("moments").outputMode("update").option("checkpointLocation", f"{tmp_path}/ck").trigger(availableNow=True).start()
    q.awaitTermination(120)
    got = {r.run_id: (r.n, r.mean_e, r.var_e) for r in spark.table("moments").collect()}
    assert got == {"a": (2, 6.0, 1.0), "b": (1, -2.0, 0.0)}


def test_cost_measures():
    assert costs.time_per_spin(2.0, 1000, 2) == 1e6
    assert costs.timed_row("w", "m", 1000, 4, 0.001)[5:] == (1000.0, 0.001)
    assert costs.wall(lambda: time.sleep(0.01)) >= 0.01
    assert costs.serial_kernel_seconds((64, 64), 2515933592) > 0


def test_accuracy_3d_starts_from_the_events(spark):
    values = [r[0] for r in duckdb.sql(f"select value from '{SF}/events.parquet' order by event_id").fetchall()]
    sums = {n: [sum(1 if v >= 35 else -1 for v in values[p :: 8 * n**3]) for p in range(8 * n**3)] for n in (4, 6, 8)}
    got = {r.extent: r.m_start for r in costs.accuracy_3d(spark, SF).collect()}
    assert got == {n: pytest.approx(sum(-1 if x < 0 else 1 for x in s) / len(s), abs=1e-5) for n, s in sums.items()}


def test_agreement_of_odd_events(spark, tmp_path):
    """A type that holds all rows agrees to the last digit, one of a single row or of nulls has no error bar or no row."""
    for name, rows in (("one", [("a", 1.0), ("a", 3.0)]), ("odd", [("a", 1.0), ("a", 2.0), ("b", 9.0), ("c", None), (None, 4.0)])):
        spark.createDataFrame(rows, "event_type string, value double").coalesce(1).write.parquet(f"{tmp_path}/{name}/events.parquet")
        con = duckdb.connect()
        con.sql(f"create view events as select * from '{tmp_path}/{name}/events.parquet/*.parquet'")
        got = catalog.agreement_table(spark, f"{tmp_path}/{name}").collect()
        assert sorted(map(repr, map(tuple, got))) == sorted(map(repr, con.sql(catalog.SQL["agreement_table"]).fetchall())) and len(got) == len({t for t, v in rows if v is not None})


def test_bytes_of_the_packed_events(spark):
    got = {r.form: r for r in costs.bytes_per_site(spark, SF).where("memory_gb = 8").collect()}
    assert {k: (r.n_bytes, r.table_sites, r.table_bytes) for k, r in got.items()} == {"at rest": (1, 1000, 1000), "32-bit labels": (5, 1000, 5000), "64-bit labels": (9, 1000, 9000)}
    assert got["at rest"].square_extent == 89442


def test_data_source_on_any_number_of_events(spark, tmp_path):
    """Every event has its site of the source, also where the extents are not among the listed ones."""
    spark.range(1021).selectExpr("id AS event_id", "CAST(id % 71 AS double) AS value").write.parquet(f"{tmp_path}/events.parquet")
    con = duckdb.connect()
    con.sql(f"create view events as select * from '{tmp_path}/events.parquet/*.parquet'")
    got = catalog.source_lattice(spark, str(tmp_path)).collect()
    assert sorted(map(tuple, got)) == sorted(con.sql(catalog.SQL["datasource_lattice"]).fetchall()) and len(got) == 1021


def test_small_tori_beside_all_events(spark):
    got = {r.extent: r for r in catalog.exact_torus_small(spark, SF).collect()}
    assert {n: r.n_seen for n, r in got.items()} == {3: 1000 // 9, 4: 1000 // 16}
    assert all(-2 <= r.seen_energy <= 2 for r in got.values())
