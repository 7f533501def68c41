"""Golden rows, SQL twins and label methods of the lattice operators."""

import hashlib

import duckdb
import numpy as np
import pytest

from latticespark.operators import clusters, lattice
from latticespark.operators.components import components
from latticespark.plans import catalog, workloads  # noqa: F401  (the catalogue adds to the same tables)
from latticespark.sources import fixtures

SF = "/root/testdata/sf0.01"
# Fixed values of FIXTURES.md: sites, sum of spins, clusters, largest, sum of labels, flipped, sum of spins and energy after the sweep.
GOLDEN = {
    "events_2d": (10000, -84, 4255, 34, 48252007, 4774, 196, -6336),
    "events_3d": (10000, -84, 4703, 106, 40355845, 4721, 58, -5892),
    "orders_2d": (15000, 96, 6408, 39, 108552585, 7568, 104, -9120),
    "customer_3d": (1500, -4, 665, 39, 891789, 758, 180, -864),
    "part_3d": (2000, 16, 897, 47, 1629794, 913, 122, -1248),
    "supplier_2d": (100, 0, 46, 16, 3653, 46, 24, -64),
}


def test_golden_sweeps(spark):
    for r in workloads.sweep_summary(spark, SF).collect():
        assert (r.n_sites, r.m_before, r.n_clusters, r.largest, r.label_sum, r.flipped, r.m_after, r.e_after) == GOLDEN[r.fixture]


@pytest.mark.parametrize("query", ["energy_events_3d", "energy_with_field", "labels_sliced", "labels_wavefront", "border_pairs", "block_labels_2x4x16", "components_lineitem", "sweep_1_sliced_orders_2d"])
def test_equals_sql(spark, query):
    con = duckdb.connect()
    for t in ("events", "orders", "supplier", "lineitem"):
        con.sql(f"create view {t} as select * from '{SF}/{t}.parquet'")
    want = con.sql(workloads.SQL[query]).df()
    got = workloads.QUERIES[query](spark, SF).toPandas()
    cols = sorted(want.columns)
    assert sorted(got.columns) == cols
    assert sorted(map(tuple, got[cols].values.tolist())) == sorted(map(tuple, want[cols].values.tolist()))


def test_thresholds():
    assert lattice.add_threshold(lattice.CRITICAL_2D) == 2515933592
    assert lattice.add_threshold(lattice.CRITICAL_3D) == 1537990154
    assert lattice.add_threshold(0.22165) == 1537965065


def test_compression_needs_fewer_passes():
    n = 64
    a, b = np.arange(n - 1), np.arange(1, n)
    order = np.random.default_rng(1).permutation(n)
    plain, p = clusters.self_label(order, a, b)
    fast, q = clusters.self_label(order, a, b, compress=True)
    assert (plain == 0).all() and (fast == 0).all() and q <= p


def test_components_of_star_path_and_odd_rows(spark):
    edges = [(0, i) for i in range(1, 400)] + [(i, i + 1) for i in range(1000, 1200)] + [(5, 5), (7777, 7777), (None, 3), (9000, None), (1, 0)]
    got = {r.id: r.component for r in components(spark.createDataFrame(edges, "a long, b long"), "a", "b").collect()}
    assert got == {**{i: 0 for i in range(400)}, **{i: 1000 for i in range(1000, 1201)}, 7777: 7777}
    assert components(spark.createDataFrame([], "a long, b long"), "a", "b").count() == 0


def test_imports_without_llm():
    import __spark_entry__

    assert set(workloads.QUERIES) <= set(__spark_entry__.queries())


def test_all_part_supplier_edges(spark):
    """Every lineitem row is an edge; union-find over the rows gives the components."""
    sf = SF.replace("0.01", "0.001")
    rows = duckdb.sql(f"select distinct 2 * l_partkey, 2 * l_suppkey + 1 from '{sf}/lineitem.parquet' where l_partkey is not null and l_suppkey is not null").fetchall()
    root = {}

    def top(x):
        while root.setdefault(x, x) != x:
            x = root[x]
        return x

    for a, b in rows:
        a, b = top(a), top(b)
        root[max(a, b)] = min(a, b)
    got = {r.id: r.component for r in workloads.QUERIES["components_part_supplier"](spark, sf).collect()}
    assert got == {x: top(x) for x in root}
    assert len(got) > len(workloads.QUERIES["components_lineitem"](spark, sf).collect())


def _copied_spins(folder, name):
    """Write a table three times with shifted keys, so that its row count is not a listed one; its spins by coordinates (slowest axis first) and its extents."""
    f = fixtures.FIXTURES[name]
    src, to = f"{SF.replace('0.01', '0.001')}/{f.table}.parquet", f"{folder}/{f.table}.parquet"
    con = duckdb.connect()
    rows = con.execute(f"select count(*) from '{src}'").fetchall()[0][0]
    con.execute(f"copy (select t.* replace ({f.key} + k * {rows} as {f.key}) from '{src}' t, range(3) r(k)) to '{to}'")
    value = "[x > 0 for x in embedding]" if name == "embeddings_2d" else f"[{f.up}]"
    up = np.concatenate([r[0] for r in con.execute(f"select {value} from '{to}' order by {f.key}").fetchall()])
    extents = fixtures.spec_of(name, len(up)).extents
    assert len(up) not in f.extents and np.prod(extents) == len(up) and min(extents) > 1
    return np.where(up, 1, -1).reshape(extents[::-1]), extents


@pytest.mark.parametrize("name", ["customer_3d", "embeddings_2d", "events_2d", "events_3d", "orders_2d", "part_3d"])
def test_alignment_at_an_unlisted_count(spark, tmp_path, name):
    """Each axis has one pair a site, wrapped, where the SQL twin has no extents."""
    s, extents = _copied_spins(tmp_path, name)
    want = {a: (s.size, int((s == np.roll(s, -1, len(extents) - a)).sum())) for a in range(1, len(extents) + 1)}
    got = workloads.QUERIES[f"alignment_{name}"](spark, str(tmp_path)).collect()
    assert {r.axis: (r.n_pairs, r.aligned) for r in got} == want and len(got) == len(want)
    if name == "events_2d":
        assert tuple(catalog.alignment_fraction(spark, str(tmp_path)).first()) == (sum(n for _, n in want.values()), 2 * s.size)


@pytest.mark.parametrize("query, name, shape", [("block_labels_16x32_compress", "events_2d", (32, 16)), ("block_labels_2x4x16", "events_3d", (16, 4, 2)), ("block_labels_4x4x32", "events_3d", (32, 4, 4))])
def test_block_labels_at_an_unlisted_count(spark, tmp_path, query, name, shape):
    """Union-find over the bonds inside the blocks gives the labels where the SQL twin has no extents."""
    s, extents = _copied_spins(tmp_path, name)
    d, ids = len(extents), np.arange(s.size).reshape(s.shape)
    places = [np.indices(s.shape)[d - 1 - a] // shape[a] for a in range(d)]
    block = np.ravel_multi_index(places[::-1], [-(-n // b) for n, b in zip(extents, shape)][::-1]).ravel()
    up = list(range(s.size))

    def top(x):
        while up[x] != x:
            x = up[x]
        return x

    for a in range(1, d + 1):
        for i, j, same in zip(ids.ravel().tolist(), np.roll(ids, -1, d - a).ravel().tolist(), (s == np.roll(s, -1, d - a)).ravel()):
            if same and block[i] == block[j] and int(hashlib.md5(f"7:0:bond:{i}:{a}".encode()).hexdigest()[:8], 16) < fixtures.FIXTURES[name].threshold:
                x, y = top(i), top(j)
                up[max(x, y)] = min(x, y)
    got = workloads.QUERIES[query](spark, str(tmp_path)).collect()
    assert sorted((r.site_id, r.block_id, r.label) for r in got) == [(i, int(block[i]), top(i)) for i in range(s.size)]
    assert any(r.site_id != r.label for r in got)
