"""Block form, generators and the slice method against the site form."""

import math

import numpy as np
import pytest
from pyspark.sql import functions as F

from latticespark.functions import generators
from latticespark.operators import blocks, clusters, components, lattice, slices
from latticespark.operators.lattice import LatticeSpec

T = 2515933592
SPECS = [LatticeSpec((12, 10)), LatticeSpec((6, 4, 5)), LatticeSpec((2, 5))]


def sites_of(spark, spec, seed=3):
    return spark.range(spec.sites).select(F.col("id").alias("site_id"), F.when(lattice.u32(seed, 0, "start", F.col("id"), 0) < 2**31, 1).otherwise(-1).cast("int").alias("spin"))


def reference_labels(spark, sites, bonds):
    found = components.components(bonds, "src", "dst").withColumnRenamed("id", "site_id")
    return {r.site_id: r.label for r in sites.join(found, "site_id", "left").select("site_id", F.coalesce("component", "site_id").alias("label")).collect()}


def test_hooked_labels_are_smallest_places():
    rng = np.random.default_rng(1)
    for _ in range(30):
        n = int(rng.integers(1, 60))
        a, b = rng.integers(0, n, (2, int(rng.integers(0, 80))))
        label, _, _ = blocks.hook_labels(n, a, b)
        want = np.arange(n)
        for _ in range(n):
            for x, y in zip(a, b):
                want[x] = want[y] = min(want[x], want[y])
        assert (label == want).all()


def random_block(box, seed=5, p=0.6):
    rng = np.random.default_rng(seed)
    word = rng.integers(0, 2, math.prod(box)).astype(np.uint8)
    for axis in range(1, len(box) + 1):
        word |= ((rng.random(len(word)) < p) << (axis + 1)).astype(np.uint8)
    return word


@pytest.mark.parametrize("box", [(16, 4), (1, 1), (5, 1), (4, 3, 3), (16, 8)])
def test_all_orders_have_one_fixpoint(box):
    for p in (0.0, 0.5, 1.0):
        word = random_block(box, p=p)
        want, _, _ = blocks.self_label(word, box, "hooks")
        plain = None
        for order in ("plain", "row_fixpoint", "checkerboard"):
            for compress in (False, True):
                label, passes, changes = blocks.self_label(word, box, order, compress)
                assert (label == want).all() and passes <= max(len(word), 1) * 2 + 1
                assert (changes == 0) == (len(np.unique(want)) == len(want))
                if order == "plain":
                    plain = passes if not compress else plain
                    assert not compress or passes <= plain + 1
        assert p < 1 or (want == 0).all()


def test_layout_numbers_every_site_once():
    for spec, shape in ((LatticeSpec((10, 7)), (4, 3)), (LatticeSpec((5, 4, 3)), (2, 3, 2)), (LatticeSpec((9,)), None)):
        layout = blocks.Layout.of(spec, shape)
        ids = [layout.sites(b) for b in range(layout.blocks)]
        assert sorted(np.concatenate(ids)) == list(range(spec.sites))
        assert all((np.diff(i) > 0).all() and len(i) == math.prod(layout.box(b)) for b, i in enumerate(ids))


@pytest.mark.parametrize("spec", SPECS)
def test_block_sweep_equals_site_form(spark, spec):
    sites = sites_of(spark, spec)
    bonds = lattice.bonds(sites, spec, T)
    want = reference_labels(spark, sites, bonds)
    layout = blocks.Layout.of(spec, tuple((4, 3, 2)[: len(spec.extents)]))
    packed = blocks.to_blocks(sites, layout)
    assert {(r.site_id, r.spin) for r in blocks.to_sites(packed, layout).collect()} == {(r.site_id, r.spin) for r in sites.collect()}
    energy = blocks.measure(packed, layout).first()
    assert energy.energy == lattice.energy(sites, spec).first().energy and energy.magnetisation == sites.agg(F.sum("spin")).first()[0]
    out = blocks.sweep_blocks(packed, layout, T, 7, 0, "md5", keep_labels=True, flip=False)
    assert {r.site_id: r.label for r in blocks.block_labels_to_sites(out, layout).collect()} == want

    turned = blocks.to_sites(blocks.sweep_blocks(packed, layout, T, 7, 0, "md5"), layout)
    labels = spark.createDataFrame(list(want.items()), "site_id long, label long")
    assert {(r.site_id, r.spin) for r in turned.collect()} == {(r.site_id, r.spin) for r in lattice.flip(sites, labels).collect()}


def test_bond_bits_equal_bond_rows(spark):
    spec = LatticeSpec((10, 6))
    sites = sites_of(spark, spec)
    layout = blocks.Layout.of(spec, (4, 4))
    labelled = blocks.label_blocks(blocks.with_halo(blocks.to_blocks(sites, layout), layout), layout, T, rng="md5")
    words = blocks.to_sites(labelled, layout).collect()
    assert {(r.site_id, a) for r in words for a in (1, 2) if r.word >> (a + 1) & 1} == {(r.src, r.axis) for r in lattice.bonds(sites, spec, T).collect()}


def test_dense_keys_are_checked(spark):
    spec = LatticeSpec((4, 4))
    layout = blocks.Layout.of(spec, (4, 2))
    bad = sites_of(spark, spec).where("site_id <> 5")
    with pytest.raises(Exception, match="dense"):
        blocks.to_blocks(bad, layout).collect()
    with pytest.raises(Exception, match="dense"):
        blocks.to_blocks(bad.union(bad.where("site_id = 4")), layout).collect()


@pytest.mark.parametrize("wanted", [1, 4])
def test_sliced_sweep_equals_three_step(spark, wanted):
    spec = LatticeSpec((9, 10))
    sites = sites_of(spark, spec)
    bonds = lattice.bonds(sites, spec, T)
    labels = spark.createDataFrame(list(reference_labels(spark, sites, bonds).items()), "site_id long, label long")
    want = {(r.site_id, r.spin, r.label) for r in lattice.flip(sites, labels).collect()}
    traffic = {}
    for delta in (True, False)[: 1 + (wanted > 1)]:
        out, seen = slices.sliced_sweep(sites, bonds, spec, wanted, delta=delta)
        assert {(r.site_id, r.spin, r.label) for r in out.collect()} == want
        traffic[delta] = seen.where("kind <> 'pair'").agg(F.sum("entries")).first()[0] or 0
    assert traffic[True] <= traffic.get(False, traffic[True])


def test_slices_of_a_cube_and_capacity(spark):
    spec = LatticeSpec((4, 3, 6))
    sites = sites_of(spark, spec)
    bonds = lattice.bonds(sites, spec, T)
    out, _ = slices.sliced_sweep(sites, bonds, spec, 3)
    assert {r.site_id: r.label for r in out.collect()} == reference_labels(spark, sites, bonds)
    slices.check_capacity(2**31 - 1)
    with pytest.raises(ValueError):
        slices.check_capacity(2**31)


def test_generators():
    good, n = {}, 1 << 14
    site = np.arange(n)
    for kind in ("twister", "carry_shift"):
        good[kind] = generators.Stream(kind, 7, 3).draw(n)
        assert (generators.Stream(kind, 7, 3).draw(n) == good[kind]).all() and (generators.Stream(kind, 7, 4).draw(n) != good[kind]).any()
    good["counter"] = generators.counter(7, 0, "bond", site, 1)
    for kind, x in good.items():
        assert generators.chi_square(x) < 255 + 5 * math.sqrt(510), kind
        assert abs(generators.serial_correlation(x)) < 5 / math.sqrt(n), kind
        assert generators.low_bit_period(x) == 0, kind
    one_lane = generators.Stream("congruent", 7, 3, lanes=1).draw(n)
    assert generators.low_bit_period(one_lane) == 2
    with pytest.raises(ValueError):
        generators.Stream("unknown", 1, 1)


def test_counter_column_is_uniform(spark):
    out = spark.range(20000).select(generators.counter_column(7, 0, "bond", F.col("id"), 1).alias("u")).toPandas().u
    assert out.between(0, 2**32 - 1).all() and generators.chi_square(out.to_numpy()) < 400


def test_block_runs_follow_the_exact_energy(spark):
    """Sweeps in block form with each generator stay near the exact mean energy of an 8 x 8 torus."""
    from latticespark.operators.statistics import exact_torus

    spec = LatticeSpec((64, 64))
    layout = blocks.Layout.of(spec, (32, 32))
    threshold = lattice.add_threshold(0.3)
    start = blocks.start_blocks(spark, layout)
    _, series = blocks.run_sweeps(start, layout, threshold, 8)
    tail = [r.energy for r in series.collect()][3:]
    want = exact_torus(64, 64, 0.3)[0]
    assert abs(np.mean(tail) / spec.sites - float(want)) < 0.05
