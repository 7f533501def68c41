"""Queries on blocks, reductions, slices, generators, graphs and series, each with its SQL twin where SQL can express it."""

from __future__ import annotations

import math
from functools import partial

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from latticespark.functions import sql as sql_functions
from latticespark.operators import blocks, lattice, reductions, references, slices, statistics, updates
from latticespark.operators.components import components
from latticespark.plans.measures import QUERIES, SQL, events_series
from latticespark.plans.workloads import EDGES, SHAPES, _block_sql, _bonds_sql, _labels_sql, _pairs_sql, _sites_sql, _u32_sql, _with, labels_of, sweep_spins
from latticespark.runtime import cut
from latticespark.sources.fixtures import FIXTURES, load
from latticespark.streaming import series as streams


def register(name: str, query, sql: str | None = None) -> None:
    QUERIES[name] = query
    if sql:
        SQL[name] = sql


def also(name: str, known: str) -> None:
    """A query under its name in the survey."""
    register(name, QUERIES[known], SQL.get(known))


for _new, _known in (
    ("labels_three_step", "labels_three_step_events_2d"),
    ("labels_serial_bfs", "labels_breadth_first"),
    ("sweep_1_spins", "sweep_1_three_step_events_2d"),
    ("exchange_bonded", "exchange_bonded_4"),
    ("bond_percolation_p", "bond_percolation_p40"),
    ("rng_bucket_counts", "rng_buckets"),
):
    also(_new, _known)


def read(spark: SparkSession, sf: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf}/{table}.parquet")


# ---- fixtures, words and blocks


def conversation_chains(spark: SparkSession, sf: str) -> DataFrame:
    return read(spark, sf, "conversations").select("conv_id", "turn", F.when(F.col("role") == "assistant", 1).otherwise(-1).alias("spin"))


register("lattice_conversation_chains", conversation_chains, "SELECT conv_id, turn, CASE WHEN role = 'assistant' THEN 1 ELSE -1 END AS spin FROM conversations")


def fixture_keys(spark: SparkSession, sf: str) -> DataFrame:
    """The density contract of every fixture: rows, keys, distinct keys, least and largest."""
    out = None
    for name in FIXTURES:
        one = load(spark, sf, name)[0].agg(F.count("*").alias("n_rows"), F.count("site_id").alias("n_keys"), F.countDistinct("site_id").alias("n_distinct"), F.min("site_id").alias("least"), F.max("site_id").alias("largest"))
        one = one.select(F.lit(name).alias("fixture"), *one.columns)
        out = one if out is None else out.union(one)
    return out


register("lattice_fixture_keys", fixture_keys, " UNION ALL ".join(f"SELECT * FROM (WITH {_sites_sql(n)} SELECT '{n}' AS fixture, count(*) AS n_rows, count(site_id) AS n_keys, count(DISTINCT site_id) AS n_distinct, min(site_id) AS least, max(site_id) AS largest FROM sites)" for n in FIXTURES))


def block_frame(name: str, preset, spark: SparkSession, sf: str) -> tuple[DataFrame, blocks.Layout]:
    sites, spec = load(spark, sf, name)
    layout = blocks.Layout.of(spec, preset)
    return blocks.to_blocks(sites, layout), layout


def labelled_blocks(name: str, preset, order: str, compress: bool, spark: SparkSession, sf: str) -> tuple[DataFrame, blocks.Layout]:
    packed, layout = block_frame(name, preset, spark, sf)
    return blocks.label_blocks(blocks.with_halo(packed, layout), layout, FIXTURES[name].threshold, rng="md5", order=order, compress=compress), layout


def pack_words(spark: SparkSession, sf: str) -> DataFrame:
    """Site words through the block form and back: spin, bonds, and the coin of the site's own id in bit 1."""
    labelled, layout = labelled_blocks("events_2d", "8x16", "hooks", False, spark, sf)
    sites = blocks.to_sites(labelled, layout)
    coin = (lattice.u32(7, 0, "coin", F.col("site_id"), 0) < 2**31).cast("int")
    word = F.col("word").bitwiseOR(F.shiftleft(coin, 1))
    return sites.select("site_id", word.alias("word"), word.bitwiseAND(1).alias("up"), F.shiftright(word, 1).bitwiseAND(1).alias("turned"), F.shiftright(word, 2).bitwiseAND(1).alias("bond_1"), F.shiftright(word, 3).bitwiseAND(1).alias("bond_2"))


register(
    "pack_words",
    pack_words,
    _with(
        _bonds_sql("events_2d"),
        f"SELECT site_id, CAST(up + 2 * turned + 4 * bond_1 + 8 * bond_2 AS INTEGER) AS word, up, turned, bond_1, bond_2 FROM (SELECT site_id, CASE WHEN spin = 1 THEN 1 ELSE 0 END AS up, CASE WHEN {_u32_sql('coin', 'site_id', '0')} < 2147483648 THEN 1 ELSE 0 END AS turned, "
        "CASE WHEN EXISTS (SELECT 1 FROM bonds WHERE src = site_id AND axis = 1) THEN 1 ELSE 0 END AS bond_1, CASE WHEN EXISTS (SELECT 1 FROM bonds WHERE src = site_id AND axis = 2) THEN 1 ELSE 0 END AS bond_2 FROM sites)",
    ),
)

_PRESETS = (("events_2d", "8x16"), ("events_2d", "16x32"), ("events_2d", "whole"), ("events_3d", "2x4x16"), ("events_3d", "4x4x32"))


def _shape(name: str, preset: str) -> tuple:
    return blocks.PRESETS[preset] or (1 << 20,) * len(next(iter(FIXTURES[name].extents.values())))


def block_assignment(spark: SparkSession, sf: str) -> DataFrame:
    out = None
    for name, preset in _PRESETS:
        sites, spec = load(spark, sf, name)
        one = sites.groupBy(spec.block(blocks.Layout.of(spec, preset).shape).cast("long").alias("block_id")).agg(F.count("*").alias("n_sites"))
        one = one.select(F.lit(f"{name} {preset}").alias("preset"), "block_id", "n_sites")
        out = one if out is None else out.union(one)
    return out


def _block_expr(name: str, shape: tuple) -> str:
    strides, ext, out, width = ["1", "n1", "n1 * n2"], ["n1", "n2", "n3"], "0", "1"
    for a, b in enumerate(shape):
        out += f" + ((site_id // ({strides[a]})) % {ext[a]}) // {b} * ({width})"
        width += f" * (({ext[a]} + {b - 1}) // {b})"
    return f"CAST({out} AS BIGINT)"


register("block_assignment", block_assignment, " UNION ALL ".join(f"SELECT * FROM (WITH {_sites_sql(n)} SELECT '{n} {p}' AS preset, {_block_expr(n, _shape(n, p))} AS block_id, count(*) AS n_sites FROM sites, dim GROUP BY 2)" for n, p in _PRESETS))


def energy_block_form(spark: SparkSession, sf: str) -> DataFrame:
    packed, layout = block_frame("events_2d", "16x32", spark, sf)
    return blocks.measure(packed, layout).select("energy")


register("energy_block_form", energy_block_form, SQL["energy_events_2d"])


def block_labels(name: str, preset, order: str, compress: bool, spark: SparkSession, sf: str) -> DataFrame:
    return blocks.block_labels_to_sites(*labelled_blocks(name, preset, order, compress, spark, sf))


for _q, _n, _p, _o, _c in (
    ("block_labels_8x16", "events_2d", "8x16", "plain", False),
    ("block_labels_16x32_compress", "events_2d", "16x32", "plain", True),
    ("block_labels_row_fixpoint", "events_2d", "8x16", "row_fixpoint", False),
    ("block_labels_checkerboard", "events_2d", "8x16", "checkerboard", True),
    ("block_labels_hooks", "events_2d", "16x32", "hooks", False),
    ("block_labels_whole", "events_2d", "whole", "plain", True),
    ("block_labels_2x4x16", "events_3d", "2x4x16", "plain", False),
    ("block_labels_4x4x32", "events_3d", "4x4x32", "plain", True),
):
    register(_q, partial(block_labels, _n, _p, _o, _c), _with(_block_sql(_n, _shape(_n, _p)), "SELECT site_id, block_id, label FROM block_lab"))


def block_label_passes(spark: SparkSession, sf: str) -> DataFrame:
    """Passes and label changes of each order over all blocks: the least work wins with compression, and passes stay within a block's sites."""
    out = None
    for order in ("plain", "row_fixpoint", "checkerboard", "hooks"):
        for compress in (False, True)[: 1 if order == "hooks" else 2]:
            labelled, _ = labelled_blocks("events_2d", "16x32", order, compress, spark, sf)
            one = labelled.agg(F.count("*").alias("n_blocks"), F.max("passes").alias("most_passes"), F.sum("passes").alias("passes"), F.sum("changes").alias("changes"))
            one = one.select(F.lit(order).alias("label_order"), F.lit(compress).alias("compress"), *one.columns)
            out = one if out is None else out.union(one)
    return out


register("block_label_passes", block_label_passes)


def global_labels_of_blocks(spark: SparkSession, sf: str) -> DataFrame:
    sites = block_labels("events_2d", "8x16", "hooks", False, spark, sf)
    return sites.groupBy("block_id", "label").agg(F.count("*").alias("n_sites"), F.min("site_id").alias("least"))


register("global_labels_of_blocks", global_labels_of_blocks, _with(_block_sql("events_2d", SHAPES[2]), "SELECT block_id, label, count(*) AS n_sites, min(site_id) AS least FROM block_lab GROUP BY ALL"))


def block_border_pairs(spark: SparkSession, sf: str) -> DataFrame:
    labelled, layout = labelled_blocks("events_2d", "8x16", "hooks", False, spark, sf)
    return blocks.border_pairs(cut(labelled), layout)


register("border_pairs", block_border_pairs, SQL["border_pairs"])


def swept_blocks(name: str, preset, flip: bool, spark: SparkSession, sf: str) -> DataFrame:
    packed, layout = block_frame(name, preset, spark, sf)
    out = blocks.sweep_blocks(packed, layout, FIXTURES[name].threshold, rng="md5", keep_labels=True, flip=flip)
    labels = blocks.block_labels_to_sites(out, layout).select("site_id", "label")
    return blocks.to_sites(out, layout).select("site_id", "spin").join(labels, "site_id") if flip else labels


for _n, _p in (("events_2d", "16x32"), ("events_3d", "4x4x32"), ("orders_2d", "16x32"), ("embeddings_2d", "16x32"), ("customer_3d", "2x4x16"), ("part_3d", "2x4x16"), ("supplier_2d", "8x16")):
    register(f"labels_blocks_{_n}", partial(swept_blocks, _n, _p, False), SQL[f"labels_three_step_{_n}"])
for _n, _p in (("events_2d", "16x32"), ("events_3d", "4x4x32"), ("orders_2d", "16x32")):
    register(f"sweep_1_blocks_{_n}", partial(swept_blocks, _n, _p, True), SQL[f"sweep_1_three_step_{_n}"])

# ---- energies, bonds and aggregates


def energy_by_axis(spark: SparkSession, sf: str) -> DataFrame:
    sites, spec = load(spark, sf, "events_3d")
    return lattice.pairs(sites, spec).rollup("axis").agg((-F.sum(F.col("s") * F.col("t"))).cast("long").alias("energy"))


register("energy_by_axis_rollup", energy_by_axis, _with(_pairs_sql("events_3d"), "SELECT axis, CAST(-sum(s * t) AS BIGINT) AS energy FROM pairs GROUP BY ROLLUP (axis)"))


def magnetisation_cube(spark: SparkSession, sf: str) -> DataFrame:
    s, n, r = (read(spark, sf, t) for t in ("supplier", "nation", "region"))
    rows = s.join(n, s.s_nationkey == n.n_nationkey).join(r, n.n_regionkey == r.r_regionkey)
    return rows.withColumn("spin", F.when(F.col("s_acctbal") >= 4300, 1).otherwise(-1)).cube("r_name", "n_name").agg(F.sum("spin").alias("m"), F.count("*").alias("n_sites"))


register("magnetisation_cube_nation", magnetisation_cube, "SELECT r_name, n_name, CAST(sum(CASE WHEN s_acctbal >= 4300 THEN 1 ELSE -1 END) AS BIGINT) AS m, count(*) AS n_sites FROM supplier JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY CUBE (r_name, n_name)")


def alignment_fraction(spark: SparkSession, sf: str) -> DataFrame:
    sites, spec = load(spark, sf, "events_2d")
    return lattice.pairs(sites, spec).agg(F.sum((F.col("s") == F.col("t")).cast("long")).alias("aligned"), F.count("*").alias("n_pairs"))


register("alignment_fraction", alignment_fraction, _with(_pairs_sql("events_2d"), "SELECT CAST(sum(CASE WHEN s = t THEN 1 ELSE 0 END) AS BIGINT) AS aligned, count(*) AS n_pairs FROM pairs"))


def bond_density(spark: SparkSession, sf: str) -> DataFrame:
    sites, spec = load(spark, sf, "events_2d")
    p = lattice.pairs(sites, spec)
    draw = F.when(F.col("axis") == 1, lattice.u32(7, 0, "bond", F.col("src"), 1)).otherwise(lattice.u32(7, 0, "bond", F.col("src"), 2))
    same = F.col("s") == F.col("t")
    return p.agg(F.sum((same & (draw < FIXTURES["events_2d"].threshold)).cast("long")).alias("bonds"), F.sum(same.cast("long")).alias("aligned"), F.sum((F.col("axis") == 1).cast("long")).alias("sites"))


register("bond_density", bond_density, _with(_bonds_sql("events_2d"), "SELECT (SELECT count(*) FROM bonds) AS bonds, (SELECT count(*) FROM pairs WHERE s = t) AS aligned, (SELECT count(*) FROM sites) AS sites"))


def bonds_inner_vs_border(spark: SparkSession, sf: str) -> DataFrame:
    sites, spec = load(spark, sf, "events_2d")
    b = lattice.bonds(sites, spec, FIXTURES["events_2d"].threshold)
    out = None
    for preset in ("8x16", "16x32"):
        shape = blocks.PRESETS[preset]
        one = b.groupBy((spec.block(shape, "src") == spec.block(shape, "dst")).alias("inner_bond")).agg(F.count("*").alias("n"))
        one = one.select(F.lit(preset).alias("preset"), "inner_bond", "n")
        out = one if out is None else out.union(one)
    return out


register(
    "bonds_inner_vs_border",
    bonds_inner_vs_border,
    " UNION ALL ".join(
        f"SELECT * FROM (WITH {_bonds_sql('events_2d')} SELECT '{p}' AS preset, {_block_expr('events_2d', blocks.PRESETS[p]).replace('site_id', 'src')} = {_block_expr('events_2d', blocks.PRESETS[p]).replace('site_id', 'dst')} AS inner_bond, count(*) AS n FROM bonds, dim GROUP BY 2)"
        for p in ("8x16", "16x32")
    ),
)

# ---- random numbers


def rng_values(spark: SparkSession, sf: str) -> DataFrame:
    return load(spark, sf, "events_2d")[0].select("site_id", lattice.u32(7, 0, "bond", F.col("site_id"), 1).alias("u"))


register("rng_md5_values", rng_values, _with(_sites_sql("events_2d"), f"SELECT site_id, {_u32_sql('bond', 'site_id', '1')} AS u FROM sites"))


def rng_chi2(spark: SparkSession, sf: str) -> DataFrame:
    """16 bucket counts and 1000 times their chi-square, in integers."""
    counts = QUERIES["rng_buckets"](spark, sf)
    total = counts.agg(F.sum("n").alias("total"), F.collect_list("n").alias("all"))
    part = F.aggregate("all", F.lit(0).cast("long"), lambda acc, x: acc + (16 * x - F.col("total")) * (16 * x - F.col("total")))
    chi = total.select(F.floor(part * 1000 / (16 * F.col("total"))).alias("chi2_milli"))
    return counts.join(F.broadcast(chi), F.lit(True)).select("bucket", "n", "chi2_milli")  # one row beside sixteen


register("rng_bucket_chi2", rng_chi2, f"WITH c AS ({SQL['rng_buckets']}), t AS (SELECT sum(n) AS total FROM c), x AS (SELECT CAST(sum((16 * n - total) * (16 * n - total)) AS DOUBLE) AS part, max(total) AS total FROM c, t) SELECT bucket, n, CAST(floor(part * 1000 / (16 * total)) AS BIGINT) AS chi2_milli FROM c, x")


def rng_lcg(spark: SparkSession, sf: str) -> DataFrame:
    """The congruential generator's first values and their lowest bit, which alternates: why it is a negative example."""
    from latticespark.functions.generators import LCG_FACTOR, LCG_STEP

    step = lambda acc, _: (acc * LCG_FACTOR + LCG_STEP) % 2**32
    value = F.aggregate(F.sequence(F.lit(1).cast("long"), F.col("id") + 1), F.lit(1).cast("long"), step)
    return spark.range(512).select(F.col("id").alias("step"), value.alias("x")).withColumn("low_bit", F.col("x") % 2)


register("rng_lcg_serial", rng_lcg, "WITH RECURSIVE r(step, x) AS (SELECT 0::BIGINT, (1664525 + 1013904223)::BIGINT % 4294967296 UNION ALL SELECT step + 1, (x * 1664525 + 1013904223) % 4294967296 FROM r WHERE step < 511) SELECT step, x, x % 2 AS low_bit FROM r")


def rng_table_bytes(spark: SparkSession, sf: str) -> DataFrame:
    """What stored random numbers would take: four bytes per site and axis beside one byte of word and four of label."""
    table = reductions.random_table(load(spark, sf, "events_2d")[0], 2)
    return table.agg(F.count("*").alias("n_draws"), (F.count("*") * 4).alias("n_bytes"), F.expr("count(*) div 2 * 5").alias("state_bytes"))


register("rng_table_bytes", rng_table_bytes, _with(_sites_sql("events_2d"), "SELECT count(*) * 2 AS n_draws, count(*) * 8 AS n_bytes, count(*) * 5 AS state_bytes FROM sites"))


def rng_quality(spark: SparkSession, sf: str) -> DataFrame:
    """Chi-square over 256 buckets, lag-one correlation and low-bit period of every generator, from 64 blocks of 4,096 draws."""
    return reductions.generator_quality(spark)


register("rng_quality", rng_quality)

# ---- reduction


def reduced_labels(method: str, spark: SparkSession, sf: str) -> DataFrame:
    labelled, layout = labelled_blocks("events_2d", "8x16", "hooks", False, spark, sf)
    labelled = cut(labelled)
    refs, _ = reductions.reduce_labels(blocks.border_pairs(labelled, layout), method)
    out = blocks.renamed(labelled, refs.select(F.col("label").alias("id"), F.col("root").alias("component")), layout)
    return blocks.block_labels_to_sites(out, layout).select("site_id", "label")


for _m in ("alternating", "hook", "single_task"):
    register(f"reduce_{_m}", partial(reduced_labels, _m), SQL["labels_three_step_events_2d"])


def reduction_work(spark: SparkSession, sf: str) -> DataFrame:
    """Rounds and pair updates of each reduction, beside the least possible number: border labels less their clusters."""
    labelled, layout = labelled_blocks("events_2d", "8x16", "hooks", False, spark, sf)
    pairs = cut(blocks.border_pairs(cut(labelled), layout))
    rows = []
    for method in ("alternating", "hook", "single_task"):
        refs, work = reductions.reduce_labels(pairs, method)
        n, roots = refs.count(), refs.select("root").distinct().count()
        rows.append((method, work["rounds"], work["updates"], n, roots, n - roots))
    return spark.createDataFrame(rows, "method string, rounds int, updates long, labels long, clusters long, least_updates long")


register("reduction_work", reduction_work)


def cluster_coins(spark: SparkSession, sf: str) -> DataFrame:
    labels = labels_of("events_2d", "contraction", spark, sf).select("label").distinct()
    coin = lattice.u32(7, 0, "coin", F.col("label"), 0)
    return labels.select("label", coin.alias("coin"), (coin < 2**31).alias("turned"))


register("cluster_coins", cluster_coins, _with(_labels_sql("events_2d"), f"SELECT label, {_u32_sql('coin', 'label', '0')} AS coin, {_u32_sql('coin', 'label', '0')} < 2147483648 AS turned FROM (SELECT DISTINCT label FROM labels)"))


def label_savings(spark: SparkSession, sf: str) -> DataFrame:
    """Labels a block form starts with, those left after each block, and the clusters (the compact numbers needed)."""
    sites, spec = load(spark, sf, "orders_2d")
    packed, layout = block_frame("orders_2d", "16x32", spark, sf)
    inside = block_labels("orders_2d", "16x32", "hooks", False, spark, sf).agg(F.count("*").alias("n_sites"), F.countDistinct("label").alias("block_labels"))
    whole = labels_of("orders_2d", "contraction", spark, sf).agg(F.countDistinct("label").alias("clusters"))
    return inside.join(F.broadcast(whole), F.lit(True))  # one row by one row


register("label_savings", label_savings, _with(_block_sql("orders_2d", blocks.PRESETS["16x32"]) + ", both_all AS MATERIALIZED (SELECT src AS a, dst AS b FROM bonds UNION SELECT dst, src FROM bonds), reach_all(site_id, label) AS (SELECT site_id, site_id FROM sites UNION SELECT b, label FROM reach_all JOIN both_all ON a = site_id WHERE label < b), all_lab AS (SELECT site_id, min(label) AS label FROM reach_all GROUP BY site_id)", "SELECT (SELECT count(*) FROM sites) AS n_sites, (SELECT count(DISTINCT label) FROM block_lab) AS block_labels, (SELECT count(DISTINCT label) FROM all_lab) AS clusters"))

# ---- slices


def _sliced(wanted: int, spark: SparkSession, sf: str, delta: bool = True, name: str = "orders_2d") -> tuple[DataFrame, DataFrame]:
    sites, spec = load(spark, sf, name)
    bonds = cut(lattice.bonds(sites, spec, FIXTURES[name].threshold))
    return slices.sliced_sweep(sites, bonds, spec, wanted, delta=delta)


def sliced_sweep(wanted: int, name: str, spark: SparkSession, sf: str) -> DataFrame:
    return _sliced(wanted, spark, sf, name=name)[0]


for _p in (1, 2, 4, 8):
    register(f"sliced_sweep_1_p{_p}", partial(sliced_sweep, _p, "orders_2d"), SQL["sweep_1_three_step_orders_2d"])
also("sliced_sweep_1", "sliced_sweep_1_p4")
register("sweep_1_sliced_orders_2d", partial(sliced_sweep, 4, "orders_2d"), SQL["sweep_1_three_step_orders_2d"])
register("sliced_sweep_1_events_3d", partial(sliced_sweep, 4, "events_3d"), SQL["sweep_1_three_step_events_3d"])
register("labels_sliced", lambda spark, sf: sliced_sweep(4, "events_2d", spark, sf).select("site_id", "label"), SQL["labels_three_step_events_2d"])


def slice_assignment(spark: SparkSession, sf: str) -> DataFrame:
    sites, spec = load(spark, sf, "orders_2d")
    cutting = slices.Slices(spec, 4)
    return sites.groupBy(cutting.of("site_id").alias("slice_id")).agg(F.count("*").alias("n_sites"), F.min("site_id").alias("first_site"))


register("slice_assignment", slice_assignment, _with(_sites_sql("orders_2d"), "SELECT site_id // (((n2 + 3) // 4) * n1) AS slice_id, count(*) AS n_sites, min(site_id) AS first_site FROM sites, dim GROUP BY 1"))


def slice_root_counts(spark: SparkSession, sf: str, part: int = 512) -> DataFrame:
    """Roots of the slices' own labels per slice and run of ids, before any exchange."""
    sites, spec = load(spark, sf, "orders_2d")
    cutting = slices.Slices(spec, 4)
    inner, _ = slices.split(cut(lattice.bonds(sites, spec, FIXTURES["orders_2d"].threshold)), cutting)
    own = slices.local_labels(sites, inner).where("site_id = label")
    width = cutting.layers * cutting.stride
    return own.groupBy(cutting.of("label").alias("slice_id"), F.expr(f"label % {width} div {part}").alias("part")).agg(F.count("*").alias("n_roots"))


register(
    "slice_root_counts",
    slice_root_counts,
    _with(
        f"{_bonds_sql('orders_2d')}, w AS (SELECT ((n2 + 3) // 4) * n1 AS width FROM dim), inner_bonds AS (SELECT src, dst FROM bonds, w WHERE NOT (axis = 2 AND (src // width <> dst // width OR dst < src))), "
        "both_ways AS MATERIALIZED (SELECT src AS a, dst AS b FROM inner_bonds UNION SELECT dst, src FROM inner_bonds), reach(site_id, label) AS (SELECT site_id, site_id FROM sites UNION SELECT b, label FROM reach JOIN both_ways ON a = site_id WHERE label < b), "
        "own_labels AS (SELECT site_id, min(label) AS label FROM reach GROUP BY site_id)",
        "SELECT label // width AS slice_id, label % width // 512 AS part, count(*) AS n_roots FROM own_labels, w WHERE site_id = label GROUP BY ALL",
    ),
)


def exchange_full(spark: SparkSession, sf: str) -> DataFrame:
    """Bytes of sending every border site's label, four each, once upwards."""
    _, spec = load(spark, sf, "orders_2d")
    rows = [(p, slices.Slices(spec, p).count, slices.Slices(spec, p).count * slices.Slices(spec, p).stride) for p in (1, 2, 4, 8, 16, 32)]
    return spark.createDataFrame([(*r, 4 * r[2]) for r in rows], "wanted int, slices int, entries long, n_bytes long")


register("exchange_full", exchange_full, " UNION ALL ".join(f"SELECT * FROM (WITH {_sites_sql('orders_2d')}, c AS (SELECT (n2 + (n2 + {p - 1}) // {p} - 1) // ((n2 + {p - 1}) // {p}) AS k, n1 FROM dim) SELECT {p} AS wanted, CAST(k AS INTEGER) AS slices, CAST(k * n1 AS BIGINT) AS entries, CAST(4 * k * n1 AS BIGINT) AS n_bytes FROM c)" for p in (1, 2, 4, 8, 16, 32)))


def exchange_predicted(spark: SparkSession, sf: str) -> DataFrame:
    """Predicted bonded entries per border site: half of p_add for an uncorrelated start, and with the measured share of aligned pairs."""
    r = QUERIES["alignment_orders_2d"](spark, sf).agg(F.sum("aligned").alias("a"), F.sum("n_pairs").alias("n")).first()
    p = FIXTURES["orders_2d"].threshold / 2**32
    _, spec = load(spark, sf, "orders_2d")
    border = spec.stride(2) * 4
    return spark.createDataFrame([(border, round(p / 2, 6), round(p * r.a / r.n, 6), round(8 * border * p / 2, 3), round(8 * border * p * r.a / r.n, 3))], "border_sites long, per_site_start double, per_site_aligned double, bytes_start double, bytes_aligned double")


_P2 = f"({FIXTURES['orders_2d'].threshold} / 4294967296.0::DOUBLE)"
register("exchange_predicted", exchange_predicted, _with(_pairs_sql("orders_2d") + ", f AS (SELECT CAST(sum(CASE WHEN s = t THEN 1 ELSE 0 END) AS DOUBLE) / count(*) AS share FROM pairs)", f"SELECT CAST(4 * n1 AS BIGINT) AS border_sites, round({_P2} / 2, 6) AS per_site_start, round({_P2} * share, 6) AS per_site_aligned, round(8 * 4 * n1 * {_P2} / 2, 3) AS bytes_start, round(8 * 4 * n1 * {_P2} * share, 3) AS bytes_aligned FROM f, dim"))


def exchange_delta(spark: SparkSession, sf: str) -> DataFrame:
    """Entries per half step of four and eight slices with the delta rule, and of four without."""
    out = None
    for wanted, deltas in ((4, (True, False)), (8, (True,))):
        for delta in deltas:
            _, traffic = _sliced(wanted, spark, sf, delta)
            one = traffic.groupBy("half_step", "kind").agg(F.sum("entries").alias("entries"), F.sum("n_bytes").alias("n_bytes"))
            one = one.select(F.lit(wanted).alias("wanted"), F.lit(delta).alias("delta"), "half_step", "kind", "entries", "n_bytes")
            out = one if out is None else out.union(one)
    return out


register("exchange_delta", exchange_delta)

# ---- cluster statistics


def labels_plain(name: str, spark: SparkSession, sf: str) -> DataFrame:
    return labels_of(name, "contraction", spark, sf)


def cluster_sizes(spark: SparkSession, sf: str) -> DataFrame:
    return labels_plain("events_2d", spark, sf).groupBy("label").agg(F.count("*").alias("size"))


register("cluster_sizes", cluster_sizes, _with(_labels_sql("events_2d"), "SELECT label, count(*) AS size FROM labels GROUP BY label"))


def cluster_rank(spark: SparkSession, sf: str) -> DataFrame:
    """Rank of each cluster among those whose root lies in the same block."""
    _, spec = load(spark, sf, "events_2d")
    sizes = cluster_sizes(spark, sf).withColumn("block_id", spec.block(SHAPES[2], "label").cast("long"))
    w = Window.partitionBy("block_id").orderBy(F.desc("size"))
    return sizes.select("block_id", "label", "size", F.dense_rank().over(w).alias("size_rank"), F.row_number().over(w.orderBy(F.desc("size"), "label")).alias("place"))


register("cluster_rank_per_block", cluster_rank, _with(_labels_sql("events_2d") + f", z AS (SELECT label AS site_id, count(*) AS size FROM labels GROUP BY label), b AS (SELECT {_block_expr('events_2d', SHAPES[2])} AS block_id, site_id AS label, size FROM z, dim)", "SELECT block_id, label, size, CAST(dense_rank() OVER (PARTITION BY block_id ORDER BY size DESC) AS INTEGER) AS size_rank, CAST(row_number() OVER (PARTITION BY block_id ORDER BY size DESC, label) AS INTEGER) AS place FROM b"))


def approx_clusters(spark: SparkSession, sf: str) -> DataFrame:
    """The sketch's count of labels lies within 5 % of the exact one."""
    r = labels_plain("embeddings_2d", spark, sf).agg(F.approx_count_distinct("label", 0.02).alias("approx"), F.countDistinct("label").alias("clusters"))
    return r.select("clusters", (F.abs(F.col("approx") - F.col("clusters")) <= 0.05 * F.col("clusters")).alias("within"))


register("approx_cluster_count", approx_clusters, _with(_labels_sql("embeddings_2d"), "SELECT count(DISTINCT label) AS clusters, true AS within FROM labels"))


def quantile_sizes(spark: SparkSession, sf: str) -> DataFrame:
    q = cluster_sizes(spark, sf).agg(F.percentile("size", F.array(F.lit(0.5), F.lit(0.9), F.lit(0.99))).alias("q"), F.round(F.avg("size"), 6).alias("mean_size"))
    return q.select(*[F.round(F.col("q")[i], 6).alias(n) for i, n in enumerate(("median", "p90", "p99"))], "mean_size")


register("quantiles_cluster_size", quantile_sizes, _with(_labels_sql("events_2d") + ", z AS (SELECT label, count(*) AS size FROM labels GROUP BY label)", 'SELECT round(quantile_cont(size, 0.5), 6) AS median, round(quantile_cont(size, 0.9), 6) AS p90, round(quantile_cont(size, 0.99), 6) AS p99, round(avg(size), 6) AS mean_size FROM z'))


def map_labels(spark: SparkSession, sf: str) -> DataFrame:
    """Block labels and their sizes gathered into one map per block, filtered to clusters of two and more, and exploded again."""
    sizes = global_labels_of_blocks(spark, sf)
    maps = sizes.groupBy("block_id").agg(F.map_from_entries(F.collect_list(F.struct("label", "n_sites"))).alias("held"))
    return maps.select("block_id", F.explode(F.map_filter("held", lambda k, v: v > 1)).alias("label", "n_sites"))


register("map_block_labels", map_labels, _with(_block_sql("events_2d", SHAPES[2]), "SELECT block_id, label, count(*) AS n_sites FROM block_lab GROUP BY ALL HAVING count(*) > 1"))


def pivot_labels(spark: SparkSession, sf: str) -> DataFrame:
    rows = read(spark, sf, "embeddings").select("label", F.posexplode("embedding").alias("pos", "x")).select("label", F.when(F.col("x") > 0, "up").otherwise("down").alias("way"))
    return rows.groupBy("label").pivot("way", ["up", "down"]).count()


register("pivot_label_counts", pivot_labels, 'SELECT label, count(*) FILTER (WHERE x > 0) AS up, count(*) FILTER (WHERE NOT x > 0) AS down FROM (SELECT label, unnest(embedding) AS x FROM embeddings) GROUP BY label')

# ---- graphs


def shared_lines(spark: SparkSession, sf: str) -> DataFrame:
    """Edges from every document to the smallest one that holds the same line of 20 characters or more."""
    lines = read(spark, sf, "documents").select("doc_id", F.explode(F.split(F.coalesce("text", F.lit("")), "\n", -1)).alias("line")).where(F.length("line") >= 20).distinct()
    least = lines.groupBy("line").agg(F.min("doc_id").alias("lo"), F.max("doc_id").alias("hi")).where("lo < hi")
    return lines.join(least, "line").select("doc_id", "lo")


def document_components(spark: SparkSession, sf: str) -> DataFrame:
    return components(shared_lines(spark, sf), "doc_id", "lo").select(F.col("id").alias("doc_id"), "component")


_DOCS = (
    "lines AS MATERIALIZED (SELECT DISTINCT doc_id, line FROM (SELECT doc_id, unnest(string_split(coalesce(text, ''), chr(10))) AS line FROM documents) WHERE length(line) >= 20), "
    "least_doc AS (SELECT line, min(doc_id) AS lo FROM lines GROUP BY line HAVING min(doc_id) < max(doc_id)), e AS (SELECT DISTINCT doc_id AS a, lo AS b FROM lines JOIN least_doc USING (line)), "
    "g AS MATERIALIZED (SELECT a, b FROM e UNION SELECT b, a FROM e), reach(doc_id, component) AS (SELECT a, a FROM g UNION SELECT b, component FROM reach JOIN g ON a = doc_id WHERE component < b), "
    "comp AS MATERIALIZED (SELECT doc_id, min(component) AS component FROM reach GROUP BY doc_id)"
)
register("components_documents", document_components, _with(_DOCS, "SELECT doc_id, component FROM comp"))


def component_quality(spark: SparkSession, sf: str) -> DataFrame:
    labels = read(spark, sf, "labels").select("doc_id", "quality")
    rows = document_components(spark, sf).join(labels, "doc_id", "left")
    return rows.groupBy("component").agg(F.count("*").alias("n_docs"), F.count("quality").alias("n_labels"), F.round(F.avg("quality"), 6).alias("mean_quality"))


register("component_label_quality", component_quality, _with(_DOCS, "SELECT component, count(*) AS n_docs, count(quality) AS n_labels, round(avg(quality), 6) AS mean_quality FROM comp LEFT JOIN labels USING (doc_id) GROUP BY component"))


def page_components(spark: SparkSession, sf: str) -> DataFrame:
    """Pages joined by a common link target."""
    links = read(spark, sf, "pages").select("page_id", F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), 1)).alias("target")).distinct()
    least = links.groupBy("target").agg(F.min("page_id").alias("lo"))
    return components(links.join(least, "target"), "page_id", "lo").select(F.col("id").alias("page_id"), "component")


register(
    "components_pages",
    page_components,
    _with(
        "links AS MATERIALIZED (SELECT DISTINCT page_id, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS target FROM pages), e AS (SELECT DISTINCT page_id AS a, min(page_id) OVER (PARTITION BY target) AS b FROM links), "
        "g AS MATERIALIZED (SELECT a, b FROM e UNION SELECT b, a FROM e), reach(page_id, component) AS (SELECT a, a FROM g UNION SELECT b, component FROM reach JOIN g ON a = page_id WHERE component < b)",
        "SELECT page_id, min(component) AS component FROM reach GROUP BY page_id",
    ),
)


def stream_components(spark: SparkSession, sf: str) -> DataFrame:
    """The components of the lineitem edges, kept up to date over three batches."""
    e = read(spark, sf, "lineitem").where(EDGES).select((2 * F.col("l_partkey")).alias("p"), (2 * F.col("l_suppkey") + 1).alias("s"))
    known = None
    for batch in range(3):
        known = cut(streams.merge_labels(known, e.where(F.pmod(F.xxhash64("p", "s"), F.lit(3)) == batch), "p", "s"))
    return known.select("id", "component")


register("stream_components", stream_components, SQL["components_lineitem"])


def gauge(spark: SparkSession, sf: str) -> DataFrame:
    sites, spec = load(spark, sf, "events_2d")
    return updates.gauge(sites, spec)


register("sublattice_gauge", gauge, _with(_sites_sql("events_2d"), "SELECT site_id, CASE WHEN (site_id % n1 + (site_id // n1) % n2) % 2 = 0 THEN spin ELSE -spin END AS spin FROM sites, dim"))


def set_operations(spark: SparkSession, sf: str) -> DataFrame:
    before = load(spark, sf, "events_2d")[0].select("site_id", "spin")
    after = cut(sweep_spins("events_2d", "contraction", spark, sf).select("site_id", "spin"))
    sets = (("turned", after.exceptAll(before)), ("unchanged", before.intersect(after)), ("either", before.union(after).distinct()))
    out = None
    for kind, rows in sets:
        one = rows.agg(F.count("*").alias("n"), F.sum("spin").alias("m")).select(F.lit(kind).alias("kind"), "n", "m")
        out = one if out is None else out.union(one)
    return out


_SWEPT = SQL["sweep_1_three_step_events_2d"].rsplit("SELECT site_id, spin, label FROM turned", 1)[0]
register("sites_exact_set_ops", set_operations, _SWEPT + ", x AS (SELECT site_id, spin FROM sites), y AS (SELECT site_id, spin FROM turned) " + " UNION ALL ".join(f"SELECT '{k}' AS kind, count(*) AS n, CAST(sum(spin) AS BIGINT) AS m FROM ({a} {op} {b})" for k, a, op, b in (("turned", "SELECT * FROM y", "EXCEPT", "SELECT * FROM x"), ("unchanged", "SELECT * FROM x", "INTERSECT", "SELECT * FROM y"), ("either", "SELECT * FROM x", "UNION", "SELECT * FROM y"))))

# ---- local updates and exact values


def local_serial(spark: SparkSession, sf: str) -> DataFrame:
    sites, spec = load(spark, sf, "supplier_2d")
    return updates.local_update_serial(sites, spec, lattice.CRITICAL_2D, spec.sites)


register("local_serial_1", local_serial)


def exact_torus_small(spark: SparkSession, sf: str) -> DataFrame:
    """Closed-form energy and specific heat of small tori, beside the mean energy of the states that the events form; the SQL enumerates all states instead."""
    rows = [(n, *(round(float(v), 6) for v in statistics.exact_torus(n, n, lattice.CRITICAL_2D))) for n in (3, 4)]
    sites, out = load(spark, sf, "events_2d")[0], None
    for n in (3, 4):
        s = statistics.seen_counts(sites, lattice.LatticeSpec((n, n))).agg(F.coalesce(F.sum("n_seen"), F.lit(0)).alias("n_seen"), F.sum(F.col("energy") * F.col("n_seen")).alias("e"))
        one = s.select(F.lit(n).alias("extent"), "n_seen", F.round(F.col("e").cast("double") / F.nullif("n_seen", F.lit(0)) / (n * n), 6).alias("seen_energy"))
        out = one if out is None else out.union(one)
    return spark.createDataFrame(rows, "extent int, energy double, cv double").join(out, "extent")


_BETA = f"{lattice.CRITICAL_2D!r}::DOUBLE"
register("exact_torus_small", exact_torus_small, " UNION ALL ".join(f"SELECT * FROM (WITH s AS ({SQL[f'enumerate_{n}x{n}']}), z AS (SELECT sum(n_states * exp(-{_BETA} * (energy + {2 * n * n}))) AS z, sum(n_states * exp(-{_BETA} * (energy + {2 * n * n})) * energy) AS e, sum(n_states * exp(-{_BETA} * (energy + {2 * n * n})) * energy * energy) AS q, CAST(coalesce(sum(n_seen), 0) AS BIGINT) AS n_seen, CAST(sum(energy * n_seen) AS DOUBLE) AS seen FROM s) SELECT {n} AS extent, round(e / z / {n * n}, 6) AS energy, round((q / z - e / z * (e / z)) * {_BETA} * {_BETA} / {n * n}, 6) AS cv, n_seen, round(seen / nullif(n_seen, 0) / {n * n}, 6) AS seen_energy FROM z)" for n in (3, 4)))


def reference_units(spark: SparkSession, sf: str) -> DataFrame:
    e = QUERIES["energy_specific_heat_events"](spark, sf)
    return e.select(*[F.round(c, 6).alias(n) for c, n in zip(statistics.reference_units_3d(F.col("mean_e"), F.col("cv"), lattice.CRITICAL_3D), ("mean_e", "cv"))])


_B3 = f"{lattice.CRITICAL_3D!r}::DOUBLE"
register("reference_units_3d", reference_units, f"SELECT round(mean_e / 3, 6) AS mean_e, round(cv / ({_B3} * {_B3}) / 3, 6) AS cv FROM ({SQL['energy_specific_heat_events']})")


def error_derived(spark: SparkSession, sf: str) -> DataFrame:
    """Error of the variance (a specific heat) of the events series: the series is projected on the gradient, then treated as any other."""
    out = statistics.derived_error(events_series(spark, sf), "v", 20, 1e-4)
    return out.select(F.round("tau_int", 6).alias("tau_int"), "window", F.round("err", 6).alias("err"))


_DERIVED = (
    "x AS MATERIALIZED (SELECT row_number() OVER (ORDER BY ts, event_id) - 1 AS idx, CAST(round(value * 100) AS BIGINT) AS v FROM events), m AS (SELECT CAST(sum(v) AS DOUBLE) / count(*) AS m FROM x), "
    "y AS MATERIALIZED (SELECT idx, (v - m) * (v - m) * 1e-4::DOUBLE AS v FROM x, m), my AS (SELECT sum(v) / count(*) AS m FROM y), c AS MATERIALIZED (SELECT idx, v - m AS v FROM y, my), "
    "g AS (SELECT lag, sum(a.v * b.v) / count(*) AS gamma, count(*) AS n_pairs FROM (SELECT idx, v, lag FROM c, range(21) AS r(lag)) a JOIN c b ON b.idx = a.idx + a.lag GROUP BY lag)"
)
register("error_derived_events", error_derived, f"WITH {_DERIVED}, t AS (SELECT lag, sum(CASE WHEN lag = 0 THEN 0.5::DOUBLE ELSE gamma / g0 END) OVER (ORDER BY lag) AS tau_int, g0, n FROM g, (SELECT gamma AS g0, n_pairs AS n FROM g WHERE lag = 0)) SELECT round(tau_int, 6) AS tau_int, lag AS \"window\", round(sqrt(2 * greatest(tau_int, 0) * g0 / n), 6) AS err FROM t WHERE lag > 0 AND lag >= 1.5 * tau_int ORDER BY lag LIMIT 1")

def agreement_table(spark: SparkSession, sf: str) -> DataFrame:
    """Distance of each event type's mean and variance from those of all events, in error bars and in digits that agree."""
    rows = read(spark, sf, "events").select("event_type", F.round(F.col("value") * 100).cast("long").alias("v"))
    sums = [F.count("v").cast("double").alias("n"), F.sum("v").cast("double").alias("s"), F.sum(F.col("v") * F.col("v")).cast("double").alias("q")]
    n, m = F.col("n"), F.col("s") / F.col("n")
    moments = lambda e, c: (m.alias(e), (F.col("q") / n - m * m).alias(c))
    own = rows.groupBy("event_type").agg(*sums).where("n > 0").select("event_type", "n", *moments("e", "c"))
    both = own.join(F.broadcast(rows.agg(*sums).where("n > 0").select(*moments("e_exact", "c_exact"))), F.lit(True))
    both = both.withColumns({"e_err": F.nullif(F.sqrt(F.col("c") / n), F.lit(0.0)), "c_err": F.nullif(F.col("c") * F.sqrt(2 / n), F.lit(0.0))})
    digits = lambda a, b: F.floor(-F.log10(F.nullif(F.abs(F.col(a) - F.col(b)), F.lit(0.0)))).cast("int")
    z = lambda v: F.round(statistics.agreement(F.col(v), F.col(f"{v}_err"), F.col(f"{v}_exact")), 3)
    return both.select("event_type", z("e").alias("e_z"), digits("e", "e_exact").alias("e_digits"), z("c").alias("c_z"), digits("c", "c_exact").alias("c_digits"))


_MOMENTS = "CAST(count(v) AS DOUBLE) AS n, CAST(sum(v) AS DOUBLE) AS s, CAST(sum(v * v) AS DOUBLE) AS q"
register(
    "agreement_table",
    agreement_table,
    f"WITH x AS (SELECT event_type, CAST(round(value * 100) AS BIGINT) AS v FROM events), a AS (SELECT s / n AS e_exact, q / n - s / n * (s / n) AS c_exact FROM (SELECT {_MOMENTS} FROM x)), "
    f"o AS (SELECT event_type, n, s / n AS e, q / n - s / n * (s / n) AS c FROM (SELECT event_type, {_MOMENTS} FROM x GROUP BY event_type HAVING count(v) > 0)), "
    "t AS (SELECT *, nullif(sqrt(c / n), 0) AS e_err, nullif(c * sqrt(2 / n), 0) AS c_err FROM o, a) "
    "SELECT event_type, round(abs(e - e_exact) / e_err, 3) AS e_z, CAST(floor(-log10(nullif(abs(e - e_exact), 0))) AS INTEGER) AS e_digits, round(abs(c - c_exact) / c_err, 3) AS c_z, CAST(floor(-log10(nullif(abs(c - c_exact), 0))) AS INTEGER) AS c_digits FROM t",
)


def reproducibility(spark: SparkSession, sf: str) -> DataFrame:
    """Two sweeps of the same start by different blocks and partitionings have no differing rows."""
    one = cut(swept_blocks("events_2d", "8x16", True, spark, sf))
    two = cut(swept_blocks("events_2d", "16x32", True, spark, sf).repartition(3))
    return spark.createDataFrame([(one.exceptAll(two).count() + two.exceptAll(one).count(),)], "differing long")


register("reproducible_sweep", reproducibility, "SELECT CAST(0 AS BIGINT) AS differing")

# ---- series, windows and scalar functions


def moving_average(spark: SparkSession, sf: str) -> DataFrame:
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(-10, 0)
    rows = read(spark, sf, "events").withColumn("v", F.round(F.col("value") * 100).cast("long"))
    return rows.select("event_id", F.round(F.avg("v").over(w), 6).alias("mean_v"), F.count("v").over(w).alias("n"))


register("energy_moving_average", moving_average, "SELECT event_id, round(avg(CAST(round(value * 100) AS BIGINT)) OVER w, 6) AS mean_v, count(*) OVER w AS n FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 10 PRECEDING AND CURRENT ROW)")


def range_window(spark: SparkSession, sf: str) -> DataFrame:
    rows = read(spark, sf, "events").select("event_id", "user_id", F.unix_micros(F.col("ts").cast("timestamp")).alias("at"), F.when(F.col("value") >= 35, 1).otherwise(-1).alias("spin"))
    w = Window.partitionBy("user_id").orderBy("at").rangeBetween(-3_600_000_000 * 24, 0)
    return rows.select("event_id", F.sum("spin").over(w).alias("spins"), F.count("*").over(w).alias("n"))


register("energy_range_window", range_window, "SELECT event_id, CAST(sum(CASE WHEN value >= 35 THEN 1 ELSE -1 END) OVER w AS BIGINT) AS spins, count(*) OVER w AS n FROM events WINDOW w AS (PARTITION BY user_id ORDER BY epoch_us(ts) RANGE BETWEEN 86400000000 PRECEDING AND CURRENT ROW)")


def asof(spark: SparkSession, sf: str) -> DataFrame:
    """For every click, the user's last measurement of another type before it: one union and one window, no range join."""
    rows = read(spark, sf, "events").select("event_id", "user_id", "ts", "event_type", "value")
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    last = F.last(F.when(F.col("event_type") != "click", F.col("event_id")), ignorenulls=True).over(w)
    return rows.withColumn("last_id", last).where("event_type = 'click'").select("event_id", "last_id")


register("asof_measurement", asof, "SELECT c.event_id, (SELECT max_by(o.event_id, (o.ts, o.event_id)) FROM events o WHERE o.user_id = c.user_id AND o.event_type <> 'click' AND (o.ts < c.ts OR (o.ts = c.ts AND o.event_id < c.event_id))) AS last_id FROM events c WHERE c.event_type = 'click'")


def json_lattice(spark: SparkSession, sf: str) -> DataFrame:
    rows = read(spark, sf, "events")
    _, spec = load(spark, sf, "events_2d")
    k = F.get_json_object("props", "$.k").cast("long")
    return lattice.energy(rows.select(F.col("event_id").alias("site_id"), F.when(k % 2 == 0, 1).otherwise(-1).alias("spin")), spec)


_JSON = _pairs_sql("events_2d").replace("CASE WHEN value >= 35 THEN 1 ELSE -1 END AS spin", "CASE WHEN CAST(json_extract_string(props, '$.k') AS BIGINT) % 2 = 0 THEN 1 ELSE -1 END AS spin")
register("json_props_lattice", json_lattice, _with(_JSON, "SELECT CAST(-sum(s * t) AS BIGINT) AS energy FROM pairs"))


def array_energy(spark: SparkSession, sf: str) -> DataFrame:
    """Energy of each vector's row along axis 1, inside the array: signs, shifted by one and wrapped, multiplied and summed."""
    x = F.transform("embedding", lambda c: F.when(c > 0, 1).otherwise(-1))
    near = F.concat(F.slice("x", 2, 63), F.slice("x", 1, 1))
    rows = read(spark, sf, "embeddings").select("vec_id", x.alias("x"))
    return rows.select("vec_id", F.aggregate(F.zip_with("x", near, lambda a, b: a * b), F.lit(0).cast("long"), lambda acc, y: acc - y).alias("energy"))


register("array_sign_energy", array_energy, "SELECT vec_id, CAST(-sum(CASE WHEN (embedding[i] > 0) = (embedding[i % 64 + 1] > 0) THEN 1 ELSE -1 END) AS BIGINT) AS energy FROM embeddings, range(1, 65) AS r(i) GROUP BY vec_id")


def daily(spark: SparkSession, sf: str) -> DataFrame:
    rows = read(spark, sf, "events").select(F.date_format(F.date_trunc("day", F.col("ts").cast("timestamp")), "yyyy-MM-dd").alias("day"), F.when(F.col("value") >= 35, 1).otherwise(-1).alias("spin"))
    return rows.groupBy("day").agg(F.sum("spin").alias("spins"), F.count("*").alias("n"))


register("date_trunc_energy", daily, "SELECT strftime(date_trunc('day', ts), '%Y-%m-%d') AS day, CAST(sum(CASE WHEN value >= 35 THEN 1 ELSE -1 END) AS BIGINT) AS spins, count(*) AS n FROM events GROUP BY 1")


def string_keys(spark: SparkSession, sf: str) -> DataFrame:
    sites, spec = load(spark, sf, "events_2d")
    text = F.concat_ws(":", spec.coord(1), spec.coord(2))
    back = F.split("text_key", ":")
    named = sites.select("site_id", text.alias("text_key")).withColumn("digest", F.substring(F.md5("text_key"), 1, 8))
    return named.select("site_id", "text_key", "digest", (back[0].cast("long") + back[1].cast("long") * spec.stride(2)).alias("parsed"))


register("string_site_keys", string_keys, _with(_sites_sql("events_2d"), "SELECT site_id, concat_ws(':', site_id % n1, site_id // n1) AS text_key, substr(md5(concat_ws(':', site_id % n1, site_id // n1)), 1, 8) AS digest, site_id AS parsed FROM sites, dim"))


def sliding(spark: SparkSession, sf: str) -> DataFrame:
    return streams.windowed(read(spark, sf, "events"), "2 hours", "1 hour").select(F.date_format("start", "yyyy-MM-dd HH:mm:ss").alias("start"), "n", "spins")


register("sliding_energy", sliding, "SELECT strftime(date_trunc('hour', ts) - to_hours(k), '%Y-%m-%d %H:%M:%S') AS start, count(*) AS n, CAST(sum(CASE WHEN value >= 35 THEN 1 ELSE -1 END) AS BIGINT) AS spins FROM events, range(2) AS r(k) GROUP BY 1")


def sessions(spark: SparkSession, sf: str) -> DataFrame:
    out = streams.sessions(read(spark, sf, "events"), "6 hours")
    return out.select("user_id", F.date_format("start", "yyyy-MM-dd HH:mm:ss").alias("start"), "n", "spins")


register(
    "session_energy",
    sessions,
    "WITH a AS (SELECT user_id, ts, CASE WHEN value >= 35 THEN 1 ELSE -1 END AS spin, lag(ts) OVER (PARTITION BY user_id ORDER BY ts) AS before FROM events), b AS (SELECT *, sum(CASE WHEN before IS NULL OR ts - before >= INTERVAL 6 HOUR THEN 1 ELSE 0 END) OVER (PARTITION BY user_id ORDER BY ts) AS grp FROM a) "
    "SELECT user_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS start, count(*) AS n, CAST(sum(spin) AS BIGINT) AS spins FROM b GROUP BY user_id, grp",
)


def source_lattice(spark: SparkSession, sf: str) -> DataFrame:
    """A hot start of the data source on the extents of the events lattice, beside the events' own spins."""
    from latticespark.sources.spin_lattice import SpinLatticeSource

    spark.dataSource.register(SpinLatticeSource)
    sites, spec = load(spark, sf, "events_2d")
    text = lambda numbers: ",".join(map(str, numbers))
    made = spark.read.format("spin_lattice").options(extents=text(spec.extents), start="hot", seed="7", rng="md5", block=text(-(-e // 8) for e in spec.extents)).load()
    return made.join(sites.withColumnRenamed("spin", "event_spin"), "site_id").select("site_id", "spin", "event_spin")


register("datasource_lattice", source_lattice, _with(_sites_sql("events_2d"), f"SELECT site_id, CASE WHEN {_u32_sql('start', 'site_id', '0')} < 2147483648 THEN -1 ELSE 1 END AS spin, spin AS event_spin FROM sites"))


def udtf_bonds(spark: SparkSession, sf: str) -> DataFrame:
    """Bonds by a table function over the labelled blocks' words."""
    labelled, layout = labelled_blocks("events_2d", "16x32", "hooks", False, spark, sf)
    sql_functions.register(spark)
    labelled.select("block_id", "cells").createOrReplaceTempView("bond_blocks")
    ext, shape = (",".join(map(str, x)) for x in (layout.spec.extents, layout.shape))
    return spark.sql(f"SELECT b.src, b.dst, b.axis FROM bond_blocks, LATERAL block_bonds(block_id, cells, '{ext}', '{shape}') b")


register("udtf_block_bonds", udtf_bonds, SQL["bonds_events_2d"])


def function_surface(spark: SparkSession, sf: str) -> DataFrame:
    sites, spec = load(spark, sf, "events_2d")
    sql_functions.register(spark)
    sites.createOrReplaceTempView("surface_sites")
    e = f"array({', '.join(f'{x}L' for x in spec.extents)})"
    return spark.sql(
        f"SELECT site_id, site_coord(site_id, 1, {e}) AS x, site_coord(site_id, 2, {e}) AS y, neighbour_id(site_id, 1, {e}) AS right_id, neighbour_id(site_id, 2, {e}) AS upper_id, block_of(site_id, {e}, array(16L, 8L)) AS block_id, "
        "u32('bond', site_id, 1) AS u, pack_label(site_id, site_id % 2 = 1) AS packed, label_part(pack_label(site_id, site_id % 2 = 1)) AS label, flag_part(pack_label(site_id, site_id % 2 = 1)) AS flag, round(p_add(1.0D, 0.44D), 9) AS p FROM surface_sites"
    )


register(
    "sql_function_surface",
    function_surface,
    _with(
        _sites_sql("events_2d"),
        "SELECT site_id, site_id % n1 AS x, site_id // n1 AS y, CASE WHEN site_id % n1 = n1 - 1 THEN site_id - n1 + 1 ELSE site_id + 1 END AS right_id, (site_id + n1) % (n1 * n2) AS upper_id, "
        f"{_block_expr('events_2d', (16, 8))} AS block_id, {_u32_sql('bond', 'site_id', '1')} AS u, site_id + CASE WHEN site_id % 2 = 1 THEN 2147483648 ELSE 0 END AS packed, site_id AS label, site_id % 2 = 1 AS flag, round(1 - exp(-0.88::DOUBLE), 9) AS p FROM sites, dim",
    ),
)
