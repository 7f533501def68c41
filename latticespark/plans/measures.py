"""Workloads on updates, references, slices, percolation, exact values and error estimates, with SQL twins where SQL can express them."""

from __future__ import annotations

import math
from functools import partial

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from latticespark.operators import clusters, lattice, references, statistics, updates
from latticespark.operators.components import components
from latticespark.plans.workloads import QUERIES, SHAPES, SQL, _block_sql, _bonds_sql, _labels_sql, _pairs_sql, _sites_sql, _u32_sql, _with, labels_of
from latticespark.runtime import cut
from latticespark.sources.fixtures import FIXTURES, load

BETA = {2: lattice.CRITICAL_2D, 3: lattice.CRITICAL_3D}


def local(name: str, half: bool, spark: SparkSession, sf: str) -> DataFrame:
    sites, spec = load(spark, sf, name)
    beta = BETA[len(spec.extents)]
    return updates.half_sweep(sites, spec, beta, 0) if half else updates.local_sweep(sites, spec, beta)


def _local_sql(name: str, half: bool) -> str:
    d = len(next(iter(FIXTURES[name].extents.values())))
    colour = " + ".join(["site_id % n1", "(site_id // n1) % n2", "(site_id // (n1 * n2)) % n3"][:d])
    steps = updates.acceptance(BETA[d], d).items()

    def phase(c: int, before: str) -> str:
        de = "2 * b.spin * f.field"
        taken = f"{de} <= 0" + "".join(f" OR ({de} = {k} AND {_u32_sql('local', 'b.site_id', str(c))} < {t})" for k, t in steps)
        return (
            f"f{c} AS (SELECT site_id, sum(o) AS field FROM (SELECT src AS site_id, x.spin AS o FROM pairs JOIN {before} x ON dst = x.site_id UNION ALL SELECT dst, x.spin FROM pairs JOIN {before} x ON src = x.site_id) GROUP BY 1), "
            f"s{c} AS MATERIALIZED (SELECT b.site_id, CASE WHEN col = {c} AND ({taken}) THEN -b.spin ELSE b.spin END AS spin FROM {before} b JOIN f{c} f USING (site_id) JOIN colours USING (site_id))"
        )

    head = f"{_pairs_sql(name)}, colours AS (SELECT site_id, ({colour}) % 2 AS col FROM sites, dim), {phase(0, 'sites')}"
    return _with(head, "SELECT site_id, spin FROM s0") if half else _with(f"{head}, {phase(1, 's0')}", "SELECT site_id, spin FROM s1")


for _q, _n, _h in (("local_half_sweep_even", "events_2d", True), ("local_sweep_1", "events_2d", False), ("local_sweep_1_events_3d", "events_3d", False)):
    QUERIES[_q], SQL[_q] = partial(local, _n, _h), _local_sql(_n, _h)


def single_cluster_step(spark: SparkSession, sf: str) -> DataFrame:
    sites, spec = load(spark, sf, "events_2d")
    return updates.single_cluster(sites, lattice.bonds(sites, spec, FIXTURES["events_2d"].threshold), spec)


QUERIES["single_cluster_step"] = single_cluster_step
SQL["single_cluster_step"] = _with(
    _labels_sql("events_2d") + f", one AS (SELECT label AS root FROM labels WHERE site_id = {_u32_sql('seed', '0', '0')} % (SELECT count(*) FROM sites))",
    "SELECT site_id, CASE WHEN label = root THEN -spin ELSE spin END AS spin FROM sites JOIN labels USING (site_id), one",
)


def root_table(method: str, spark: SparkSession, sf: str) -> DataFrame:
    sites, spec = load(spark, sf, "events_2d")
    b = lattice.bonds(sites, spec, FIXTURES["events_2d"].threshold)
    return references.roots(references.nearest_parent(sites, b), method)[0]


for _m in ("jump", "chase", "chase_compress"):
    QUERIES[f"roots_{_m}"] = partial(root_table, _m)
    SQL[f"roots_{_m}"] = _with(
        _bonds_sql("events_2d") + ", refs AS MATERIALIZED (SELECT site_id AS label, least(site_id, coalesce(min(o), site_id)) AS parent FROM sites LEFT JOIN (SELECT src AS a, dst AS o FROM bonds UNION ALL SELECT dst, src FROM bonds) ON a = site_id GROUP BY site_id), "
        "walk(label, top) AS (SELECT label, parent FROM refs UNION SELECT w.label, r.parent FROM walk w JOIN refs r ON w.top = r.label WHERE r.parent < w.top)",
        "SELECT label, min(top) AS root FROM walk GROUP BY label",
    )


def hooked(spark: SparkSession, sf: str) -> DataFrame:
    return references.hook_min(cut(QUERIES["border_pairs"](spark, sf)))


QUERIES["hook_min_round"] = hooked
SQL["hook_min_round"] = f"WITH bp AS MATERIALIZED ({SQL['border_pairs']}), least_lo AS (SELECT hi, min(lo) AS m FROM bp GROUP BY hi) SELECT hi, m AS lo FROM least_lo UNION SELECT lo, m FROM bp JOIN least_lo USING (hi) WHERE lo <> m"


def _sliced(spark: SparkSession, sf: str, slices: int = 4) -> tuple[DataFrame, int, int]:
    spec = load(spark, sf, "orders_2d")[1]
    return cut(labels_of("orders_2d", "contraction", spark, sf)), -(-spec.extents[-1] // slices), spec.stride(len(spec.extents))


def label_offsets(spark: SparkSession, sf: str) -> DataFrame:
    return references.offsets(*_sliced(spark, sf))


def compact_labels(spark: SparkSession, sf: str) -> DataFrame:
    return references.compact(*_sliced(spark, sf))


def packed_labels(spark: SparkSession, sf: str) -> DataFrame:
    coin = lattice.u32(7, 0, "coin", F.col("label"), 0) < 2**31
    return compact_labels(spark, sf).select("site_id", references.pack_label(F.col("compact"), coin).alias("packed"))


def owner_lookup(spark: SparkSession, sf: str) -> DataFrame:
    labels, top, stride = _sliced(spark, sf)
    return references.owners(references.compact(labels, top, stride), references.offsets(labels, top, stride))


_OFF = _labels_sql("orders_2d") + ", w AS (SELECT ((n2 + 3) // 4) * n1 AS width FROM dim), off AS (SELECT slice_id, CAST(coalesce(sum(num_labels) OVER (ORDER BY slice_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT) AS label_offset, num_labels FROM (SELECT label // width AS slice_id, count(*) AS num_labels FROM labels, w WHERE site_id = label GROUP BY 1))"
_CMP = _OFF + ", num AS (SELECT label, row_number() OVER (ORDER BY label) - 1 AS compact FROM labels WHERE site_id = label), cmp AS (SELECT site_id, site_id // width AS slice_id, label, compact FROM labels JOIN num USING (label), w)"
QUERIES |= {"label_offsets": label_offsets, "compact_labels": compact_labels, "packed_labels_31": packed_labels, "owner_lookup": owner_lookup}
SQL["label_offsets"] = _with(_OFF, "SELECT slice_id, label_offset, num_labels FROM off")
SQL["compact_labels"] = _with(_CMP, "SELECT site_id, slice_id, label, compact FROM cmp")
SQL["packed_labels_31"] = _with(_CMP, f"SELECT site_id, compact + CASE WHEN {_u32_sql('coin', 'label', '0')} < 2147483648 THEN 2147483648 ELSE 0 END AS packed FROM cmp")
SQL["owner_lookup"] = _with(_CMP, "SELECT site_id, compact, o.slice_id AS owner FROM cmp JOIN off o ON compact >= label_offset AND compact < label_offset + num_labels")

PERCOLATE = math.floor(0.4 * 2**32)


def bond_percolation(spark: SparkSession, sf: str) -> DataFrame:
    """Labels of bonds kept with probability 0.4 whatever the spins are."""
    sites, spec = load(spark, sf, "events_2d")
    same = sites.select("site_id", F.lit(1).alias("spin"))
    return clusters.three_step(same, cut(lattice.bonds(same, spec, PERCOLATE)), spec, SHAPES[2])


QUERIES["bond_percolation_p40"] = bond_percolation
SQL["bond_percolation_p40"] = _with(_labels_sql("events_2d").replace("s = t AND ", "").replace(f"< {FIXTURES['events_2d'].threshold}", f"< {PERCOLATE}"), "SELECT site_id, label FROM labels")


def site_percolation(spark: SparkSession, sf: str) -> DataFrame:
    """Clusters of occupied cells of the open part by supplier grid; a cell is occupied where a line item names it."""
    cells = cut(spark.read.parquet(f"{sf}/lineitem.parquet").select((F.col("l_partkey").cast("long") * 2**32 + F.col("l_suppkey")).alias("cell")).distinct())
    steps = cells.select("cell", F.explode(F.array(F.col("cell") + 1, F.col("cell") + 2**32)).alias("o"))
    touching = steps.join(cells.withColumnRenamed("cell", "o"), "o", "left_semi")
    found = components(touching, "cell", "o").withColumnRenamed("id", "cell")
    whole = cells.join(found, "cell", "left").select("cell", F.coalesce("component", "cell").alias("label"))
    sizes = whole.groupBy("label").agg(F.count("*").alias("size"))
    return sizes.groupBy("size").agg(F.count("*").alias("n_clusters"))


QUERIES["site_percolation_grid"] = site_percolation


def isolated(spark: SparkSession, sf: str) -> DataFrame:
    sites, spec = load(spark, sf, "events_2d")
    b = lattice.bonds(sites, spec, FIXTURES["events_2d"].threshold)
    return sites.select("site_id").join(b.select(F.explode(F.array("src", "dst")).alias("site_id")), "site_id", "left_anti")


QUERIES["isolated_sites_anti"] = isolated
SQL["isolated_sites_anti"] = _with(_bonds_sql("events_2d"), "SELECT site_id FROM sites WHERE site_id NOT IN (SELECT src FROM bonds UNION SELECT dst FROM bonds)")


def largest(spark: SparkSession, sf: str) -> DataFrame:
    return labels_of("embeddings_2d", "three_step", spark, sf).groupBy("label").agg(F.count("*").alias("size")).orderBy(F.desc("size"), "label").limit(10)


QUERIES["largest_clusters_topk"] = largest
SQL["largest_clusters_topk"] = _with(_labels_sql("embeddings_2d"), "SELECT label, count(*) AS size FROM labels GROUP BY label ORDER BY size DESC, label LIMIT 10")


def events_series(spark: SparkSession, sf: str) -> DataFrame:
    rows = spark.read.parquet(f"{sf}/events.parquet").select("ts", "event_id", F.round(F.col("value") * 100).cast("long").alias("v"))
    return statistics.numbered(rows, "ts", "event_id")


def autocorrelation(spark: SparkSession, sf: str) -> DataFrame:
    return statistics.autocovariance(events_series(spark, sf), "v", 20).select("lag", F.round("gamma", 3).alias("gamma"), "n_pairs")


def tau_int(spark: SparkSession, sf: str) -> DataFrame:
    out = statistics.integrated_time(statistics.autocovariance(events_series(spark, sf), "v", 20))
    return out.select(F.round("tau_int", 6).alias("tau_int"), "window", F.round("err", 6).alias("err"))


_GAMMA = (
    "x AS MATERIALIZED (SELECT row_number() OVER (ORDER BY ts, event_id) - 1 AS idx, CAST(round(value * 100) AS BIGINT) AS v FROM events), m AS (SELECT CAST(sum(v) AS DOUBLE) / count(*) AS m FROM x), "
    "p AS (SELECT a.lag, a.m, a.v AS v, b.v AS o FROM (SELECT idx, v, lag, m FROM x, range(21) AS r(lag), m) a JOIN x b ON b.idx = a.idx + a.lag), "
    "g AS (SELECT lag, (CAST(sum(v * o) AS DOUBLE) - m * CAST(sum(v) + sum(o) AS DOUBLE)) / count(*) + m * m AS gamma, count(*) AS n_pairs FROM p GROUP BY lag, m)"
)
QUERIES["autocorrelation_events"], QUERIES["tau_int_events"] = autocorrelation, tau_int
SQL["autocorrelation_events"] = f"WITH {_GAMMA} SELECT lag, round(gamma, 3) AS gamma, n_pairs FROM g"
SQL["tau_int_events"] = (
    f"WITH {_GAMMA}, t AS (SELECT lag, sum(CASE WHEN lag = 0 THEN 0.5::DOUBLE ELSE gamma / g0 END) OVER (ORDER BY lag) AS tau_int, g0, n FROM g, (SELECT gamma AS g0, n_pairs AS n FROM g WHERE lag = 0)) "
    "SELECT round(tau_int, 6) AS tau_int, lag AS \"window\", round(sqrt(2 * greatest(tau_int, 0) * g0 / n), 6) AS err FROM t WHERE lag > 0 AND lag >= 1.5 * tau_int ORDER BY lag LIMIT 1"
)


def energy_specific_heat(spark: SparkSession, sf: str) -> DataFrame:
    rows = spark.read.parquet(f"{sf}/events.parquet").select(F.round(F.col("value") * 100).cast("long").alias("v"))
    return statistics.estimates(rows, "v", 100, 0.5).select(F.round("mean_e", 6).alias("mean_e"), F.round("cv", 4).alias("cv"))


QUERIES["energy_specific_heat_events"] = energy_specific_heat
SQL["energy_specific_heat_events"] = "WITH a AS (SELECT CAST(count(*) AS DOUBLE) AS n, CAST(sum(v) AS DOUBLE) AS s, CAST(sum(v * v) AS DOUBLE) AS q FROM (SELECT CAST(round(value * 100) AS BIGINT) AS v FROM events)) SELECT round(s / n / 100, 6) AS mean_e, round((q / n - s / n * (s / n)) * 0.25 / 100, 4) AS cv FROM a"


def enumerate_states(extents: tuple, spark: SparkSession, sf: str) -> DataFrame:
    """All states of a small lattice by energy, and how many of the states that the events form have it."""
    spec = lattice.LatticeSpec(extents)
    seen = statistics.seen_counts(load(spark, sf, "events_2d")[0], spec)
    return statistics.state_counts(spark, spec).join(seen, "energy", "left").select("energy", "n_states", F.coalesce("n_seen", F.lit(0).cast("long")).alias("n_seen"))


def _enumerate_sql(extents: tuple) -> str:
    spec = lattice.LatticeSpec(extents)
    ends = [(i, i + (spec.stride(a) if i // spec.stride(a) % e < e - 1 else -(e - 1) * spec.stride(a))) for i in range(spec.sites) for a, e in enumerate(extents, 1)]
    unlike = " + ".join(f"(xor(id >> {i}, id >> {j}) & 1)" for i, j in ends)
    energy, n = f"CAST(2 * ({unlike}) - {len(ends)} AS BIGINT)", spec.sites
    states = f"SELECT CAST(sum(CASE WHEN spin > 0 THEN 1::BIGINT << CAST(site_id % {n} AS INTEGER) ELSE 0 END) AS BIGINT) AS id FROM sites GROUP BY site_id // {n} HAVING count(*) = {n}"
    counts = f"a AS (SELECT {energy} AS energy, count(*) AS n_states FROM range({2**n}) AS r(id) GROUP BY 1), b AS (SELECT {energy} AS energy, count(*) AS n_seen FROM ({states}) GROUP BY 1)"
    return f"WITH {_sites_sql('events_2d')}, {counts} SELECT energy, n_states, coalesce(n_seen, 0) AS n_seen FROM a LEFT JOIN b USING (energy)"


for _q, _e in (("enumerate_4x4", (4, 4)), ("enumerate_2x2x2", (2, 2, 2)), ("enumerate_3x3", (3, 3))):
    QUERIES[_q], SQL[_q] = partial(enumerate_states, _e), _enumerate_sql(_e)


def exact_torus_table(spark: SparkSession, sf: str) -> DataFrame:
    """Closed-form energy and specific heat at the critical coupling for the extents of the reference's accuracy table."""
    rows = [(n, *map(float, statistics.exact_torus(n, n, lattice.CRITICAL_2D))) for n in (4, 8, 16, 32, 64, 480, 960, 1920, 3840, 7680, 15360, 30720)]
    return spark.createDataFrame(rows, "extent int, energy double, cv double")


QUERIES["exact_torus_table"] = exact_torus_table


def accuracy(spark: SparkSession, sf: str, extents: tuple = (4, 8, 16)) -> DataFrame:
    """Estimates of short chains on small critical lattices, started from the block spins of all events, against the exact values: what they differ by, the
    digits that agree, errors from the spread of replicas, and integrated times with the errors that follow from them.

    Above 16 the chains measure longer in proportion to the extent and warm up longer by its square, as local updates forget a start that slowly.
    """
    runs = [(f"{m}_{n}", (n, n), lattice.CRITICAL_2D, m) for n in extents for m in ("multi_cluster", "single_cluster", "local")]
    longer = {name: max(1, e[0] // 16) for name, e, _, _ in runs}
    exact = spark.createDataFrame([(name, e[0] ** 2, *map(float, statistics.exact_torus(*e, b))) for name, e, b, _ in runs], "run string, sites int, e_exact double, cv_exact double")
    starts = cut(updates.block_spins(load(spark, sf, "events_2d")[0], [e[0] ** 2 for _, e, _, _ in runs], 8))
    series = cut(updates.replica_series(spark, runs, {r: 1500 * k for r, k in longer.items()}, {r: 200 * k * k for r, k in longer.items()}, replicas=8, starts=starts))
    each = series.groupBy("run", "replica").agg(F.avg("energy").alias("e"), F.var_pop("energy").alias("v"))
    both = each.join(F.broadcast(exact), "run").withColumns({"e": F.col("e") / F.col("sites"), "c": F.col("v") * lattice.CRITICAL_2D**2 / F.col("sites")})
    whole = F.avg("c") + F.var_pop("e") * F.col("sites") * lattice.CRITICAL_2D**2  # of all measurements: inside the replicas and between them
    out = both.groupBy("run", "sites", "e_exact", "cv_exact").agg(F.avg("e").alias("energy"), (F.stddev("e") / F.sqrt(F.count("*"))).alias("e_err"), whole.alias("cv"), (F.stddev("c") / F.sqrt(F.count("*"))).alias("cv_err"))
    m = starts.groupBy(F.sqrt("sites").cast("int").alias("extent")).agg(F.avg("spin").alias("m_start"))
    out = out.join(F.broadcast(m), F.element_at(F.split("run", "_"), -1).cast("int") == F.col("extent")).drop("extent")
    out = out.withColumn("e_z", statistics.agreement(F.col("energy"), F.col("e_err"), F.col("e_exact"))).withColumn("cv_z", statistics.agreement(F.col("cv"), F.col("cv_err"), F.col("cv_exact")))
    for name, value in (("e", "energy"), ("cv", "cv")):
        out = out.withColumn(f"{name}_diff", F.col(value) - F.col(f"{name}_exact")).withColumn(f"{name}_digits", statistics.digits(F.col(value), F.col(f"{name}_exact")))
    times = statistics.replica_errors(series).withColumnsRenamed({"tau": "e_tau", "err": "e_err_tau", "var_tau": "cv_tau", "var_err": "cv_err_tau"})
    out = out.join(F.broadcast(times), "run")
    return out.withColumns({"e_err_tau": F.col("e_err_tau") / F.col("sites"), "cv_err_tau": F.col("cv_err_tau") * lattice.CRITICAL_2D**2 / F.col("sites")}).drop("sites")


QUERIES["accuracy_table"] = partial(accuracy, extents=(4, 8, 16, 32, 64))


def border_sites(spark: SparkSession, sf: str) -> DataFrame:
    sites, spec = load(spark, sf, "events_2d")
    near = F.array(*[spec.neighbour(a) for a in (1, 2)])
    block = sites.select("site_id", spec.block(SHAPES[2]).alias("b"))
    over = sites.select("site_id", spec.block(SHAPES[2]).alias("b"), F.explode(near).alias("o")).join(block.select(F.col("site_id").alias("o"), F.col("b").alias("ob")), "o").where("b <> ob")
    return sites.select("site_id").join(over.select(F.explode(F.array("site_id", "o")).alias("site_id")), "site_id", "left_semi")


QUERIES["border_sites_semi"] = border_sites
SQL["border_sites_semi"] = _with(
    _block_sql("events_2d", SHAPES[2]), "SELECT DISTINCT unnest([src, dst]) AS site_id FROM pairs JOIN blk p ON src = p.site_id JOIN blk q ON dst = q.site_id WHERE p.block_id <> q.block_id"
)


def tumbling(spark: SparkSession, sf: str) -> DataFrame:
    from latticespark.streaming.series import windowed

    return windowed(spark.read.parquet(f"{sf}/events.parquet"), "1 hour").select(F.date_format("start", "yyyy-MM-dd HH:mm:ss").alias("start"), "n", "spins")


QUERIES["tumbling_energy"] = tumbling
SQL["tumbling_energy"] = "SELECT strftime(date_trunc('hour', ts), '%Y-%m-%d %H:%M:%S') AS start, count(*) AS n, CAST(sum(CASE WHEN value >= 35 THEN 1 ELSE -1 END) AS BIGINT) AS spins FROM events GROUP BY 1"
