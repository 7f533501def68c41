"""Near-duplicates by MinHash signatures and a multi-index Hamming join.

A signature has CHUNKS * WIDTH symbols of 16 bits, one per hash function; its distance is the number of differing symbols. If two
signatures differ in at most D = CHUNKS * (ERRORS + 1) - 1 symbols, then by pigeonhole some chunk differs in at most ERRORS. So each
chunk is entered into the index once for every choice of ERRORS positions left out, and every pair within D shares a key. A pair of
Jaccard similarity 0.75 misses all keys with a chance of 6e-6, and exceeds ``loose()`` with a chance below 1e-6.

Rows stay linear in the size of a group. Equal shingle sets are one representative; keys of one representative are dropped.
Signatures are compared with the key's smallest representative first, and near ones are contracted; only what is left over meets the
others of its key, in tiles of bounded size whose pairs are compared as packed arrays inside a task, which returns a spanning forest.
Clusters of such candidates hold all links. Their full shingle sets are dealt in tiles of the same kind (again what is linked
with the smallest member is contracted first) and intersected exactly, and a spanning forest of the links gives the components.

Texts without words have empty sets and no links; null text counts as empty. Rows that share an id are told apart by their
texts, but links of any of them join that id's component; rows with a null id have component null and stay. A very long text is
hashed piece by piece; its set is held whole by one task. Repeated rows and ties give equal results; an empty table gives no rows.
"""

from __future__ import annotations

import itertools
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import BooleanType, IntegerType

from latticespark.functions.arrow import whole_groups
from latticespark.llm.common import table
from latticespark.llm.shingles import MULT, mix, pieces, shingle_hashes
from latticespark.operators.components import components
from latticespark.runtime import cut

CHUNKS, WIDTH, ERRORS = 12, 5, 1
MAX_DISTANCE = CHUNKS * (ERRORS + 1) - 1
SIMILARITY = 75
KEY_TILE, SET_TILE = 1024, 1 << 21
_SEEDS = mix(np.arange(1, 2 * CHUNKS * WIDTH + 1, dtype=np.uint64) * MULT) >> np.uint64(32)
_TURN, _FACTOR = _SEEDS[::2].astype(np.uint32), _SEEDS[1::2].astype(np.uint32) | np.uint32(1)


def signatures(sets: np.ndarray, begin: np.ndarray) -> np.ndarray:
    """One 16-bit symbol per hash function for each nonempty set; ``begin`` holds the sets' first places in ``sets``."""
    short = (sets >> np.uint64(32)).astype(np.uint32)
    out = np.empty((len(begin), CHUNKS * WIDTH), np.uint16)
    for f in range(CHUNKS * WIDTH):
        least = np.minimum.reduceat((short ^ _TURN[f]) * _FACTOR[f], begin)
        out[:, f] = (least * np.uint32(2654435761)) >> np.uint32(16)
    return out


def sets_of(texts: pa.Array) -> Iterator[np.ndarray]:
    """The sorted distinct shingle hashes of each text."""
    for a, b, words, first in pieces(texts):
        h, begin = shingle_hashes(words, first)
        for i in range(b - a):
            own = np.sort(h[begin[i] : begin[i + 1]])
            yield own[np.concatenate([[True], own[1:] != own[:-1]])] if len(own) else own


def _sketch(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    def rows(ids: list, marks: list, sets: list) -> pa.RecordBatch:
        size = np.array([len(s) for s in sets], np.int64)
        full = np.flatnonzero(size)
        sig: list = [None] * len(sets)
        same: list = [None] * len(sets)
        if len(full):
            begin = np.cumsum(size[full]) - size[full]
            for i, s in zip(full.tolist(), signatures(np.concatenate([sets[i] for i in full]), begin)):
                sig[i], same[i] = s.tobytes(), xxhash.xxh3_128_digest(sets[i])
        return pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array(marks, pa.int64()), pa.array(size), pa.array(same, pa.binary()), pa.array(sig, pa.binary())], ["doc_id", "mark", "n_shingles", "same", "sig"])

    for part in parts:
        ids, marks = part.column("doc_id").to_pylist(), part.column("mark").to_pylist()
        a, held, size = 0, [], 0
        for s in sets_of(part.column("text")):
            held.append(s)
            size += len(s)
            if size > 1 << 18:
                yield rows(ids[a : a + len(held)], marks[a : a + len(held)], held)
                a, held, size = a + len(held), [], 0
        if held:
            yield rows(ids[a:], marks[a:], held)


def _unpack(column: pa.Array, kind, width: int) -> np.ndarray:
    return np.frombuffer(b"".join(column.to_pylist()), kind).reshape(len(column), width)


def _keys(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    keep = list(itertools.combinations(range(WIDTH), WIDTH - ERRORS))
    for part in parts:
        if not part.num_rows:
            continue
        s = _unpack(part.column("sig"), np.uint16, CHUNKS * WIDTH).reshape(-1, CHUNKS, WIDTH).astype(np.uint64)
        rep = part.column("rep").to_numpy()
        for c in range(CHUNKS):
            for j, at in enumerate(keep):
                x = np.full(len(rep), c * len(keep) + j + 1, np.uint64)
                for p in at:
                    x = mix(x * MULT + s[:, c, p])
                yield pa.RecordBatch.from_arrays([pa.array(x.astype(np.int64)), pa.array(rep)], ["key", "rep"])


def _shared(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows of a stream sorted by key whose key occurs more than once; one row is held back between batches."""
    held = None
    before = None  # the last key that was seen
    for part in parts:
        part = pa.Table.from_batches([part])
        if held is not None:
            part = pa.concat_tables([held, part])
        if not part.num_rows:
            continue
        key = part.column("key").to_numpy()
        left = np.concatenate([[before is not None and key[0] == before], key[1:] == key[:-1]])
        good = left.copy()
        good[:-1] |= left[1:]
        held = part.slice(len(key) - 1)
        before = key[-2] if len(key) > 1 else before
        out = part.slice(0, len(key) - 1).filter(pa.array(good[:-1]))
        yield from out.to_batches()
        last = left[-1]
    if held is not None and held.num_rows and last:
        yield from held.to_batches()


def loose() -> int:
    """A signature distance that a pair of the asked similarity exceeds with a chance below 1e-6, yet no less than MAX_DISTANCE."""
    n, q = CHUNKS * WIDTH, 1 - SIMILARITY / 100
    return max(MAX_DISTANCE, int(n * q + 5 * (n * q * (1 - q)) ** 0.5))


@F.pandas_udf(IntegerType())
def distance(a: pd.Series, b: pd.Series) -> pd.Series:
    """Number of differing symbols of packed signatures."""
    if not len(a):
        return pd.Series([], dtype="int32")
    x = np.frombuffer(b"".join(a), np.uint16).reshape(len(a), -1)
    y = np.frombuffer(b"".join(b), np.uint16).reshape(len(b), -1)
    return pd.Series((x != y).sum(1).astype("int32"))


def near_sizes(a: str, b: str) -> Column:
    """Sizes of two sets that can still reach the asked similarity."""
    return 100 * F.least(a, b) >= SIMILARITY * F.greatest(a, b)


def tiles(rows: DataFrame, by: str, lead: Column, weight: Column, width: int) -> DataFrame:
    """``rows`` dealt to tiles, as columns tile, block and inner; each pair of a group that is not all ``lead`` shares a tile.

    Rows outside the lead part meet all rows of their group, rows of the lead part only those outside it. Both parts are cut by
    hash into blocks of about ``width``; a tile holds one block (inner) or two of which only cross pairs count. A group without
    rows outside the lead part needs no comparison and is left out; a group that fits one block is one tile.
    """
    w = F.sum(F.when(lead, 0).otherwise(weight)).alias("w_other"), F.sum(F.when(lead, weight).otherwise(0)).alias("w_lead")
    sums = rows.groupBy(by).agg(*w, F.count("*").alias("w_rows")).where("w_other > 0 and w_rows > 1")
    small = F.col("w_other") + F.col("w_lead") <= width
    n_other = F.when(small, 1).otherwise(F.ceil(F.col("w_other") / width))
    n_lead = F.when(small, 0).otherwise(F.ceil(F.col("w_lead") / width))
    part = F.xxhash64(F.lit(3), "rep")
    joined = rows.withColumn("is_lead", lead).join(sums.select(by, n_other.alias("n_other"), n_lead.alias("n_lead")), by)
    apart = F.col("is_lead") & (F.col("n_lead") > 0)
    block = F.when(apart, F.col("n_other") + F.pmod(part, F.greatest("n_lead", F.lit(1)))).otherwise(F.pmod(part, F.col("n_other")))
    last = F.when(apart, F.col("n_other") - 1).otherwise(F.col("n_other") + F.col("n_lead") - 1)
    met = joined.withColumn("block", block.cast("long")).withColumn("met", F.explode(F.sequence(F.lit(0).cast("long"), last.cast("long"))))
    tile = F.xxhash64(by, F.least("block", "met"), F.greatest("block", "met"))
    return met.withColumns({"tile": tile, "inner": F.col("block") == F.col("met")}).drop("is_lead", "n_other", "n_lead", "met")


def forest(n: int, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Smallest place of the component of each of n places, by taking the smaller label over each edge with compression."""
    label = np.arange(n)
    while len(a):
        low = np.minimum(label[a], label[b])
        np.minimum.at(label, label[a], low)
        np.minimum.at(label, label[b], low)
        label = label[label]
        open_ = label[a] != label[b]
        a, b = a[open_], b[open_]
    while (label != label[label]).any():
        label = label[label]
    return label


def _near_in_tiles(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    limit = loose()
    for rows in whole_groups(parts, "tile"):
        tile, block, inner, rep, comp, n = (rows.column(c).to_numpy() for c in ("tile", "block", "inner", "rep", "comp", "n"))
        sig = _unpack(rows.column("sig").combine_chunks(), np.uint16, CHUNKS * WIDTH)
        label = np.arange(len(tile))
        for lag in range(1, len(tile)):
            near = np.flatnonzero(tile[lag:] == tile[:-lag])
            if not len(near):
                break
            far = near + lag
            ok = (label[near] != label[far]) & (comp[near] != comp[far]) & (inner[near] | (block[near] != block[far]))
            ok &= 100 * np.minimum(n[near], n[far]) >= SIMILARITY * np.maximum(n[near], n[far])
            near, far = near[ok], far[ok]
            for at in range(0, len(near), 1 << 16):
                x, y = near[at : at + (1 << 16)], far[at : at + (1 << 16)]
                hit = (sig[x] != sig[y]).sum(1) <= limit
                if hit.any():
                    label = forest(len(label), np.concatenate([x[hit], np.arange(len(label))]), np.concatenate([y[hit], label]))
        moved = np.flatnonzero(rep[label] != rep)
        if len(moved):
            yield pa.RecordBatch.from_arrays([pa.array(rep[label[moved]]), pa.array(rep[moved])], ["a", "b"])


def candidate_links(sigs: DataFrame) -> DataFrame:
    """(a, b): links of a forest whose components hold every pair within ``loose()`` that shares a key. ``sigs``: rep, sig, n."""
    entries = sigs.select("rep", "sig").mapInArrow(_keys, "key long, rep long").repartition("key").sortWithinPartitions("key", "rep")
    live = cut(entries.mapInArrow(_shared, "key long, rep long").distinct())
    hubs = live.groupBy("key").agg(F.min("rep").alias("hub"))
    side = sigs.select(F.col("rep").alias("hub"), F.col("sig").alias("hub_sig"), F.col("n").alias("hub_n"))
    pairs = live.join(hubs, "key").where("rep <> hub").select("hub", "rep").distinct()
    near = pairs.join(side, "hub").join(sigs, "rep").where(near_sizes("n", "hub_n")).where(distance("sig", "hub_sig") <= loose())
    first = cut(near.select(F.col("hub").alias("a"), F.col("rep").alias("b")))
    comps = components(first, "a", "b").withColumnRenamed("id", "rep")
    known = live.join(comps, "rep", "left").select("key", "rep", F.coalesce("component", "rep").alias("comp"))
    lead = known.groupBy("key").agg(F.min_by("comp", "rep").alias("hub_comp"), F.min("comp").alias("lo"), F.max("comp").alias("hi")).where("lo < hi")
    rest = known.join(lead.select("key", "hub_comp"), "key").join(sigs, "rep")
    dealt = tiles(rest, "key", F.col("comp") == F.col("hub_comp"), F.lit(1), KEY_TILE)
    dealt = dealt.select("tile", "block", "inner", "rep", "comp", "n", "sig").repartition("tile").sortWithinPartitions("tile", "block", "rep")
    return cut(first.union(dealt.mapInArrow(_near_in_tiles, "a long, b long")))


def _pack_sets(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for part in parts:
        a, held, size = 0, [], 0
        for s in sets_of(part.column("text")):
            held.append(s.tobytes())
            size += len(s)
            if size > 1 << 20 or a + len(held) == part.num_rows:
                own = part.slice(a, len(held))
                yield pa.RecordBatch.from_arrays([own.column("rep"), own.column("cluster"), pa.array(held, pa.binary())], ["rep", "cluster", "set"])
                a, held, size = a + len(held), [], 0


@F.pandas_udf(BooleanType())
def linked(a: pd.Series, b: pd.Series) -> pd.Series:
    """Whether two packed shingle sets reach the asked similarity."""
    out = []
    for x, y in zip(a, b):
        x, y = np.frombuffer(x, np.uint64), np.frombuffer(y, np.uint64)
        both = len(np.intersect1d(x, y, assume_unique=True))
        out.append(100 * both >= SIMILARITY * (len(x) + len(y) - both))
    return pd.Series(out, dtype="bool")


def _overlaps(sets: list[np.ndarray], cross: np.ndarray | None) -> tuple[np.ndarray, np.ndarray]:
    """Places of the linked pairs; with ``cross``, only pairs on different sides. Counts shared shingles by matrix products."""
    size = np.array([len(s) for s in sets])
    flat, inverse, times = np.unique(np.concatenate(sets), return_inverse=True, return_counts=True)
    owner = np.repeat(np.arange(len(sets)), size)
    shared = np.cumsum(times > 1) - 1
    use = (times > 1)[inverse]
    column, owner = shared[inverse[use]], owner[use]
    order = np.argsort(column, kind="stable")
    column, owner = column[order], owner[order]
    rows = np.arange(len(sets)) if cross is None else np.flatnonzero(cross)
    cols = np.arange(len(sets)) if cross is None else np.flatnonzero(~cross)
    both = np.zeros((len(rows), len(cols)))
    width = max(256, min(1 << 14, (1 << 23) // len(sets)))
    for at in range(0, int(column[-1]) + 1 if len(column) else 0, width):
        lo, hi = np.searchsorted(column, [at, at + width])
        m = np.zeros((len(sets), width), np.float32)
        m[owner[lo:hi], column[lo:hi] - at] = 1
        both += m[rows] @ m[cols].T
    x, y = np.nonzero(100 * both >= SIMILARITY * (size[rows][:, None] + size[cols][None, :] - both))
    a, b = rows[x], cols[y]
    keep = a < b if cross is None else np.ones(len(a), bool)
    return a[keep], b[keep]


def _links_in_tiles(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for rows in whole_groups(parts, "tile"):
        tile, block, inner, rep = (rows.column(c).to_numpy() for c in ("tile", "block", "inner", "rep"))
        packed = rows.column("set").combine_chunks()
        ends = np.concatenate([[0], np.flatnonzero(tile[1:] != tile[:-1]) + 1, [len(tile)]])
        out_a, out_b = [], []
        for lo, hi in zip(ends, ends[1:]):
            if hi - lo < 2:
                continue
            sets = [np.frombuffer(packed[i].as_buffer(), np.uint64) for i in range(lo, hi)]
            a, b = _overlaps(sets, None if inner[lo:hi].all() else block[lo:hi] == block[lo])
            label = forest(hi - lo, a, b)
            moved = np.flatnonzero(label != np.arange(hi - lo))
            out_a.append(rep[lo + label[moved]])
            out_b.append(rep[lo + moved])
        if out_a:
            yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(out_a)), pa.array(np.concatenate(out_b))], ["a", "b"])


def exact_links(clusters: DataFrame, texts: DataFrame) -> DataFrame:
    """(a, b): a spanning forest of the links inside each cluster, from full sets. ``clusters``: rep, cluster; ``texts``: rep, text."""
    sets = cut(clusters.join(texts, "rep").select("rep", "cluster", "text").mapInArrow(_pack_sets, "rep long, cluster long, set binary"))
    weight = F.octet_length("set") / 8
    wide = sets.groupBy("cluster").agg(F.sum(weight).alias("w")).where(F.col("w") > SET_TILE).select("cluster")
    large = sets.join(wide, "cluster")
    hub = large.where("rep = cluster").select("cluster", F.col("set").alias("hub_set"))
    star = cut(large.where("rep <> cluster").join(hub, "cluster").where(linked("set", "hub_set")).select(F.col("cluster").alias("a"), F.col("rep").alias("b")).distinct())
    led = star.select(F.col("a").alias("cluster"), F.col("b").alias("rep")).union(wide.select("cluster", F.col("cluster").alias("rep"))).withColumn("led", F.lit(True))
    lead = F.coalesce("led", F.lit(False))
    dealt = tiles(sets.join(led, ["cluster", "rep"], "left"), "cluster", lead, weight, SET_TILE)
    dealt = dealt.select("tile", "block", "inner", "rep", "set").repartition("tile").sortWithinPartitions("tile", "block", "rep")
    return cut(star.union(dealt.mapInArrow(_links_in_tiles, "a long, b long")))


def near_duplicates(docs: DataFrame) -> DataFrame:
    """(doc_id, n_shingles, component_id, kept, mark), one row per row of ``docs``; ``mark`` is a hash of the row's text."""
    docs = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text"))
    marked = docs.select("doc_id", F.xxhash64("text").alias("mark"), "text")
    sketch = cut(marked.mapInArrow(_sketch, "doc_id long, mark long, n_shingles long, same binary, sig binary"))
    named = sketch.where("same is not null and doc_id is not null")
    reps = cut(named.groupBy("same").agg(F.min(F.struct("doc_id", "mark")).alias("least"), F.first("sig").alias("sig"), F.max("n_shingles").alias("n")).select("same", F.col("least.doc_id").alias("rep"), F.col("least.mark").alias("mark"), "sig", "n"))
    clusters = components(candidate_links(reps.select("rep", "sig", "n")), "a", "b").withColumnsRenamed({"id": "rep", "component": "cluster"})
    # a representative's text is the row of its id and mark, so that other texts of that id stay out
    wanted = reps.select("rep", "mark").join(clusters, "rep")
    texts = marked.withColumnRenamed("doc_id", "rep").join(wanted.select("rep", "mark").distinct(), ["rep", "mark"]).select("rep", "mark", "text").dropDuplicates(["rep", "mark"])
    links = exact_links(clusters, texts.select("rep", "text"))
    found = components(links, "a", "b").withColumnRenamed("id", "rep")
    of = reps.join(found, "rep", "left").select("same", F.coalesce("component", "rep").alias("found"))
    comp = F.when(F.col("doc_id").isNotNull(), F.coalesce("found", "doc_id"))
    return sketch.join(of, "same", "left").select("doc_id", "n_shingles", comp.alias("component_id"), F.col("doc_id").eqNullSafe(comp).alias("kept"), "mark")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(table(spark, sf_dir, "documents")).drop("mark")


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group stays: the one with the smallest id. Rows go by id and text, never by id alone."""
    drop = near_duplicates(docs).where("not kept").select(F.col("doc_id").alias("gone_id"), F.col("mark").alias("gone_mark")).distinct()
    same = (docs["doc_id"] == drop["gone_id"]) & (F.xxhash64(F.coalesce(docs["text"], F.lit(""))) == drop["gone_mark"])
    return docs.join(drop, same, "left_anti")
