"""Block form of a lattice: one row per block, one byte per site, and kernels fused inside a task.

A block is a box of the lattice, its sites in row-major order with axis 1 contiguous. A site's byte holds its spin in bit 0 (1 for up) and, once bonds
are drawn, the bond to the +1 neighbour along axis a in bit a + 1. Blocks at the edge may be ragged. Only faces travel between blocks: one layer of
bytes per axis for the bonds, one layer of labels per axis for the border pairs, and the renamed border labels back.
"""

from __future__ import annotations

import hashlib
import math
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from latticespark.functions.arrow import hook_labels, whole_groups
from latticespark.functions.generators import Stream, counter
from latticespark.operators.components import components
from latticespark.operators.lattice import LatticeSpec
from latticespark.runtime import cut

# Block shapes of the reference, fastest axis first; None spans the lattice.
PRESETS = {"8x16": (16, 8), "2x4x16": (16, 4, 2), "16x32": (32, 16), "4x4x32": (32, 4, 4), "whole": None}
SPIN = 0x1
ONE_TASK_PAIRS = 1 << 21
BROADCAST_BYTES = 1 << 26


@dataclass(frozen=True)
class Layout:
    spec: LatticeSpec
    shape: tuple[int, ...]

    @staticmethod
    def of(spec: LatticeSpec, preset: str | tuple | None) -> Layout:
        shape = PRESETS[preset] if isinstance(preset, str) else preset
        return Layout(spec, tuple(min(b, e) for b, e in zip(shape or spec.extents, spec.extents)))

    @property
    def grid(self) -> tuple[int, ...]:
        return tuple(-(-e // b) for e, b in zip(self.spec.extents, self.shape))

    @property
    def blocks(self) -> int:
        return math.prod(self.grid)

    def at(self, block: int) -> tuple[int, ...]:
        out = []
        for g in self.grid:
            out.append(block % g)
            block //= g
        return tuple(out)

    def number(self, at: tuple[int, ...]) -> int:
        n = 0
        for c, g in zip(reversed(at), reversed(self.grid)):
            n = n * g + c
        return n

    def next(self, block: int, axis: int) -> int:
        at = list(self.at(block))
        at[axis - 1] = (at[axis - 1] + 1) % self.grid[axis - 1]
        return self.number(tuple(at))

    def box(self, block: int) -> tuple[int, ...]:
        """Extents of a block."""
        return tuple(min(b, e - c * b) for b, e, c in zip(self.shape, self.spec.extents, self.at(block)))

    def sites(self, block: int) -> np.ndarray:
        """Site ids of a block in the order of its bytes."""
        out = np.zeros(1, np.int64)
        for axis in range(len(self.shape), 0, -1):
            c, b = self.at(block)[axis - 1], self.shape[axis - 1]
            line = (np.arange(self.box(block)[axis - 1], dtype=np.int64) + c * b) * self.spec.stride(axis)
            out = (out[:, None] + line[None, :]).ravel()
        return out


def to_blocks(sites: DataFrame, layout: Layout) -> DataFrame:
    """(block_id, cells): the one shuffle of the sites, then numpy places each block's bytes. Missing or repeated sites raise an error."""
    block = layout.spec.block(layout.shape)

    def run(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for t in whole_groups(parts, "block_id"):
            ids, site, spin = (t.column(c).to_numpy() for c in ("block_id", "site_id", "spin"))
            ends = np.concatenate([[0], np.flatnonzero(ids[1:] != ids[:-1]) + 1, [len(ids)]])
            cells = []
            for a, b in zip(ends, ends[1:]):
                want = layout.sites(int(ids[a]))
                if len(want) != b - a or (site[a:b] != np.sort(want)).any():
                    raise ValueError(f"block {ids[a]}: the key must be dense, unique and not null")
                cells.append((spin[a:b][np.searchsorted(site[a:b], want)] > 0).astype(np.uint8).tobytes())
            yield pa.RecordBatch.from_arrays([pa.array(ids[ends[:-1]]), pa.array(cells, pa.binary())], ["block_id", "cells"])

    placed = sites.select(block.cast("long").alias("block_id"), F.col("site_id").cast("long"), F.col("spin").cast("int"))
    return placed.repartition("block_id").sortWithinPartitions("block_id", "site_id").mapInArrow(run, "block_id long, cells binary")


def to_sites(blocks: DataFrame, layout: Layout) -> DataFrame:
    """(site_id, spin, word) of (block_id, cells)."""

    def run(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in parts:
            for block, cells in zip(part.column("block_id").to_pylist(), part.column("cells").to_pylist()):
                word = np.frombuffer(cells, np.uint8)
                yield pa.RecordBatch.from_arrays([pa.array(layout.sites(block)), pa.array((word & SPIN).astype(np.int32) * 2 - 1), pa.array(word.astype(np.int32))], ["site_id", "spin", "word"])

    return blocks.select("block_id", "cells").mapInArrow(run, "site_id long, spin int, word int")


def start_blocks(spark: SparkSession, layout: Layout, start: str = "hot", seed: int = 7) -> DataFrame:
    """Blocks of a synthetic lattice, made in place: all up (cold) or uniform (hot), with no shuffle and no site rows."""

    def run(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in parts:
            ids = part.column("id").to_numpy()
            for i in ids.tolist():
                sites = layout.sites(i)
                cells = np.ones(len(sites), np.uint8) if start == "cold" else (counter(seed, 0, "start", sites, 0) >> np.uint32(31)).astype(np.uint8)
                yield pa.RecordBatch.from_arrays([pa.array([i], pa.int64()), pa.array([cells.tobytes()], pa.binary())], ["block_id", "cells"])

    return spark.range(layout.blocks).mapInArrow(run, "block_id long, cells binary")


def _low_face(x: np.ndarray, box: tuple[int, ...], axis: int) -> np.ndarray:
    return np.take(x.reshape(box[::-1]), 0, len(box) - axis).ravel()


def _high_face(x: np.ndarray, box: tuple[int, ...], axis: int) -> np.ndarray:
    return np.take(x.reshape(box[::-1]), -1, len(box) - axis).ravel()


def with_halo(blocks: DataFrame, layout: Layout) -> DataFrame:
    """``blocks`` with face_1, ...: for every axis the first layer of the +1 neighbour. Faces alone go to their neighbours.

    All faces of a lattice take a number of bytes that is known beforehand; up to BROADCAST_BYTES they are broadcast, so that blocks stay where they are.
    """
    d = len(layout.shape)
    face_bytes = sum(layout.spec.sites // b for b in layout.shape)

    def cut_faces(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in parts:
            owner, axis, face = [], [], []
            for block, cells in zip(part.column("block_id").to_pylist(), part.column("cells").to_pylist()):
                x = np.frombuffer(cells, np.uint8) & SPIN
                for a in range(1, d + 1):
                    at = list(layout.at(block))
                    at[a - 1] = (at[a - 1] - 1) % layout.grid[a - 1]
                    owner.append(layout.number(tuple(at)))
                    axis.append(a)
                    face.append(_low_face(x, layout.box(block), a).tobytes())
            yield pa.RecordBatch.from_arrays([pa.array(owner, pa.int64()), pa.array(axis, pa.int32()), pa.array(face, pa.binary())], ["block_id", "axis", "face"])

    faces = blocks.select("block_id", "cells").mapInArrow(cut_faces, "block_id long, axis int, face binary")
    halo = faces.groupBy("block_id").agg(*[F.max(F.when(F.col("axis") == a, F.col("face"))).alias(f"face_{a}") for a in range(1, d + 1)])
    return blocks.join(F.broadcast(halo) if face_bytes <= BROADCAST_BYTES else halo, "block_id")


def md5_draw(seed: int, sweep: int, purpose: str, site: np.ndarray, axis: int) -> np.ndarray:
    """The oracle's random numbers (first eight hex digits of an md5), site by site; slow, for parity only."""
    head = f"{seed}:{sweep}:{purpose}:"
    return np.array([int(hashlib.md5(f"{head}{i}:{axis}".encode()).hexdigest()[:8], 16) for i in site.tolist()], np.uint32).reshape(len(site))


DRAWS = {"counter": counter, "md5": md5_draw}
STREAMS = ("twister", "carry_shift", "carry", "congruent")


def bond_words(cells: np.ndarray, halo: list[np.ndarray], layout: Layout, block: int, threshold: int, seed: int, sweep: int, rng: str, open_top: int = 0, aligned: bool = True) -> np.ndarray:
    """Site words with the kept bonds. ``open_top`` > 0 leaves out bonds across slices of that many layers of the last axis."""
    box, sites = layout.box(block), layout.sites(block)
    spin = cells & SPIN
    cube = spin.reshape(box[::-1])
    word = spin.copy()
    stream = Stream(rng, seed * 1_000_003 + sweep, block) if rng in STREAMS else None
    for axis in range(1, len(box) + 1):
        at = len(box) - axis
        beyond = np.expand_dims(halo[axis - 1].reshape(np.take(cube, 0, at).shape), at)
        near = np.concatenate([np.delete(cube, 0, at), beyond], at).ravel()
        draw = stream.draw(len(sites)) if stream else None
        able = np.flatnonzero(spin == near) if aligned else np.arange(len(sites))
        if open_top and axis == len(box):
            top = layout.spec.extents[-1]
            y = sites[able] // layout.spec.stride(axis) % top
            able = able[(y // open_top == (y + 1) % top // open_top) & (y + 1 < top)]
        u = draw[able] if draw is not None else DRAWS[rng](seed, sweep, "bond", sites[able], axis)
        word[able[u < threshold]] |= 1 << (axis + 1)
    return word


def self_label(word: np.ndarray, box: tuple[int, ...], order: str = "plain", compress: bool = False, wrap: tuple[bool, ...] = ()) -> tuple[np.ndarray, int, int]:
    """(labels by place, passes, changes) of a block.

    plain: passes over the axes in order, both ends of a bond taking the smaller label; row_fixpoint: axis 1 alone until it rests, then one
    step of the other axes; checkerboard: only even sites act, and look along both signs of every axis; hooks: root hooking with pointer jumping. With
    ``compress`` each pass ends with label <- label of label. Passes end with one that changes nothing. ``wrap`` tells the axes that the block spans,
    whose bonds from the last to the first layer stay inside.
    """
    place = np.arange(len(word))
    cube = place.reshape(box[::-1])
    by_axis = []
    for axis in range(1, len(box) + 1):
        own = np.delete(cube, -1, len(box) - axis).ravel()
        kept = own[(word[own] >> (axis + 1)) & 1 == 1]
        ends = kept + math.prod(box[: axis - 1])
        if wrap and wrap[axis - 1]:
            last, first = (np.take(cube, k, len(box) - axis).ravel() for k in (-1, 0))
            over = (word[last] >> (axis + 1)) & 1 == 1
            kept, ends = np.concatenate([kept, last[over]]), np.concatenate([ends, first[over]])
        by_axis.append((kept, ends))
    if order == "hooks":
        return hook_labels(len(word), np.concatenate([x for x, _ in by_axis]), np.concatenate([y for _, y in by_axis]))
    label, passes, changes = place.copy(), 0, 0

    def step(a: np.ndarray, b: np.ndarray) -> int:
        low = np.minimum(label[a], label[b])
        moved = int((label[a] != low).sum() + (label[b] != low).sum())
        np.minimum.at(label, a, low)
        np.minimum.at(label, b, low)
        return moved

    if order == "checkerboard":
        colour = sum(place // math.prod(box[: k]) % box[k] for k in range(len(box))) % 2
        by_axis = [(np.where(colour[a] == 0, a, b), np.where(colour[a] == 0, b, a)) for a, b in by_axis]
        # one step per axis and sign: an even site acts at one end of each of its bonds
        by_axis = [(x[pick], y[pick]) for x, y in by_axis for pick in (x < y, x > y)]
    elif order not in ("plain", "row_fixpoint"):
        raise ValueError(order)
    while True:
        moved = 0
        if order == "row_fixpoint":
            while more := step(*by_axis[0]):
                moved += more
                passes += 1
        for a, b in by_axis[1 if order == "row_fixpoint" else 0 :]:
            moved += step(a, b)
        if compress:
            top = label[label]
            moved += int((top != label).sum())
            label = top
        passes += 1
        changes += moved
        if not moved:
            return label, passes, changes


def label_blocks(haloed: DataFrame, layout: Layout, threshold: int, seed: int = 7, sweep: int = 0, rng: str = "counter", order: str = "hooks", compress: bool = False, open_top: int = 0, aligned: bool = True) -> DataFrame:
    """(block_id, cells, labels, passes, changes): bonds and labels of each block in one pass; a label is the place of its root, four bytes a site."""
    d = len(layout.shape)

    def run(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in parts:
            for i in range(part.num_rows):
                block = part.column("block_id")[i].as_py()
                halo = [np.frombuffer(part.column(f"face_{a}")[i].as_buffer(), np.uint8) for a in range(1, d + 1)]
                word = bond_words(np.frombuffer(part.column("cells")[i].as_buffer(), np.uint8), halo, layout, block, threshold, seed, sweep, rng, open_top, aligned)
                label, passes, changes = self_label(word, layout.box(block), order, compress, tuple(g == 1 for g in layout.grid))
                yield pa.RecordBatch.from_arrays([pa.array([block], pa.int64()), pa.array([word.tobytes()], pa.binary()), pa.array([label.astype("<i4").tobytes()], pa.binary()), pa.array([passes], pa.int32()), pa.array([changes], pa.int64())], ["block_id", "cells", "labels", "passes", "changes"])

    return haloed.mapInArrow(run, "block_id long, cells binary, labels binary, passes int, changes long")


def site_labels(raw: bytes, sites: np.ndarray) -> np.ndarray:
    """Labels as site ids, from places in the block (four bytes) or ids (eight). Places rise with ids, so the smallest is the same."""
    return np.frombuffer(raw, np.int64) if len(raw) == 8 * len(sites) else sites[np.frombuffer(raw, np.int32)]


def border_pairs(labelled: DataFrame, layout: Layout) -> DataFrame:
    """(hi, lo): distinct pairs of block labels that a bond over a block's high faces joins. Only face layers are shuffled."""
    d = len(layout.shape)

    def faces(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in parts:
            key, low, face = [], [], []
            for block, cells, labels in zip(*(part.column(c).to_pylist() for c in ("block_id", "cells", "labels"))):
                word, label, box, sites = np.frombuffer(cells, np.uint8), np.frombuffer(labels, np.int32), layout.box(block), layout.sites(block)
                for a in range(1, d + 1):
                    bonded = (_high_face(word, box, a) >> (a + 1)) & 1
                    up = np.where(bonded == 1, sites[_high_face(label, box, a)], -1)
                    key += [block * d + a - 1, layout.number(tuple((c - (k == a - 1)) % g for k, (c, g) in enumerate(zip(layout.at(block), layout.grid)))) * d + a - 1]
                    low += [False, True]
                    face += [up.tobytes(), sites[_low_face(label, box, a)].tobytes()]
            yield pa.RecordBatch.from_arrays([pa.array(key, pa.int64()), pa.array(low), pa.array(face, pa.binary())], ["border", "low", "face"])

    def meet(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for t in whole_groups(parts, "border"):
            seen = dict(zip(zip(t.column("border").to_pylist(), t.column("low").to_pylist()), t.column("face").to_pylist()))
            found = []
            for (border, low), face in seen.items():
                if not low:
                    x, y = np.frombuffer(face, np.int64), np.frombuffer(seen[border, True], np.int64)
                    keep = (x >= 0) & (x != y)
                    found.append(np.stack([np.maximum(x, y)[keep], np.minimum(x, y)[keep]], 1))
            pairs = np.unique(np.concatenate(found), axis=0) if found else np.empty((0, 2), np.int64)
            yield pa.RecordBatch.from_arrays([pa.array(pairs[:, 0]), pa.array(pairs[:, 1])], ["hi", "lo"])

    met = labelled.select("block_id", "cells", "labels").mapInArrow(faces, "border long, low boolean, face binary")
    return met.repartition("border").sortWithinPartitions("border").mapInArrow(meet, "hi long, lo long").distinct()


def renamed(labelled: DataFrame, roots: DataFrame, layout: Layout, seed: int | None = None, sweep: int = 0, rng: str = "counter", keep_labels: bool = True, few: bool = False) -> DataFrame:
    """(block_id, cells, labels) with the border labels of ``roots`` (id, component) renamed; with ``seed``, clusters are flipped and bonds reset.

    A label is a site id, so the block that holds it is arithmetic: renamed labels travel to their block as one packed row. Where they are known
    to be ``few`` (two labels a pair, 16 bytes each) they are broadcast, so that blocks stay where they are.
    """
    spec = layout.spec
    packed = roots.where("id <> component").select(spec.block(layout.shape, "id").cast("long").alias("block_id"), "id", "component").groupBy("block_id").agg(F.collect_list(F.struct("id", "component")).alias("names"))
    columns = "block_id long, cells binary" + (", labels binary" if keep_labels else "")

    def run(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in parts:
            names = part.column("names")
            for i in range(part.num_rows):
                block = part.column("block_id")[i].as_py()
                sites, place = layout.sites(block), np.frombuffer(part.column("labels")[i].as_buffer(), np.int32)
                name = sites.copy()  # of the root at each place
                if names[i].is_valid:
                    old, new = (names[i].values.field(f).to_numpy() for f in (0, 1))
                    name[np.searchsorted(sites, old)] = new
                word = np.frombuffer(part.column("cells")[i].as_buffer(), np.uint8)
                if seed is not None:
                    root = np.flatnonzero(place == np.arange(len(place)))
                    coin = np.zeros(len(place), np.uint8)
                    coin[root] = DRAWS[rng if rng in DRAWS else "counter"](seed, sweep, "coin", name[root], 0) < 2**31
                    word = (word & SPIN) ^ coin[place]
                label = name[place] if keep_labels else None
                out = [pa.array([block], pa.int64()), pa.array([word.tobytes()], pa.binary())] + ([pa.array([label.tobytes()], pa.binary())] if keep_labels else [])
                yield pa.RecordBatch.from_arrays(out, ["block_id", "cells", "labels"][: len(out)])

    return labelled.select("block_id", "cells", "labels").join(F.broadcast(packed) if few else packed, "block_id", "left").mapInArrow(run, columns)


def border_roots(pairs: DataFrame, few: bool) -> DataFrame:
    """(id, component) of the border pairs: one task's hooking while they are few, the alternating contraction beyond; both give the same rows."""
    if not few:
        return components(pairs, "hi", "lo")

    def run(part: pa.Table) -> pa.Table:
        hi, lo = (part.column(c).to_numpy() for c in ("hi", "lo"))
        ids = np.unique(np.concatenate([hi, lo]))
        top, _, _ = hook_labels(len(ids), np.searchsorted(ids, hi), np.searchsorted(ids, lo))
        return pa.table({"id": ids, "component": ids[top]})

    return pairs.groupBy().applyInArrow(run, "id long, component long")


def sweep_blocks(blocks: DataFrame, layout: Layout, threshold: int, seed: int = 7, sweep: int = 0, rng: str = "counter", order: str = "hooks", keep_labels: bool = False, flip: bool = True, aligned: bool = True, compress: bool = False) -> DataFrame:
    """One multi-cluster sweep in block form: fused bonds and labels, border reduction, then renaming and flip; ``flip=False`` only labels."""
    labelled = cut(label_blocks(with_halo(blocks, layout), layout, threshold, seed, sweep, rng, order, compress, aligned=aligned))
    pairs = cut(border_pairs(labelled, layout))
    few = pairs.count() <= ONE_TASK_PAIRS
    return renamed(labelled, border_roots(pairs, few), layout, seed if flip else None, sweep, rng, keep_labels, few)


def block_labels_to_sites(labelled: DataFrame, layout: Layout) -> DataFrame:
    """(site_id, block_id, label) of labelled blocks."""

    def run(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in parts:
            for block, labels in zip(part.column("block_id").to_pylist(), part.column("labels").to_pylist()):
                sites = layout.sites(block)
                yield pa.RecordBatch.from_arrays([pa.array(sites), pa.array(np.full(len(sites), block)), pa.array(site_labels(labels, sites))], ["site_id", "block_id", "label"])

    return labelled.select("block_id", "labels").mapInArrow(run, "site_id long, block_id long, label long")


def measure(blocks: DataFrame, layout: Layout) -> DataFrame:
    """(energy, magnetisation): faces travel, sites do not."""
    d = len(layout.shape)

    def run(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in parts:
            e, m = [], []
            for i in range(part.num_rows):
                block = part.column("block_id")[i].as_py()
                box = layout.box(block)
                cube = ((np.frombuffer(part.column("cells")[i].as_buffer(), np.uint8) & SPIN).astype(np.int8) * 2 - 1).reshape(box[::-1])
                total = 0
                for a in range(1, d + 1):
                    at = d - a
                    beyond = np.frombuffer(part.column(f"face_{a}")[i].as_buffer(), np.uint8).astype(np.int8) * 2 - 1
                    near = np.concatenate([np.delete(cube, 0, at), np.expand_dims(beyond.reshape(np.take(cube, 0, at).shape), at)], at)
                    total -= int((cube * near).sum(dtype=np.int64))
                e.append(total)
                m.append(int(cube.sum(dtype=np.int64)))
            yield pa.RecordBatch.from_arrays([pa.array(e, pa.int64()), pa.array(m, pa.int64())], ["e", "m"])

    return with_halo(blocks.select("block_id", "cells"), layout).mapInArrow(run, "e long, m long").agg(F.sum("e").alias("energy"), F.sum("m").alias("magnetisation"))


def run_sweeps(blocks: DataFrame, layout: Layout, beta_threshold: int, sweeps: int, seed: int = 7, rng: str = "counter", first: int = 0) -> tuple[DataFrame, DataFrame]:
    """(blocks after the last sweep, series of sweep, energy, magnetisation), one row a sweep; each state is cut, so a lost executor costs one sweep."""
    spark, rows = blocks.sparkSession, []
    for k in range(first, first + sweeps):
        blocks = cut(sweep_blocks(blocks, layout, beta_threshold, seed, k, rng))
        r = measure(blocks, layout).first()
        rows.append((k, r.energy, r.magnetisation))
    return blocks, spark.createDataFrame(rows, "sweep long, energy long, magnetisation long")
