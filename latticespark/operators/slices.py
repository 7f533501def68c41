"""Slice method: the lattice in slices of its last axis, each labelled by itself, and labels made equal by messages over the slices' borders.

A slice is one row of state: how many labels it owns, its bonded border entries on both faces, what it knows to be equal, and what it told its
neighbours. A round has two half steps: all slices send their upper entries to the slice above, then their lower ones below. Only bonded
entries are sent, after the first time only those whose label is new to the receiver, and a pair found for a label that another slice owns is sent on
to its owner. The rounds end when nobody has anything to send. Sites are not touched until the final flip.

Labels are compact numbers, dense over all slices in the order of the roots' site ids, so the smallest number is the smallest site. A label
travels packed with its cluster's coin in bit ``WIDTH``.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from latticespark.functions.arrow import hook_labels
from latticespark.operators import references
from latticespark.operators.components import components
from latticespark.operators.lattice import LatticeSpec, u32
from latticespark.runtime import cut

WIDTH = 62
MASK = (1 << WIDTH) - 1
ARRAYS = ("up_pos", "up_own", "up_sent", "up_heard", "low_pos", "low_own", "low_sent", "low_heard", "equal_from", "equal_to", "seen", "seen_packed")
STATE = "slice_id long, label_offset long, num_labels long, " + ", ".join(f"{a} binary" for a in ARRAYS)
MAIL = "slice_id long, sender long, kind string, positions binary, packed binary, entries long"


@dataclass(frozen=True)
class Slices:
    spec: LatticeSpec
    wanted: int

    @property
    def layers(self) -> int:
        return -(-self.spec.extents[-1] // self.wanted)

    @property
    def count(self) -> int:
        return -(-self.spec.extents[-1] // self.layers)

    @property
    def stride(self) -> int:
        return self.spec.stride(len(self.spec.extents))

    def of(self, site: str):
        return F.expr(f"{site} div {self.layers * self.stride}")


def check_capacity(num_labels: int, width: int = 31) -> None:
    if num_labels > 2**width - 1:
        raise ValueError(f"{num_labels} labels do not fit {width} bits")


def split(bonds: DataFrame, cutting: Slices) -> tuple[DataFrame, DataFrame]:
    """(bonds inside slices, bonds over their borders). Inside a slice the last axis is open, so its wrapping bonds are border bonds too."""
    d = len(cutting.spec.extents)
    over = (F.col("axis") == d) & ((cutting.of("src") != cutting.of("dst")) | (F.col("dst") < F.col("src")))
    return bonds.where(~over), bonds.where(over)


def local_labels(sites: DataFrame, inner: DataFrame) -> DataFrame:
    found = components(inner, "src", "dst").withColumnRenamed("id", "site_id")
    return sites.select("site_id").join(found, "site_id", "left").select("site_id", F.coalesce("component", "site_id").alias("label"))


def start_state(numbered: DataFrame, border: DataFrame, offsets: DataFrame, cutting: Slices, seed: int, sweep: int) -> DataFrame:
    """One row per slice from (site_id, slice_id, label, compact); the two faces have at most a layer of entries."""
    coin = u32(seed, sweep, "coin", F.col("label"), 0) < 2**31
    packed = numbered.select("site_id", references.pack_label(F.col("compact"), coin, WIDTH).alias("packed"))
    pos = F.expr(f"src % {cutting.stride}").alias("pos")
    up = border.select(F.col("src").alias("site_id"), pos, cutting.of("src").alias("slice_id"), F.lit("up").alias("side"))
    low = border.select(F.col("dst").alias("site_id"), pos, cutting.of("dst").alias("slice_id"), F.lit("low").alias("side"))
    entries = up.union(low).join(packed, "site_id").select("slice_id", "side", "pos", "packed")
    slices = border.sparkSession.range(cutting.count).withColumnRenamed("id", "slice_id").join(F.broadcast(offsets), "slice_id", "left")  # one row a slice

    def build(key: tuple, faces: pd.DataFrame, own: pd.DataFrame) -> pd.DataFrame:
        state = {a: np.empty(0, np.int64) for a in ARRAYS}
        for side in ("up", "low"):
            part = faces[faces["side"] == side].sort_values("pos")
            state[f"{side}_pos"], state[f"{side}_own"] = part["pos"].to_numpy(np.int64), part["packed"].to_numpy(np.int64) & MASK
            state[f"{side}_sent"] = state[f"{side}_heard"] = np.full(len(part), -1)
        packed = np.unique(faces["packed"].to_numpy(np.int64))
        order = np.argsort(packed & MASK)
        state["seen"], state["seen_packed"] = (packed & MASK)[order], packed[order]
        n = own["num_labels"].fillna(0).astype("int64")
        row = {"slice_id": int(key[0]), "label_offset": int(own["label_offset"].fillna(0).iloc[0]), "num_labels": int(n.iloc[0])}
        return pd.DataFrame([row | {a: state[a].tobytes() for a in ARRAYS}])

    return entries.groupBy("slice_id").cogroup(slices.groupBy("slice_id")).applyInPandas(build, STATE)


class Slice:
    """One slice's state between two half steps."""

    def __init__(self, row) -> None:
        self.id, self.offset, self.n = row["slice_id"], row["label_offset"], row["num_labels"]
        for a in ARRAYS:
            setattr(self, a, np.frombuffer(row[a], np.int64).copy())

    def row(self) -> dict:
        return {"slice_id": self.id, "label_offset": self.offset, "num_labels": self.n} | {a: getattr(self, a).tobytes() for a in ARRAYS}

    def canonical(self, x: np.ndarray) -> np.ndarray:
        if not len(self.equal_from):
            return x
        at = np.minimum(np.searchsorted(self.equal_from, x), len(self.equal_from) - 1)
        return np.where(self.equal_from[at] == x, self.equal_to[at], x)

    def learn(self, packed: np.ndarray) -> np.ndarray:
        both = np.unique(np.concatenate([self.seen_packed, packed]))
        order = np.argsort(both & MASK)
        self.seen, self.seen_packed = (both & MASK)[order], both[order]
        return packed & MASK

    def packed(self, x: np.ndarray) -> np.ndarray:
        return self.seen_packed[np.searchsorted(self.seen, x)]

    def join(self, a: np.ndarray, b: np.ndarray) -> int:
        """Make labels equal in pairs: the larger one's smallest known equal gives way; returns how many labels were renamed."""
        nodes = np.unique(np.concatenate([self.equal_from, self.equal_to, a, b]))
        before = self.canonical(nodes)
        at = lambda x: np.searchsorted(nodes, x)
        top, _, _ = hook_labels(len(nodes), np.concatenate([at(self.equal_from), at(a)]), np.concatenate([at(self.equal_to), at(b)]))
        moved = nodes[top] != nodes
        self.equal_from, self.equal_to = nodes[moved], nodes[top][moved]
        return int((nodes[top] != before).sum())

    def hear(self, mail: list, starts: np.ndarray) -> tuple[int, list]:
        """Take in messages; returns the number of renamed labels and the pairs to send on, by owner."""
        a, b = [], []
        for kind, positions, packed in mail:
            label = self.learn(packed)
            if kind == "pair":
                a.append(label[::2])
                b.append(label[1::2])
                continue
            side = "low" if kind == "up" else "up"
            at = np.searchsorted(getattr(self, f"{side}_pos"), positions)
            getattr(self, f"{side}_heard")[at] = label
            a.append(self.canonical(getattr(self, f"{side}_own")[at]))
            b.append(label)
        if not a:
            return 0, []
        a, b = np.concatenate(a), np.concatenate(b)
        a, b = a[a != b], b[a != b]
        changes = self.join(a, b)
        hi, lo = np.maximum(a, b), np.minimum(a, b)
        foreign = (hi < self.offset) | (hi >= self.offset + self.n)
        pairs = np.unique(np.stack([hi[foreign], self.canonical(lo[foreign])], 1), axis=0)
        pairs = pairs[pairs[:, 0] != pairs[:, 1]]
        owner = np.searchsorted(starts, pairs[:, 0], "right") - 1
        return changes, [(int(o), self.packed(pairs[owner == o].ravel())) for o in np.unique(owner)]

    def tell(self, side: str, delta: bool) -> tuple[np.ndarray, np.ndarray]:
        """(positions, packed labels) of the face's entries that the neighbour has not been told, or all of them."""
        now = self.canonical(getattr(self, f"{side}_own"))
        sent, heard = getattr(self, f"{side}_sent"), getattr(self, f"{side}_heard")
        new = (now != sent) & (now != heard)
        if not delta and new.any():
            new[:] = True
        sent[new] = now[new]
        return getattr(self, f"{side}_pos")[new], self.packed(now[new])


def half_step(state: DataFrame, mail: DataFrame, side: str, starts: list[int], count: int, delta: bool) -> DataFrame:
    """Every slice takes in its mail and writes the next: rows of STATE with changes, and rows of MAIL, told apart by kind."""
    begin = np.array(starts, np.int64)
    columns = [c.split()[0] for c in STATE.split(", ")]

    def run(key: tuple, own: pd.DataFrame, letters: pd.DataFrame) -> pd.DataFrame:
        me = Slice(own.iloc[0].to_dict())
        changes, pairs = me.hear([(r.kind, np.frombuffer(r.positions, np.int64), np.frombuffer(r.packed, np.int64)) for r in letters.itertuples()], begin)
        positions, packed = me.tell(side, delta)
        out = [me.row() | {"kind": "state", "entries": changes}]
        if len(positions):
            out.append({"slice_id": (me.id + (1 if side == "up" else -1)) % count, "sender": me.id, "kind": side, "positions": positions.tobytes(), "packed": packed.tobytes(), "entries": len(positions)})
        out += [{"slice_id": owner, "sender": me.id, "kind": "pair", "positions": b"", "packed": p.tobytes(), "entries": len(p) // 2} for owner, p in pairs]
        return pd.DataFrame(out).reindex(columns=[*columns, "sender", "kind", "positions", "packed", "entries"]).astype({"label_offset": "Int64", "num_labels": "Int64", "sender": "Int64"})

    kind = STATE + ", sender long, kind string, positions binary, packed binary, entries long"
    return cut(state.groupBy("slice_id").cogroup(mail.groupBy("slice_id")).applyInPandas(run, kind))


def exchange(state: DataFrame, offsets: DataFrame, cutting: Slices, delta: bool = True, max_rounds: int = 10_000) -> tuple[DataFrame, DataFrame]:
    """(final state, traffic): traffic has one row per half step, kind of message and sender: (half_step, kind, sender, entries, n_bytes)."""
    spark = state.sparkSession
    # owners are found by the first label of each slice; slices without labels own nothing
    held = {r.slice_id: r.label_offset for r in offsets.collect()}  # one row a slice
    starts, last = [], sum(r.num_labels for r in offsets.select("num_labels").collect())
    for i in reversed(range(cutting.count)):
        last = held.get(i, last)
        starts.append(last)
    starts.reverse()
    mail = spark.createDataFrame([], MAIL)
    state, log = cut(state), []
    columns = [c.split()[0] for c in STATE.split(", ")]
    quiet = step = 0
    while quiet < 2:
        if step >= max_rounds:
            raise RuntimeError("labels did not settle")
        both = half_step(state, mail, ("up", "low")[step % 2], starts, cutting.count, delta)
        state, mail = both.where("kind = 'state'").select(*columns), both.where("kind <> 'state'").select("slice_id", "sender", "kind", "positions", "packed", "entries")
        # a label alone takes four bytes; with its place, or as one of a pair, eight
        rows = both.where("kind <> 'state'").groupBy("kind", "sender").agg(F.sum("entries").alias("entries")).collect()  # at most three a slice
        log += [(step, r.kind, r.sender, r.entries, 8 * r.entries) for r in rows]
        quiet = 0 if rows else quiet + 1
        step += 1
    return state, spark.createDataFrame(log, "half_step int, kind string, sender long, entries long, n_bytes long")


def renames(state: DataFrame) -> DataFrame:
    """(compact, root, flipped): the labels of each slice that gave way, with the packed coin of the winner."""

    def run(key: tuple, own: pd.DataFrame) -> pd.DataFrame:
        me = Slice(own.iloc[0].to_dict())
        mine = (me.equal_from >= me.offset) & (me.equal_from < me.offset + me.n)
        old, new = me.equal_from[mine], me.equal_to[mine]
        return pd.DataFrame({"compact": old, "root": new, "flipped": (me.packed(new) >> WIDTH) & 1 == 1})

    return state.groupBy("slice_id").applyInPandas(run, "compact long, root long, flipped boolean")


def sliced_sweep(sites: DataFrame, bonds: DataFrame, spec: LatticeSpec, wanted: int, seed: int = 7, sweep: int = 0, delta: bool = True) -> tuple[DataFrame, DataFrame]:
    """((site_id, spin, label) after one sweep, traffic). The flip reads the packed coin of the winning label; labels are root site ids."""
    cutting = Slices(spec, wanted)
    inner, border = split(bonds, cutting)
    labels = cut(local_labels(sites, inner))
    offsets = cut(references.offsets(labels, cutting.layers, cutting.stride))
    numbered = cut(references.compact(labels, cutting.layers, cutting.stride))
    state, traffic = exchange(start_state(numbered, border, offsets, cutting, seed, sweep), offsets, cutting, delta)
    own = u32(seed, sweep, "coin", F.col("label"), 0) < 2**31
    final = numbered.join(cut(renames(state)), "compact", "left").select("site_id", F.coalesce("root", "compact").alias("root"), F.coalesce("flipped", own).alias("flipped"))
    roots = numbered.where("site_id = label").select(F.col("compact").alias("root"), "label")
    named = final.join(roots, "root")
    turned = F.when(F.col("flipped"), -F.col("spin")).otherwise(F.col("spin")).cast("int")
    return sites.join(named, "site_id").select("site_id", turned.alias("spin"), "label"), traffic
