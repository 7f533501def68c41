"""Kernels shared by operators that work on Arrow batches: whole groups of a sorted stream, and components of an edge array."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa


def whole_groups(parts: Iterator[pa.RecordBatch], key: str) -> Iterator[pa.Table]:
    """Runs of whole groups of a stream sorted by the integer column ``key``; what is held at once is a batch and the group at its end."""
    held: list = []
    for part in parts:
        if not part.num_rows:
            continue
        part = pa.Table.from_batches([part])
        k = part.column(key).to_numpy()
        at = int(np.searchsorted(k, k[-1]))  # ascending, so the last group starts here
        if at or held and held[0].column(key)[0].as_py() != k[0]:
            whole = pa.concat_tables([*held, part.slice(0, at)])
            held = []
            if whole.num_rows:
                yield whole
        held.append(part.slice(at))
    if held:
        yield pa.concat_tables(held)


def hook_labels(n: int, a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, int, int]:
    """(smallest place of each place's component, rounds, hooks) over the edges a-b.

    Each round hooks the larger end's root to the smaller one (of several, any one, the others stay for the next round), then jumps pointers
    until all point at roots. A root is only ever hooked to a smaller place, so the last one left is the smallest.
    """
    kind = np.int32 if n < 2**31 else np.int64
    up = np.arange(n, dtype=kind)
    rounds = hooks = 0
    a, b = np.asarray(a, kind), np.asarray(b, kind)
    while len(a):
        rounds += 1
        lo, hi = np.minimum(a, b), np.maximum(a, b)
        up[hi] = lo
        hooks += len(hi)
        while True:
            top = up[up]
            if (top == up).all():
                break
            up = top
        a, b = up[lo], up[hi]
        open_ = a != b
        a, b = a[open_], b[open_]
    return up, rounds, hooks

