"""Random numbers: the pure counter form, two stateful generators for block kernels, and two poor ones as negative examples.

``counter`` is a pure function of (seed, sweep, purpose, site, axis), the same in any partitioning and after any retry; its array and column forms
agree. Stateful generators keep one lane per column and are seeded by the block, so they reproduce too, but depend on the block's shape.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

# Multipliers of the public 64-bit finaliser used by splittable generators, and its increment.
GOLDEN, FIRST, SECOND = 0x9E3779B97F4A7C15, 0xBF58476D1CE4E5B9, 0x94D049BB133111EB
# The classic linear congruential pair modulo 2**32, and multiply-with-carry multipliers modulo 2**16.
LCG_FACTOR, LCG_STEP, CARRY_A, CARRY_B = 1664525, 1013904223, 36969, 18000
PURPOSES = {"bond": 1, "coin": 2, "local": 3, "seed": 4, "start": 5}


def _finish(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * np.uint64(FIRST)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(SECOND)
    return x ^ (x >> np.uint64(31))


def _start(seed: int, sweep: int, purpose: str, axis: int) -> int:
    base = np.array([(seed * 0x1000003 + sweep * 64 + PURPOSES[purpose] * 8 + axis) % 2**64], np.uint64)
    return int(_finish(base * np.uint64(GOLDEN))[0])


def counter(seed: int, sweep: int, purpose: str, site: np.ndarray, axis: int) -> np.ndarray:
    """Uniform 32-bit integers as uint32."""
    x = site.astype(np.uint64) * np.uint64(GOLDEN) + np.uint64(_start(seed, sweep, purpose, axis))
    return (_finish(x) >> np.uint64(32)).astype(np.uint32)


def counter_column(seed: int, sweep: int, purpose: str, site: Column, axis: int) -> Column:
    """Uniform 32-bit integer in the JVM by Spark's own 64-bit hash, inside whole-stage code."""
    return F.shiftrightunsigned(F.xxhash64(F.lit(_start(seed, sweep, purpose, axis) - 2**63), site.cast("long")), 32)


class Stream:
    """Stateful lanes: ``draw(n)`` gives n 32-bit integers per call, lane after lane."""

    def __init__(self, kind: str, seed: int, block: int, lanes: int = 256) -> None:
        self.kind = kind
        if kind == "twister":
            self.rng = np.random.Generator(np.random.MT19937(np.random.SeedSequence([seed, block])))
            return
        if kind not in ("carry_shift", "carry", "congruent"):
            raise ValueError(kind)
        spread = _finish(np.arange(1, 5 * lanes + 1, dtype=np.uint64) * np.uint64(GOLDEN) + np.uint64((seed * 2**32 + block) % 2**64))
        self.z, self.w, self.s, self.c, _ = ((spread[i * lanes : (i + 1) * lanes] & np.uint64(0xFFFFFFFF)).astype(np.uint32) | np.uint32(1) for i in range(5))

    def _step(self) -> np.ndarray:
        if self.kind == "congruent":
            self.c = self.c * np.uint32(LCG_FACTOR) + np.uint32(LCG_STEP)
            return self.c
        low = np.uint32(0xFFFF)
        self.z = np.uint32(CARRY_A) * (self.z & low) + (self.z >> np.uint32(16))
        self.w = np.uint32(CARRY_B) * (self.w & low) + (self.w >> np.uint32(16))
        carry = (self.z << np.uint32(16)) + (self.w & low)
        if self.kind == "carry":
            return carry
        s = self.s ^ (self.s << np.uint32(13))
        s ^= s >> np.uint32(17)
        self.s = s ^ (s << np.uint32(5))
        # lanes exchange their shift states, so that no lane keeps one short cycle
        self.s = np.roll(self.s, 1)
        return carry ^ self.s

    def draw(self, n: int) -> np.ndarray:
        if self.kind == "twister":
            return self.rng.integers(0, 2**32, n, np.uint32)
        rows = -(-n // len(self.z))
        return np.concatenate([self._step() for _ in range(rows)])[:n] if n else np.empty(0, np.uint32)


def low_bit_period(values: np.ndarray, most: int = 64) -> int:
    """Smallest period of the lowest bit up to ``most``, else 0: a congruential generator modulo a power of two shows 2."""
    bit = values & 1
    for p in range(1, most + 1):
        if len(bit) > p and (bit[p:] == bit[:-p]).all():
            return p
    return 0


def serial_correlation(values: np.ndarray) -> float:
    x = values.astype(np.float64) - values.mean()
    return float((x[1:] * x[:-1]).sum() / (x * x).sum())


def chi_square(values: np.ndarray, buckets: int = 256) -> float:
    seen = np.bincount(values.astype(np.uint64) >> np.uint64(32 - int(np.log2(buckets))), minlength=buckets)
    want = len(values) / buckets
    return float(((seen - want) ** 2 / want).sum())
