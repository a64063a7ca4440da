"""Shared randomness: hash functions as SQL text that Spark and DuckDB both evaluate, and as numpy.

A SketchSpec holds every random choice of `reps` copies of a CountSketch over [0, 2**log2_d) with 2**log2_m buckets.
Buckets are affine over bits (pairwise independent and invertible by elimination), signs come from a cubic
polynomial modulo a Mersenne prime (4-wise independent).  The text form needs no matrix: it's part of the plan.
"""

from __future__ import annotations

import json
import random
from dataclasses import asdict, dataclass

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

P = (1 << 31) - 1


def cubic_sql(x: str, c: tuple[int, int, int, int]) -> str:
    """c0 + c1 x + c2 x^2 + c3 x^3 modulo P; every product stays below 2**62."""
    x = f"(({x}) % {P})"
    return f"(((({c[3]} * {x} + {c[2]}) % {P}) * {x} + {c[1]}) % {P} * {x} + {c[0]}) % {P}"


def cubic_np(x: np.ndarray, c: tuple[int, int, int, int]) -> np.ndarray:
    x = x.astype(np.int64) % P
    out = np.full(len(x), c[3], dtype=np.int64)
    for k in (2, 1, 0):
        out = (out * x + c[k]) % P
    return out


def mix_np(x: np.ndarray) -> np.ndarray:
    """A bijective mix of 64-bit words."""
    x = (x ^ (x >> np.uint64(33))) * np.uint64(0xFF51AFD7ED558CCD)
    x = (x ^ (x >> np.uint64(33))) * np.uint64(0xC4CEB9FE1A85EC53)
    return x ^ (x >> np.uint64(33))


def sign_sql(x: str, c: tuple) -> str:
    return f"(1 - 2 * (({cubic_sql(x, c)}) % 2))"


def unit_sql(x: str, c: tuple) -> str:
    """A value in (0, 1) per key."""
    return f"((CAST(({cubic_sql(x, c)}) AS DOUBLE) + 0.5) / {P}.0)"


def unit_column(x: str, coin: tuple | int) -> Column:
    """A value in (0, 1) per key: a cubic polynomial for a tuple, xxhash64 mixed with the seed for a number.  The polynomial is
    4-wise independent and shared with other SQL engines; the mix serves analyses that ask for full independence."""
    if isinstance(coin, tuple):
        return F.expr(unit_sql(x, coin))
    mixed = F.shiftrightunsigned(F.xxhash64(F.lit(coin).cast("long"), F.col(x)), 11)
    return (mixed.cast("double") + 0.5) / float(1 << 53)


def exponential_sql(x: str, c: tuple) -> str:
    return f"(-ln({unit_sql(x, c)}))"


def linear_bucket_sql(x: str, a: int, b: int, m: int) -> str:
    """2-universal: (a x + b) mod P mod m."""
    return f"((({a} * (({x}) % {P}) + {b}) % {P}) % {m})"


def draw_cubic(rng: random.Random) -> tuple[int, int, int, int]:
    return tuple(rng.randrange(1, P) for _ in range(4))


@dataclass(frozen=True)
class SketchSpec:
    log2_d: int
    log2_m: int
    reps: int
    masks: tuple[tuple[int, ...], ...]
    shifts: tuple[int, ...]
    signs: tuple[tuple[int, int, int, int], ...]
    seed: int

    @classmethod
    def draw(cls, log2_d: int, log2_m: int, reps: int, seed: int = 1) -> SketchSpec:
        if not 0 < log2_m <= 40 or not 0 < log2_d <= 62:
            raise ValueError("log2_m in 1..40 and log2_d in 1..62 are supported")
        rng = random.Random(seed)
        masks = tuple(tuple(rng.randrange(1, 1 << log2_d) for _ in range(log2_m)) for _ in range(reps))
        return cls(log2_d, log2_m, reps, masks, tuple(rng.randrange(1 << log2_m) for _ in range(reps)), tuple(draw_cubic(rng) for _ in range(reps)), seed)

    @property
    def m(self) -> int:
        return 1 << self.log2_m

    @property
    def words(self) -> int:
        return self.reps * self.m

    def bucket_sql(self, rep: int, x: str = "idx") -> str:
        bits = (f"((CAST(bit_count({x} & {mask}) AS BIGINT) + {self.shifts[rep] >> j & 1}) % 2) * {1 << j}" for j, mask in enumerate(self.masks[rep]))
        return "(" + " + ".join(bits) + ")"

    def sign_sql(self, rep: int, x: str = "idx") -> str:
        return sign_sql(x, self.signs[rep])

    def bucket(self, rep: int, x: str = "idx") -> Column:
        return F.expr(self.bucket_sql(rep, x))

    def sign(self, rep: int, x: str = "idx") -> Column:
        return F.expr(self.sign_sql(rep, x))

    def bucket_np(self, rep: int, x: np.ndarray) -> np.ndarray:
        out = np.zeros(len(x), dtype=np.int64)
        for j, mask in enumerate(self.masks[rep]):
            out |= ((np.bitwise_count(x & mask).astype(np.int64) + (self.shifts[rep] >> j & 1)) & 1) << j
        return out

    def sign_np(self, rep: int, x: np.ndarray) -> np.ndarray:
        return 1 - 2 * (cubic_np(x, self.signs[rep]) & 1)

    def to_json(self) -> str:
        return json.dumps(asdict(self))

    @classmethod
    def from_json(cls, text: str) -> SketchSpec:
        d = json.loads(text)
        return cls(d["log2_d"], d["log2_m"], d["reps"], tuple(map(tuple, d["masks"])), tuple(d["shifts"]), tuple(map(tuple, d["signs"])), d["seed"])


# --- linear algebra over two elements ---


def solve_bits(rows: list[tuple[int, int]], n: int) -> tuple[int, list[int]] | None:
    """(one solution, basis of the null space) of parity equations (mask, parity) over n bits; None if they clash."""
    pivots: dict[int, tuple[int, int]] = {}
    for mask, parity in rows:
        for bit in sorted(pivots, reverse=True):
            if mask >> bit & 1:
                mask, parity = mask ^ pivots[bit][0], parity ^ pivots[bit][1]
        if not mask:
            if parity:
                return None
            continue
        top = mask.bit_length() - 1
        for bit, (other, value) in list(pivots.items()):
            if other >> top & 1:
                pivots[bit] = (other ^ mask, value ^ parity)
        pivots[top] = (mask, parity)
    start = sum(parity << bit for bit, (_, parity) in pivots.items())
    basis = []
    for free in (b for b in range(n) if b not in pivots):
        basis.append(1 << free | sum(1 << bit for bit, (mask, _) in pivots.items() if mask >> free & 1))
    return start, basis


def bucket_equations(spec: SketchSpec, rep: int, bucket: int) -> list[tuple[int, int]]:
    return [(mask, (bucket >> j & 1) ^ (spec.shifts[rep] >> j & 1)) for j, mask in enumerate(spec.masks[rep])]


def preimages(spec: SketchSpec, hits: list[tuple[int, int]], most: int = 1 << 16) -> list[int]:
    """All keys that fall in every (rep, bucket) of `hits`; an error beyond `most`."""
    solved = solve_bits([e for r, b in hits for e in bucket_equations(spec, r, b)], spec.log2_d)
    if solved is None:
        return []
    start, basis = solved
    if 1 << len(basis) > most:
        raise ValueError("too few equations: the solution space is larger than the limit")
    keys = [start]
    for v in basis:
        keys += [k ^ v for k in keys]
    return keys
