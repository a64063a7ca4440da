"""Norms from composed sketches: hash first, project the small result, take the median over copies."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.hashing import SketchSpec, mix_np
from .maps import countsketch, dense, project

COMBINE = {"median": np.median, "mean": np.mean, "single": lambda v: v[0]}


def plan_l2(d: int, eps: float, delta: float, nnz: int | None = None) -> dict:
    """Copies, bucket and projection rows for distortion 1 +- eps and failure delta; reports whether the
    hashing stage is smaller than the vector (`linear`)."""
    best = None
    for copies in range(1, 40, 2):
        each = delta ** (2 / copies) / 32  # (16 (2 each))**(copies / 2) = delta
        m1 = 1 << int(np.ceil(np.log2(16 / (eps**2 * each))))
        m2 = 1 << int(np.ceil(np.log2(16 * np.log(2 / each) / eps**2)))
        work = copies * (nnz or d) + copies * m1 * np.log2(m1)
        if best is None or work < best["work"]:
            best = {"copies": copies, "log2_m": int(np.log2(m1)), "m2": m2, "work": work, "linear": bool(m1 * np.log2(m1) <= d)}
    return best


def l2_estimates(sketch: DataFrame, spec: SketchSpec, m2: int, jl: str = "srht") -> np.ndarray:
    table = dense(sketch, spec.reps, spec.m)
    return np.array([np.linalg.norm(project(table[r], m2, jl, spec.seed * 1000 + r)) for r in range(spec.reps)])


def l2_norm(vector: DataFrame, spec: SketchSpec, m2: int = 512, jl: str = "srht", combine: str = "median", kernel: str = "auto") -> DataFrame:
    """One row (estimate, copies, words)."""
    each = l2_estimates(countsketch(vector, spec, kernel=kernel), spec, m2, jl)
    return vector.sparkSession.createDataFrame([(float(COMBINE[combine](each)), spec.reps, spec.reps * min(m2, spec.m))], "estimate double, copies int, words long")


def square_sums(sketch: DataFrame) -> DataFrame:
    """(rep, f2): the squared norm of every copy, exact for integers."""
    return sketch.groupBy("rep").agg(F.sum((F.col("val") * F.col("val")).cast("decimal(38,0)")).cast("double").alias("f2"))


def exact_norm(vector: DataFrame, p: float = 2.0) -> DataFrame:
    total = vector.where("idx IS NOT NULL").groupBy("idx").agg(F.sum("val").alias("val"))
    # in two steps: one long sum of doubles loses the last digits of a large norm
    part = total.groupBy(F.pmod(F.xxhash64("idx"), F.lit(1 << 12)).alias("part")).agg(F.sum(F.pow(F.abs(F.col("val").cast("double")), F.lit(p))).alias("power"))
    return part.agg(F.pow(F.sum("power"), F.lit(1 / p)).alias("norm"))


# --- 0 < p <= 2: stable projections, plain and reshaped ---


def stable(p: float, draw: np.random.Generator, shape: tuple[int, ...]) -> np.ndarray:
    """p-stable variates from an angle and an exponential."""
    if p == 2:
        return draw.standard_normal(shape) * np.sqrt(2)
    angle, wait = draw.uniform(-np.pi / 2, np.pi / 2, shape), draw.exponential(1.0, shape)
    if p == 1:
        return np.tan(angle)
    return np.sin(p * angle) / np.cos(angle) ** (1 / p) * (np.cos((1 - p) * angle) / wait) ** ((1 - p) / p)


def stable_at(p: float, seed: int, row: int, idx: np.ndarray) -> np.ndarray:
    """The p-stable variate of each (row, key), from two hashed uniforms, so that any task or server draws the same."""
    key = mix_np(idx.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15) + np.uint64((seed << 32) + 2 * row))
    u, w = (((mix_np(key + np.uint64(k)) >> np.uint64(11)).astype(np.float64) + 0.5) / float(1 << 53) for k in (1, 2))
    angle, wait = np.pi * (u - 0.5), -np.log(w)
    if p == 1:
        return np.tan(angle)
    if p == 2:
        return 2 * np.sqrt(wait) * np.sin(angle)
    return np.sin(p * angle) / np.cos(angle) ** (1 / p) * (np.cos((1 - p) * angle) / wait) ** ((1 - p) / p)


def _middle(estimator: str):
    """Median or geometric mean of absolute values."""
    if estimator == "median_stable":
        return lambda x: np.median(np.abs(x), axis=-1)
    if estimator == "geometric_mean":
        return lambda x: np.exp(np.mean(np.log(np.maximum(np.abs(x), 1e-300)), axis=-1))
    raise ValueError(f"unknown estimator {estimator}")


def stable_sketch(vector: DataFrame, p: float, rows: int = 400, seed: int = 5, by: str | None = None) -> DataFrame:
    """([by], row, val) of `rows` stable projections: a linear sketch, summed inside the tasks without grouping by key."""

    def run(batches):
        total: dict = {}
        for batch in batches:
            x, v = batch["idx"].to_numpy(zero_copy_only=False), batch["val"].to_numpy(zero_copy_only=False).astype(float)
            code, names = np.zeros(len(x), dtype=np.int64), [None]
            if by:
                coded = batch[by].dictionary_encode()
                code, names = coded.indices.to_numpy(), coded.dictionary.to_pylist()
            for row in range(rows if len(x) else 0):
                for name, part in zip(names, np.bincount(code, v * stable_at(p, seed, row, x), len(names)), strict=True):
                    total.setdefault(name, np.zeros(rows))[row] += part
        for name, t in total.items():
            own = [pa.array([name] * rows)] if by else []
            yield pa.RecordBatch.from_arrays([*own, pa.array(np.arange(rows)), pa.array(t)], [*([by] if by else []), "row", "val"])

    keys = [by] if by else []
    rows_of = vector.where("idx IS NOT NULL AND val IS NOT NULL").select(*[F.col(k).cast("long").alias(k) for k in keys], "idx", "val")
    made = rows_of.mapInArrow(run, (f"{by} long, " if by else "") + "row long, val double")
    return made.groupBy(*keys, "row").agg(F.sum("val").alias("val"))


def lp_norm_stable(vector: DataFrame, p: float, rows: int = 400, seed: int = 5, estimator: str = "median_stable") -> DataFrame:
    """One row (estimate) from `rows` stable projections of the whole vector."""
    got = stable_sketch(vector, p, rows, seed).toArrow()["val"].to_numpy()
    middle = _middle(estimator)
    reference = middle(stable(p, np.random.default_rng(1), (400_000,)))
    return vector.sparkSession.createDataFrame([(float(middle(got) / reference) if len(got) else 0.0,)], "estimate double")


def lp_norm_unreshaped(vector: DataFrame, p: float, r: float = 1.3, rows: int = 400, seed: int = 5) -> DataFrame:
    """The comparator without reshaping: one dense embedding of the whole vector from p to r, whose r-norm is the estimate."""
    got = stable_sketch(vector, p, rows, seed).toArrow()["val"].to_numpy()
    base = np.mean(np.abs(stable(p, np.random.default_rng(2), (2_000_000,))) ** r)
    return vector.sparkSession.createDataFrame([(float((np.mean(np.abs(got) ** r) / base) ** (1 / r)) if len(got) else 0.0,)], "estimate double")


@dataclass(frozen=True)
class Reshape:
    """A vector as a matrix of (m k)**c rows: `side` rows (a power of two), columns of neighbouring keys, zeros where keys are
    missing.  k embeddings of m rows map every column from p to r; the stacked maps are applied in square blocks."""

    p: float = 1.8
    r: float = 1.3
    m: int = 32
    k: int = 5
    side: int = 4096
    seed: int = 3

    @classmethod
    def plan(cls, p: float, r: float = 1.3, m: int = 32, k: int = 5, c: float = 1.6, seed: int = 3) -> Reshape:
        return cls(p, r, m, k, 1 << int(np.ceil(np.log2((m * k) ** c))), seed)

    def maps(self) -> np.ndarray:
        draw = np.random.default_rng(self.seed)
        return stable(self.p, draw, (self.k * self.m, self.side))

    def base(self) -> float:
        """E |z|**r of the stable law, so that a column's r-norm estimates its p-norm."""
        return float(np.mean(np.abs(stable(self.p, np.random.default_rng(self.seed + 1), (2_000_000,))) ** self.r))

    def bases(self, columns: int = 256) -> np.ndarray:
        """The same of each copy's own m rows, on flat columns of random signs.  All columns share a copy's rows, and for r near p
        the mean of m of the law's r-th powers is far from their expectation, so more columns don't make up for it."""
        flat = np.random.default_rng(self.seed + 1).choice([-1.0, 1.0], (self.side, columns))
        inner = (np.abs(self.maps() @ flat) ** self.r).reshape(self.k, self.m, columns).mean(1)
        return (inner ** (self.p / self.r)).mean(1) ** (self.r / self.p) / self.side ** (self.r / self.p)


def reshaped_columns(vector: DataFrame, shape: Reshape) -> DataFrame:
    """(col, part, val) of the k * m embedded coordinates of each column, summed over tasks: linear, so partial columns of
    different tasks or servers add up.  A batch's cells are dealt to the columns' dense blocks and embedded by matrix products."""
    spark = vector.sparkSession
    sent = spark.sparkContext.broadcast(shape.maps().astype(np.float64))  # k * m * side values, fixed by the shape

    def run(batches):
        for batch in batches:
            x, v = batch["idx"].to_numpy(zero_copy_only=False), batch["val"].to_numpy(zero_copy_only=False).astype(float)
            col, of = np.unique(x // shape.side, return_inverse=True)
            for a in range(0, len(col), 64):
                mine = (of >= a) & (of < a + 64)
                wide = np.zeros((len(col[a : a + 64]), shape.side))
                np.add.at(wide, (of[mine] - a, x[mine] % shape.side), v[mine])
                out = sum(wide[:, s : s + len(sent.value)] @ sent.value[:, s : s + len(sent.value)].T for s in range(0, shape.side, len(sent.value)))
                n = out.shape[1]
                yield pa.RecordBatch.from_arrays([pa.array(np.repeat(col[a : a + 64], n)), pa.array(np.tile(np.arange(n, dtype=np.int32), len(out))), pa.array(out.ravel())], ["col", "part", "val"])

    made = vector.where("idx IS NOT NULL AND val IS NOT NULL").select("idx", "val").mapInArrow(run, "col long, part int, val double")
    return made.groupBy("col", "part").agg(F.sum("val").alias("val"))


def lp_norm_reshaped(vector: DataFrame, shape: Reshape = Reshape(), combine: str = "mixed") -> DataFrame:
    """One row (estimate).  combine='mixed': the r-norm inside a column, in units of each copy's `bases`, and the p-sum over
    columns, which needs the columns' state after the merge.  'entrywise': one r throughout, biased upwards when many columns matter.  'sketch': the entrywise
    norm again, but from r-stable projections of each copy's embedded matrix, whose size doesn't follow the columns.  The median
    over the k copies."""
    columns, base = reshaped_columns(vector, shape), shape.base()
    copy = F.floor(F.col("part") / shape.m).cast("int").alias("copy")
    size = F.pow(F.abs("val"), F.lit(shape.r))
    if combine == "sketch":
        keyed = columns.select(copy, (F.col("col") * shape.k * shape.m + F.col("part")).alias("idx"), "val")
        got = stable_sketch(keyed, shape.r, 200, shape.seed + 7, by="copy").toArrow()
        middle = _middle("median_stable")
        reference = middle(stable(shape.r, np.random.default_rng(1), (400_000,)))
        own, val = got["copy"].to_numpy(), got["val"].to_numpy()
        each = [float(middle(val[own == c]) / reference / (shape.m * base) ** (1 / shape.r)) for c in range(shape.k) if (own == c).any()]
    elif combine in ("mixed", "entrywise"):
        power = shape.p if combine == "mixed" else shape.r
        own = shape.bases() if combine == "mixed" else np.full(shape.k, base)
        unit = F.get(F.array(*[F.lit(float(b) * shape.m) for b in own]), F.col("copy"))
        inner = columns.groupBy("col", copy).agg(F.sum(size).alias("part")).withColumn("part", F.pow(F.col("part") / unit, F.lit(power / shape.r)))
        each = [row.s ** (1 / power) for row in inner.groupBy("copy").agg(F.sum("part").alias("s")).collect()]
    else:
        raise ValueError(f"unknown way to combine {combine}")
    return vector.sparkSession.createDataFrame([(float(np.median(each)) if each else 0.0,)], "estimate double")


# --- comparators that project the vector itself ---


#: keys of a block of the Toeplitz comparator, and the least number of them that is worth a Fourier transform
TOEPLITZ_BLOCK, TOEPLITZ_FEW = 1 << 15, 64


def toeplitz_signs(place: np.ndarray, seed: int) -> np.ndarray:
    """The sign of each diagonal (row - key) of the matrix, hashed, so that no line as long as the domain is held."""
    return 1.0 - 2.0 * (mix_np(place.astype(np.int64).view(np.uint64) * np.uint64(0x9E3779B97F4A7C15) + np.uint64(seed << 32)) & np.uint64(1)).astype(float)


def toeplitz_block(x: np.ndarray, v: np.ndarray, rows: int, seed: int) -> np.ndarray:
    """The sign Toeplitz matrix with flipped columns, times values v at keys x of one block."""
    v = v * toeplitz_signs(x, seed + 1)
    if len(x) < TOEPLITZ_FEW:
        return toeplitz_signs(np.arange(rows)[:, None] - x, seed) @ v
    begin = x[0] // TOEPLITZ_BLOCK * TOEPLITZ_BLOCK
    line = toeplitz_signs(np.arange(rows + TOEPLITZ_BLOCK - 1) - (TOEPLITZ_BLOCK - 1) - begin, seed)
    size = 1 << (len(line) - 1).bit_length()
    wide = np.bincount(x - begin, v, TOEPLITZ_BLOCK)
    return np.fft.irfft(np.fft.rfft(line, size) * np.fft.rfft(wide, size), size)[TOEPLITZ_BLOCK - 1 : TOEPLITZ_BLOCK - 1 + rows]


def raw_projection(vector: DataFrame, log2_d: int, rows: int, kind: str, seed: int = 3) -> DataFrame:
    """(row, val) of a projection applied to the whole vector without hashing first.  'sign': a dense sign matrix whose columns are
    hashed from the key, d * rows products.  'toeplitz': Fourier transforms of the blocks of the domain that hold keys, one
    block after the other.  'block': Fourier transforms of the task's dense vector of 2**log2_d values, for domains that fit a
    task.  What the sketches are compared with."""
    if kind == "block" and log2_d > 24:
        raise ValueError("a dense vector of this domain does not fit a task")

    def by_block(batches):
        """Keys come in order; a block may come in several batches."""
        total, held = np.zeros(rows), []
        for batch in batches:
            x, v = batch["idx"].to_numpy(zero_copy_only=False), batch["val"].to_numpy(zero_copy_only=False).astype(float)
            for part_x, part_v in zip(*(np.split(c, np.flatnonzero(np.diff(x // TOEPLITZ_BLOCK)) + 1) for c in (x, v)), strict=True):
                if held and len(part_x) and held[0][0][0] // TOEPLITZ_BLOCK != part_x[0] // TOEPLITZ_BLOCK:
                    total += toeplitz_block(*(np.concatenate(c) for c in zip(*held, strict=True)), rows, seed)
                    held = []
                if len(part_x):
                    held.append((part_x, part_v))
                if len(held) > 8:  # a long block in pieces: the map is linear
                    total += toeplitz_block(*(np.concatenate(c) for c in zip(*held, strict=True)), rows, seed)
                    held = []
        if held:
            total += toeplitz_block(*(np.concatenate(c) for c in zip(*held, strict=True)), rows, seed)
        yield pa.RecordBatch.from_arrays([pa.array(np.arange(rows)), pa.array(total / np.sqrt(rows))], ["row", "val"])

    def run(batches):
        total, held = np.zeros(rows), None if kind == "sign" else np.zeros(1 << log2_d)
        for batch in batches:
            x, v = batch["idx"].to_numpy(zero_copy_only=False), batch["val"].to_numpy(zero_copy_only=False).astype(float)
            if held is not None:
                held += np.bincount(x, v, 1 << log2_d)
                continue
            for a in range(0, len(x), 1 << 14):
                word = x[a : a + (1 << 14)].astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15) + np.uint64(seed << 32)
                for k in range(0, rows, 64):  # 64 signs from each mixed word
                    bits = np.unpackbits(mix_np(word + np.uint64(k + 1)).view(np.uint8).reshape(-1, 8), axis=1)[:, : rows - k]
                    total[k : k + 64] += v[a : a + (1 << 14)] @ (1.0 - 2.0 * bits)
        out = total / np.sqrt(rows) if held is None else project(held, rows, kind, seed)
        yield pa.RecordBatch.from_arrays([pa.array(np.arange(rows)), pa.array(out)], ["row", "val"])

    kept = vector.where("idx IS NOT NULL AND val IS NOT NULL").select("idx", "val")
    made = kept.sortWithinPartitions("idx").mapInArrow(by_block, "row long, val double") if kind == "toeplitz" else kept.mapInArrow(run, "row long, val double")
    return made.groupBy("row").agg(F.sum("val").alias("val"))


def raw_norm(vector: DataFrame, log2_d: int, rows: int, kind: str, seed: int = 3) -> DataFrame:
    return raw_projection(vector, log2_d, rows, kind, seed).agg(F.sqrt(F.sum(F.col("val") * F.col("val"))).alias("estimate"))
