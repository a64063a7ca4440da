"""Frequency moments p >= 2 and norm-weighted samples."""

from __future__ import annotations

import random
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.hashing import P, SketchSpec, cubic_np, draw_cubic, exponential_sql, unit_column, unit_sql
from .heavy import eps_for_lp, heavy_l2
from .maps import countsketch


def unit_np(x: np.ndarray, coin: tuple) -> np.ndarray:
    return (cubic_np(x, coin) + 0.5) / P


def fp_subsample(vector: DataFrame, p: float, q: float, coin: tuple | int) -> DataFrame:
    """One row (estimate): sum |v_i|**p / q over the keys kept at rate q; good when no key dominates.  A coin given as a
    seed mixes keys by xxhash64 (as good as independent); a tuple is a cubic polynomial, which SQL engines share."""
    kept = vector.where(unit_column("idx", coin) < q).groupBy("idx").agg(F.sum("val").alias("val"))
    return kept.agg((F.coalesce(F.sum(F.pow(F.abs(F.col("val").cast("double")), F.lit(p))), F.lit(0.0)) / q).alias("estimate"))


def levels_for(keys: DataFrame, q: float, cut: float, least: int) -> int:
    """Levels at whose last one so few of the keys (sampled at rate q) are left that even equal ones are above `cut` of its norm:
    `least`, or more for vectors of many keys."""
    n = q * keys.agg(F.approx_count_distinct("idx", 0.05)).first()[0]
    return max(least, 1 + int(np.ceil(np.log2(max(1.0, 2 * n * cut**2)))))


def level_sketch(vector: DataFrame, spec: SketchSpec, coin: tuple, levels: int, by: tuple[str, ...] = ()) -> DataFrame:
    """(by..., level, rep, row, val): a key of level l or more is in the sketches of levels 0..l; a key's level is geometric."""
    level = F.least(F.lit(levels - 1), F.floor(-F.log2(F.expr(unit_sql("idx", coin))))).cast("int")
    rows = vector.where("idx IS NOT NULL").select(*by, "idx", "val", F.explode(F.sequence(F.lit(0), level)).alias("level"))
    return countsketch(rows, spec, by=(*by, "level"))


@dataclass(frozen=True)
class Run:
    """One independent run: keys are kept at rate q by `keep`, and levelled by `coin`."""

    keep: tuple
    coin: tuple
    q: float

    def kept(self, x: np.ndarray) -> np.ndarray:
        return unit_np(x, self.keep) < self.q if self.q < 1 else np.ones(len(x), dtype=bool)

    def level(self, x: np.ndarray, levels: int) -> np.ndarray:
        return np.minimum(levels - 1, np.floor(-np.log2(unit_np(x, self.coin)))).astype(np.int64)


def level_tables(vector: DataFrame, spec: SketchSpec, runs: list[Run], levels: int) -> np.ndarray:
    """(run, level, rep, row) of every run's sampled keys, all in one scan: a task adds a key to its own level only, and the
    nested levels are suffix sums of the merged tables, by linearity."""
    shape = (len(runs), spec.reps, levels, spec.m)
    if int(np.prod(shape)) > 1 << 26:
        raise ValueError("the level sketches are too large for the driver")

    def run(batches):
        total = np.zeros(shape)
        for batch in batches:
            x, v = batch["idx"].to_numpy(zero_copy_only=False), batch["val"].to_numpy(zero_copy_only=False).astype(np.float64)
            own = [(np.flatnonzero(k.kept(x)), k) for k in runs]
            own = [(at, k.level(x[at], levels) * spec.m) for at, k in own]
            for r in range(spec.reps):
                row, signed = spec.bucket_np(r, x), v * spec.sign_np(r, x)
                for t, (at, level) in zip(total, own, strict=True):
                    t[r] += np.bincount(level + row[at], signed[at], levels * spec.m).reshape(levels, spec.m)
        at = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(at), pa.array(total.ravel()[at])], ["cell", "val"])

    made = vector.where("idx IS NOT NULL AND val IS NOT NULL").select("idx", "val").mapInArrow(run, "cell long, val double")
    got = made.groupBy("cell").agg(F.sum("val").alias("val")).toArrow()
    out = np.zeros(int(np.prod(shape)))
    out[got["cell"].to_numpy()] = got["val"].to_numpy()
    out = np.cumsum(out.reshape(shape)[:, :, ::-1], axis=2)[:, :, ::-1]
    return np.ascontiguousarray(out.transpose(0, 2, 1, 3))


def without_keys(tables: np.ndarray, spec: SketchSpec, runs: list[Run], keys: np.ndarray, values: np.ndarray) -> np.ndarray:
    """The level tables with known keys taken out, by linearity."""
    out = tables.copy()
    for t, k in zip(out, runs, strict=True):
        at = np.flatnonzero(k.kept(keys))
        x, v, top = keys[at], values[at], k.level(keys[at], tables.shape[1])
        for r in range(spec.reps):
            for level in range(tables.shape[1]):
                mine = top >= level
                np.add.at(t[level, r], spec.bucket_np(r, x[mine]), -v[mine] * spec.sign_np(r, x[mine]))
    return out


def class_powers(tables: np.ndarray, spec: SketchSpec, runs: list[Run], keys: DataFrame, p: float, cut: float) -> np.ndarray:
    """Per run the sum of |v|**p over the sampled keys: magnitude classes with geometric edges, a class counting 2**level times
    its members at the first level whose sketch shows them above its noise.  All runs are read in one pass over the keys."""
    levels = tables.shape[1]
    noise = np.median(np.linalg.norm(tables, axis=3), axis=2)
    sent = keys.sparkSession.sparkContext.broadcast(tables)  # a size fixed by spec, runs and levels

    def run(batches):
        for batch in batches:
            x = batch["idx"].to_numpy()
            if not len(x):
                continue
            where = np.stack([spec.bucket_np(r, x) for r in range(spec.reps)])
            sign = np.stack([spec.sign_np(r, x) for r in range(spec.reps)])
            out: list[list[np.ndarray]] = [[], [], [], []]
            for n, (t, k) in enumerate(zip(sent.value, runs, strict=True)):
                kept = k.kept(x)
                top = k.level(x, levels)
                for at in range(levels):
                    mine = np.flatnonzero(kept & (top >= at))
                    size = np.abs(np.median(np.take_along_axis(t[at], where[:, mine], 1) * sign[:, mine], axis=0))
                    size = size[size >= max(0.5, cut * noise[n, at])]
                    step, of = np.unique(np.floor(np.log2(size)).astype(np.int32), return_inverse=True)
                    for column, made in zip(out, (np.full(len(step), n), np.full(len(step), at), step, np.bincount(of, size**p, len(step))), strict=True):
                        column.append(made)
            kinds = (pa.int32(), pa.int32(), pa.int32(), pa.float64())
            yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(c)).cast(t) for c, t in zip(out, kinds, strict=True)], ["run", "level", "step", "power"])

    found = keys.select("idx").where("idx IS NOT NULL").mapInArrow(run, "run int, level int, step int, power double")
    parts = found.groupBy("run", "step", "level").agg(F.sum("power").alias("power")).orderBy("run", "step", "level").collect()
    total, seen = np.zeros(len(runs)), set()
    for r in parts:
        if (r.run, r.step) not in seen and 2.0**r.step >= cut * noise[r.run, r.level]:
            seen.add((r.run, r.step))
            total[r.run] += r.power * 2.0**r.level
    return total


def fp_levelset(
    vector: DataFrame, p: float, spec: SketchSpec, coins: list[tuple], levels: int = 10, cut: float = 0.05, domain: DataFrame | None = None
) -> float:
    """sum |v|**p from level sets alone: the median over one run per coin."""
    runs = [Run(c, c, 1.0) for c in coins]
    levels = levels_for(vector, 1.0, cut, levels)
    tables = level_tables(vector, spec, runs, levels)
    return float(np.median(class_powers(tables, spec, runs, (domain if domain is not None else vector).select("idx").distinct(), p, cut)))


def combine_disjoint(a: float, b: float, p: float) -> float:
    """The p-norm of two parts without a common key, from their norms."""
    return (abs(a) ** p + abs(b) ** p) ** (1 / p)


def fp_moment(
    vector: DataFrame, p: float, heavy_spec: SketchSpec, level_spec: SketchSpec, q: float = 0.25, runs: int = 5, cut: float = 0.05, levels: int = 10,
    overlap: str = "sketch", seed: int = 17, m2: int | None = None,
) -> DataFrame:
    """One row (f_p, norm, f_heavy, f_light, n_heavy).  The heavy keys count by their estimates; the rest is sampled at
    rate q and measured by level sketches, `runs` times, median.  overlap='sketch' takes the heavy keys out of the
    sampled sketches; 'powers' subtracts their powers afterwards, whose error doesn't shrink with the light part.  Two scans
    fill the sketches, two passes over the distinct keys read them, whatever the number of runs."""
    rng = random.Random(seed)
    spark = vector.sparkSession
    domain = vector.select("idx").distinct()
    found, size = heavy_l2(vector, 2 * eps_for_lp(cut, p, 1 << heavy_spec.log2_d), heavy_spec, domain, m2=m2 or heavy_spec.m)
    rows = [(r.idx, r.est) for r in found.collect()]  # at most about eps**-2 rows
    top = sum(abs(v) ** p for _, v in rows) ** (1 / p) if rows else 0.0
    # of many equal keys some look larger by the table's noise alone: those are left to the levels
    noise = 3 * size / min(m2 or heavy_spec.m, heavy_spec.m) ** 0.5
    rows = [(i, v) for i, v in rows if abs(v) >= max(cut * top, noise)]
    keys, values = np.array([i for i, _ in rows], dtype=np.int64), np.array([v for _, v in rows], dtype=float)
    f_heavy = float((np.abs(values) ** p).sum())
    each = [Run(draw_cubic(rng), draw_cubic(rng), q) for _ in range(runs)]
    levels = levels_for(vector, q, cut, levels)
    tables = level_tables(vector, level_spec, each, levels)
    if overlap == "sketch":
        light = class_powers(without_keys(tables, level_spec, each, keys, values), level_spec, each, domain, p, cut)
    else:
        light = class_powers(tables, level_spec, each, domain, p, cut) - np.array([(np.abs(values[k.kept(keys)]) ** p).sum() for k in each])
    f_light = float(np.median(np.maximum(0.0, light) / q))
    norm = combine_disjoint(f_heavy ** (1 / p), f_light ** (1 / p), p)
    return spark.createDataFrame([(norm**p, norm, f_heavy, f_light, len(rows))], "f_p double, norm double, f_heavy double, f_light double, n_heavy int")


def scaled_sql(coin: tuple, p: float) -> str:
    return f"val / pow({exponential_sql('idx', coin)}, {1 / p})"


def lp_sample_exact(vector: DataFrame, coins: list[tuple], p: float = 2.0) -> DataFrame:
    """(sample, idx, val): per coin the key with the largest |v_i| / E_i**(1/p); its law is |v_i|**p / sum."""
    total = vector.where("idx IS NOT NULL").groupBy("idx").agg(F.sum("val").alias("val"))
    each = [F.struct(F.lit(k).alias("sample"), F.expr(f"abs({scaled_sql(c, p)})").alias("z")) for k, c in enumerate(coins)]
    rows = total.select("idx", "val", F.inline(F.array(*each)))
    best = rows.groupBy("sample").agg(F.max_by(F.struct("idx", "val"), F.struct("z", "idx")).alias("b"))
    return best.select("sample", "b.idx", "b.val")


def _sample_sketches(vector: DataFrame, spec: SketchSpec, coins: list[tuple], p: float) -> DataFrame:
    """(cell, val) with cell = (sample * reps + rep) * m + row; a batch's buckets and signs serve all samples."""

    def run(batches):
        total = np.zeros((len(coins), spec.reps, spec.m))
        for batch in batches:
            x, v = batch["idx"].to_numpy(zero_copy_only=False), batch["val"].to_numpy(zero_copy_only=False).astype(float)
            scaled = [v * (-np.log((cubic_np(x, c) + 0.5) / P)) ** (-1 / p) for c in coins]
            for r in range(spec.reps):
                row, sign = spec.bucket_np(r, x), spec.sign_np(r, x)
                for k, z in enumerate(scaled):
                    total[k, r] += np.bincount(row, z * sign, spec.m)
        at = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(at), pa.array(total.ravel()[at])], ["cell", "val"])

    made = vector.where("idx IS NOT NULL AND val IS NOT NULL").select("idx", "val").mapInArrow(run, "cell long, val double")
    return made.groupBy("cell").agg(F.sum("val").alias("val"))


def lp_sample(vector: DataFrame, spec: SketchSpec, coins: list[tuple], p: float = 2.0, domain: DataFrame | None = None) -> DataFrame:
    """(sample, idx, z, v_est) from sketches of the rescaled vector: one CountSketch per coin, all in one scan.  The keys
    of the domain (all of [0, 2**log2_d) by default) are asked in tasks; a task sends one best key per sample and batch."""
    keys = domain if domain is not None else vector.sparkSession.range(1 << spec.log2_d).withColumnRenamed("id", "idx")
    return read_samples(_sample_sketches(vector, spec, coins, p), spec, coins, p, keys)


def read_samples(cells: DataFrame, spec: SketchSpec, coins: list[tuple], p: float, domain: DataFrame) -> DataFrame:
    """The same from merged sketches (cell, val)."""
    if len(coins) * spec.words > 1 << 26:
        raise ValueError("the sketches are too large for the driver")
    got = cells.toArrow()
    tables = np.zeros(len(coins) * spec.words)
    tables[got["cell"].to_numpy()] = got["val"].to_numpy()
    tables = tables.reshape(len(coins), spec.reps, spec.m)
    sent = cells.sparkSession.sparkContext.broadcast(tables)  # a size fixed by spec and coins

    def run(batches):
        for batch in batches:
            keys = batch["idx"].to_numpy(zero_copy_only=False)
            if not len(keys):
                continue
            where = np.stack([spec.bucket_np(r, keys) for r in range(spec.reps)])
            sign = np.stack([spec.sign_np(r, keys) for r in range(spec.reps)])
            best, z = [], []
            for table in sent.value:
                est = np.median(np.take_along_axis(table, where, 1) * sign, axis=0)
                best.append(int(keys[np.abs(est).argmax()]))
                z.append(float(est[np.abs(est).argmax()]))
            yield pa.RecordBatch.from_arrays([pa.array(np.arange(len(best), dtype=np.int32)), pa.array(best), pa.array(z)], ["sample", "idx", "z"])

    each = domain.select("idx").where("idx IS NOT NULL").mapInArrow(run, "sample int, idx long, z double").groupBy("sample").agg(F.max_by(F.struct("idx", "z"), F.struct(F.abs("z").alias("a"), "idx")).alias("b"))
    wait = F.expr("CASE sample " + " ".join(f"WHEN {k} THEN {exponential_sql('idx', c)}" for k, c in enumerate(coins)) + " END")
    return each.select("sample", "b.idx", "b.z").withColumn("v_est", F.col("z") * F.pow(wait, F.lit(1 / p)))
