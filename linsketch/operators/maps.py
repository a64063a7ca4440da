"""Linear maps from vectors (idx BIGINT, val) to sketches (rep INT, row BIGINT, val).

Every map is one scan, a partial sum inside each task and one shuffle of at most reps * rows values per task.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.hashing import P, SketchSpec, draw_cubic, sign_sql  # noqa: F401

SKETCH = "rep int, row long, val double"


#: beyond so many parity terms the generated method no longer compiles and rows would be interpreted
SQL_TERMS = 40


def countsketch(vector: DataFrame, spec: SketchSpec, by: tuple[str, ...] = (), kernel: str = "auto") -> DataFrame:
    """(by..., rep, row, val).  kernel='sql' keeps the scan inside code generation; 'arrow' works on columns in numpy:
    dense sums of reps * m values per task, or sums per group and batch.  'auto' takes sql while it compiles."""
    if kernel == "auto":
        kernel = "sql" if spec.reps * spec.log2_m <= SQL_TERMS else "arrow"
    if kernel == "arrow":
        return _grouped(vector, spec, by) if by else _dense(vector, spec)
    copies = F.array(*[F.struct(F.lit(r).alias("rep"), spec.bucket(r).alias("row"), (spec.sign(r) * F.col("val")).alias("val")) for r in range(spec.reps)])
    rows = vector.where("idx IS NOT NULL").select(*by, F.inline(copies))
    return rows.groupBy(*by, "rep", "row").agg(F.sum("val").alias("val"))


def _grouped(vector: DataFrame, spec: SketchSpec, by: tuple[str, ...]) -> DataFrame:
    whole = dict(vector.dtypes)["val"] in ("int", "bigint", "smallint", "tinyint")
    kind = np.int64 if whole else np.float64

    def run(batches):
        for batch in batches:
            frame = batch.to_pandas()
            groups = frame.groupby(list(by), dropna=False, sort=False)
            code, x, v = groups.ngroup().to_numpy(), frame["idx"].to_numpy(), frame["val"].to_numpy().astype(kind)
            keys = frame[list(by)].iloc[np.unique(code, return_index=True)[1]] if len(frame) else frame[list(by)]
            for r in range(spec.reps):
                cell, at = np.unique(code * spec.m + spec.bucket_np(r, x), return_inverse=True)
                sums = np.zeros(len(cell), dtype=kind)
                np.add.at(sums, at, v * spec.sign_np(r, x))
                out = keys.iloc[cell // spec.m].reset_index(drop=True)
                out["rep"], out["row"], out["val"] = np.int32(r), cell % spec.m, sums
                yield pa.RecordBatch.from_pandas(out, schema=schema, preserve_index=False)

    from pyspark.sql.pandas.types import to_arrow_schema
    from pyspark.sql.types import DoubleType, IntegerType, LongType, StructType

    fields = [f for b in by for f in vector.schema if f.name == b]
    made = StructType(fields).add("rep", IntegerType()).add("row", LongType()).add("val", LongType() if whole else DoubleType())
    schema = to_arrow_schema(made)
    rows = vector.where("idx IS NOT NULL AND val IS NOT NULL").select(*by, "idx", "val").mapInArrow(run, made)
    return rows.groupBy(*by, "rep", "row").agg(F.sum("val").alias("val"))


def _dense(vector: DataFrame, spec: SketchSpec) -> DataFrame:
    whole = dict(vector.dtypes)["val"] in ("int", "bigint", "smallint", "tinyint")
    kind = np.int64 if whole else np.float64

    def run(batches):
        total = np.zeros((spec.reps, spec.m), dtype=kind)
        for batch in batches:
            x, v = batch["idx"].to_numpy(zero_copy_only=False), batch["val"].to_numpy(zero_copy_only=False).astype(kind)
            # float sums of whole numbers are exact while they stay below 2**53
            safe = kind is np.float64 or not len(v) or float(np.abs(v).max()) * len(v) < 2.0**52
            for r in range(spec.reps):
                if safe:
                    total[r] += np.bincount(spec.bucket_np(r, x), v * spec.sign_np(r, x), spec.m).astype(kind)
                else:
                    np.add.at(total[r], spec.bucket_np(r, x), v * spec.sign_np(r, x))
        rep, row = np.nonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(rep.astype(np.int32)), pa.array(row), pa.array(total[rep, row])], ["rep", "row", "val"])

    made = vector.where("idx IS NOT NULL AND val IS NOT NULL").mapInArrow(run, f"rep int, row long, val {'long' if whole else 'double'}")
    return made.groupBy("rep", "row").agg(F.sum("val").alias("val"))


def coordinate_at_a_time(vector: DataFrame, spec: SketchSpec) -> DataFrame:
    """(rep, row, val, updates) as a stream would do it, one key and one copy after the other: the comparator that pays the
    update time for every row.  `updates` counts the hash evaluations that went into a cell."""

    def run(batches):
        for batch in batches:
            cells: dict[tuple[int, int], list] = {}
            for x, v in zip(batch["idx"].to_pylist(), batch["val"].to_pylist(), strict=True):
                for r in range(spec.reps):
                    row = sum(((x & mask).bit_count() + (spec.shifts[r] >> j & 1) & 1) << j for j, mask in enumerate(spec.masks[r]))
                    c, y = spec.signs[r], x % P
                    cell = cells.setdefault((r, row), [0, 0])
                    cell[0] += v * (1 - 2 * ((((c[3] * y + c[2]) * y + c[1]) * y + c[0]) % P & 1))
                    cell[1] += 1
            keys, sums = list(cells), list(cells.values())
            yield pa.RecordBatch.from_arrays(
                [pa.array([k[0] for k in keys], pa.int32()), pa.array([k[1] for k in keys], pa.int64()), pa.array([c[0] for c in sums], pa.int64()), pa.array([c[1] for c in sums], pa.int64())],
                ["rep", "row", "val", "updates"],
            )

    made = vector.where("idx IS NOT NULL AND val IS NOT NULL").select("idx", F.col("val").cast("long").alias("val")).mapInArrow(run, "rep int, row long, val long, updates long")
    return made.groupBy("rep", "row").agg(F.sum("val").alias("val"), F.sum("updates").alias("updates"))


def merge(*sketches: DataFrame) -> DataFrame:
    out = sketches[0]
    for s in sketches[1:]:
        out = out.unionByName(s)
    return out.groupBy("rep", "row").agg(F.sum("val").alias("val"))


def scale(sketch: DataFrame, factor) -> DataFrame:
    return sketch.withColumn("val", F.col("val") * factor)


def subtract(a: DataFrame, b: DataFrame) -> DataFrame:
    return merge(a, scale(b, -1))


def hadamard_sql(sketch: DataFrame, rows: list[int], signs: tuple) -> DataFrame:
    """Rows of a randomised Hadamard transform by parity of bits, unnormalised; the sketch is small and its
    product with the fixed list of rows is what's asked for."""
    flipped = sketch.withColumn("val", F.col("val") * F.expr(sign_sql("row", signs)))
    wanted = F.explode(F.array(*[F.lit(r).cast("long") for r in rows])).alias("out")
    spread = flipped.select("rep", "row", "val", wanted)
    return spread.groupBy("rep", F.col("out").alias("row")).agg(F.sum(F.col("val") * F.expr("1 - 2 * (bit_count(row & out) % 2)")).alias("val"))


def fwht(x: np.ndarray) -> np.ndarray:
    """Walsh-Hadamard transform along the last axis, m log m additions."""
    x, h = x.astype(np.float64), 1
    while h < x.shape[-1]:
        y = x.reshape(*x.shape[:-1], -1, 2, h)
        x = np.stack([y[..., 0, :] + y[..., 1, :], y[..., 0, :] - y[..., 1, :]], axis=-2).reshape(x.shape)
        h *= 2
    return x


def _toeplitz(draw: np.random.Generator, rows: int, x: np.ndarray) -> np.ndarray:
    """Sign Toeplitz matrix times x by the Fourier transform."""
    n = x.shape[-1]
    line = draw.choice([-1.0, 1.0], rows + n - 1)
    size = 1 << (rows + 2 * n).bit_length()
    full = np.fft.irfft(np.fft.rfft(line, size) * np.fft.rfft(x, size), size)
    return full[..., n - 1 : n - 1 + rows]


def project(x: np.ndarray, rows: int, kind: str, seed: int) -> np.ndarray:
    """A norm-preserving projection of the last axis: 'srht', 'sign', 'toeplitz' or 'block' (square Toeplitz blocks)."""
    draw = np.random.default_rng(seed)
    n = x.shape[-1]
    if kind == "none" or rows >= n:
        return x.astype(np.float64)
    flips = draw.choice([-1.0, 1.0], n)
    if kind == "srht":
        size = 1 << (n - 1).bit_length()
        wide = np.zeros((*x.shape[:-1], size))
        wide[..., :n] = x * flips
        return fwht(wide)[..., draw.choice(size, rows, replace=False)] / np.sqrt(rows)
    if kind == "sign":
        return (x @ draw.choice([-1.0, 1.0], (n, rows))) / np.sqrt(rows)
    if kind == "toeplitz":
        return _toeplitz(draw, rows, x * flips) / np.sqrt(rows)
    if kind == "block":
        parts = -(-n // rows)
        wide = np.zeros((*x.shape[:-1], parts * rows))
        wide[..., :n] = x * flips
        return sum(_toeplitz(draw, rows, wide[..., k * rows : (k + 1) * rows]) for k in range(parts)) / np.sqrt(rows)
    raise ValueError(f"unknown projection {kind}")


def together(vector: DataFrame, parts: list[tuple[SketchSpec, object]]) -> list[np.ndarray]:
    """Several linear tables of one vector in one scan: for each (spec, compress) the CountSketch is kept in the task, and
    what `compress` makes of each copy's table (None: the table itself) is added up over the tasks.  Arrays (reps, words)."""

    def run(batches):
        total = [np.zeros((spec.reps, spec.m)) for spec, _ in parts]
        for batch in batches:
            x, v = batch["idx"].to_numpy(zero_copy_only=False), batch["val"].to_numpy(zero_copy_only=False).astype(np.float64)
            for t, (spec, _) in zip(total, parts, strict=True):
                for r in range(spec.reps):
                    t[r] += np.bincount(spec.bucket_np(r, x), v * spec.sign_np(r, x), spec.m)
        for k, (t, (spec, compress)) in enumerate(zip(total, parts, strict=True)):
            for r in range(spec.reps):
                if t[r].any():
                    out = t[r] if compress is None else compress(t[r])
                    at = np.flatnonzero(out)
                    yield pa.RecordBatch.from_arrays([pa.array(np.full(len(at), k * 1024 + r, np.int32)), pa.array(at), pa.array(out[at])], ["part", "cell", "val"])

    made = vector.where("idx IS NOT NULL AND val IS NOT NULL").select("idx", "val").mapInArrow(run, "part int, cell long, val double")
    got = made.groupBy("part", "cell").agg(F.sum("val").alias("val")).toArrow()
    part, cell, val = (got[c].to_numpy() for c in ("part", "cell", "val"))
    out = []
    for k, (spec, compress) in enumerate(parts):
        size = spec.m if compress is None else len(compress(np.zeros(spec.m)))
        if spec.reps > 1024 or spec.reps * size > 1 << 26:
            raise ValueError("the sketch is too large for the driver")
        table = np.zeros((spec.reps, size))
        mine = part // 1024 == k
        table[part[mine] % 1024, cell[mine]] = val[mine]
        out.append(table)
    return out


def dense(sketch: DataFrame, reps: int, m: int) -> np.ndarray:
    """A merged sketch as a (reps, m) array on the driver; its size is a parameter, not a matter of the data."""
    if reps * m > 1 << 26:
        raise ValueError("the sketch is too large for the driver")
    got = sketch.select("rep", "row", F.col("val").cast("double").alias("val")).toArrow()
    out = np.zeros((reps, m))
    out[got["rep"].to_numpy(), got["row"].to_numpy()] = got["val"].to_numpy()
    return out
