"""Sketched least squares and low-rank projection, with their exact counterparts."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.hashing import SketchSpec
from .maps import project


def countsketch_rows(matrix: DataFrame, key: str, columns: list[str], spec: SketchSpec, by: tuple[str, ...] = ()) -> DataFrame:
    """(by..., rep, row, columns...): signed sums of the matrix rows per bucket of `key`, which has to be unique per row."""
    copies = F.array(*[F.struct(F.lit(r).alias("rep"), spec.bucket(r, key).alias("row"), spec.sign(r, key).alias("s")) for r in range(spec.reps)])
    rows = matrix.select(*by, *columns, F.inline(copies))
    return rows.groupBy(*by, "rep", "row").agg(*[F.sum(F.col("s") * F.col(c)).alias(c) for c in columns])


def merged_rows(sketches: DataFrame, columns: list[str]) -> DataFrame:
    """The servers' row sketches added up, by linearity."""
    return sketches.groupBy("rep", "row").agg(*[F.sum(c).alias(c) for c in columns])


def _blocks(sketch: DataFrame, columns: list[str], spec: SketchSpec) -> np.ndarray:
    if spec.words * len(columns) > 1 << 26:
        raise ValueError("the sketch is too large for the driver")
    got = sketch.toPandas()
    out = np.zeros((spec.reps, spec.m, len(columns)))
    out[got.rep, got.row] = got[columns].to_numpy(float)
    return out


def with_options(matrix: DataFrame, features: list[str], target: str, intercept: bool = False, weight: str | None = None) -> tuple[DataFrame, list[str]]:
    """The matrix with a column of ones and rows scaled by the root of their weight, if asked for, and its features."""
    if intercept:
        matrix, features = matrix.withColumn("_one", F.lit(1.0)), ["_one", *features]
    if weight:
        root = F.sqrt(F.col(weight).cast("double"))
        matrix = matrix.withColumns({c: F.col(c) * root for c in [*features, target]})
    return matrix, features


def sketched_lstsq(
    matrix: DataFrame, key: str, features: list[str], target: str, spec: SketchSpec, judge: SketchSpec, m2: int = 128, jl: str = "srht", ridge: float = 0.0,
    select: str = "sketch", intercept: bool = False, weight: str | None = None,
) -> DataFrame:
    """(coef, est_sse, copy): one small solution per copy of `spec`, the one chosen whose residual the independent
    sketch `judge` finds smallest, or whose exact residual is (select='exact', a second scan).  Both sketches come from one
    scan.  Columns that depend on others get the solution of least norm."""
    matrix, features = with_options(matrix, features, target, intercept, weight)
    columns = [*features, target]
    solve, weigh = _two_blocks(matrix, key, columns, spec, judge)
    exact = gram(matrix, columns) if select == "exact" else None
    answers = best_solution(solve, weigh, spec, m2, jl, ridge, exact)
    return matrix.sparkSession.createDataFrame([answers], "coef array<double>, est_sse double, copy int")


def _two_blocks(matrix: DataFrame, key: str, columns: list[str], spec: SketchSpec, judge: SketchSpec) -> tuple[np.ndarray, np.ndarray]:
    """The row sketches of both specs from one scan, summed densely in the tasks."""
    n = len(columns)
    if (spec.words + judge.words) * n > 1 << 26:
        raise ValueError("the sketch is too large for the driver")

    def run(batches):
        total = [np.zeros((s.reps, s.m, n)) for s in (spec, judge)]
        for batch in batches:
            key_of = batch[key].to_numpy(zero_copy_only=False)
            x = np.column_stack([batch[c].to_numpy(zero_copy_only=False).astype(float) for c in columns])
            for t, s in zip(total, (spec, judge), strict=True):
                for r in range(s.reps):
                    row, sign = s.bucket_np(r, key_of), s.sign_np(r, key_of)
                    for c in range(n):
                        t[r, :, c] += np.bincount(row, x[:, c] * sign, s.m)
        flat = np.concatenate([t.ravel() for t in total])
        at = np.flatnonzero(flat)
        yield pa.RecordBatch.from_arrays([pa.array(at), pa.array(flat[at])], ["cell", "val"])

    got = matrix.select(key, *columns).na.drop().mapInArrow(run, "cell long, val double").groupBy("cell").agg(F.sum("val").alias("val")).toArrow()
    flat = np.zeros((spec.words + judge.words) * n)
    flat[got["cell"].to_numpy()] = got["val"].to_numpy()
    return flat[: spec.words * n].reshape(spec.reps, spec.m, n), flat[spec.words * n :].reshape(judge.reps, judge.m, n)


def best_solution(solve: np.ndarray, weigh: np.ndarray, spec: SketchSpec, m2: int, jl: str, ridge: float = 0.0, exact: np.ndarray | None = None) -> tuple[list[float], float, int]:
    """(coef, estimated squared error, copy) of the best of the copies' solutions, from merged sketches alone."""
    answers = []
    for r in range(len(solve)):
        small = project(solve[r].T, m2, jl, spec.seed * 1000 + r).T
        a, b = small[:, :-1], small[:, -1]
        if ridge:
            a, b = np.vstack([a, np.sqrt(ridge) * np.eye(a.shape[1])]), np.concatenate([b, np.zeros(a.shape[1])])
        x = np.linalg.lstsq(a, b, rcond=None)[0]
        sse = residual(exact, x) if exact is not None else float(np.median([((w[:, :-1] @ x - w[:, -1]) ** 2).sum() for w in weigh]))
        answers.append((x.tolist(), sse, r))
    return min(answers, key=lambda t: t[1])


def gram(matrix: DataFrame, columns: list[str]) -> np.ndarray:
    """Sum of row products, one small matrix per task."""
    n = len(columns)

    def run(batches):
        total = np.zeros((n, n))
        for batch in batches:
            x = np.column_stack([batch[c].to_numpy(zero_copy_only=False).astype(float) for c in columns])
            total += x.T @ x
        yield pa.RecordBatch.from_arrays([pa.array(np.arange(n * n)), pa.array(total.ravel())], ["cell", "v"])

    parts = matrix.select(*columns).na.drop().mapInArrow(run, "cell long, v double").groupBy("cell").agg(F.sum("v").alias("v"))
    out = np.zeros(n * n)
    for r in parts.collect():  # n * n values
        out[r.cell] = r.v
    return out.reshape(n, n)


def exact_lstsq(matrix: DataFrame, features: list[str], target: str) -> tuple[np.ndarray, float]:
    g = gram(matrix, [*features, target])
    x = np.linalg.lstsq(g[:-1, :-1], g[:-1, -1], rcond=None)[0]
    return x, residual(g, x)


def residual(g: np.ndarray, x: np.ndarray) -> float:
    v = np.append(x, -1.0)
    return float(v @ g @ v)


def sketched_lowrank(columns_of: DataFrame, key: str, vec: str, d: int, k: int, spec: SketchSpec, m2: int = 128, jl: str = "srht") -> tuple[np.ndarray, int]:
    """(basis d x k, copy): columns of the wide matrix are hashed and projected; the copy chosen whose projection leaves
    least of an independent copy's sketch."""
    names = [f"c{i}" for i in range(d)]
    flat = columns_of.select(key, *[F.get(vec, F.lit(i)).cast("double").alias(f"c{i}") for i in range(d)])
    blocks = _blocks(countsketch_rows(flat, key, names, spec), names, spec)
    return best_basis(blocks, k, spec, m2, jl)


def best_basis(blocks: np.ndarray, k: int, spec: SketchSpec, m2: int = 128, jl: str = "srht") -> tuple[np.ndarray, int]:
    """The same from merged sketches (rep, row, d)."""
    small = [project(b.T, m2, jl, spec.seed * 1000 + r) for r, b in enumerate(blocks)]
    bases = [np.linalg.svd(s, full_matrices=False)[0][:, :k] for s in small]
    left = [np.median([np.linalg.norm(b.T - u @ (u.T @ b.T)) for i, b in enumerate(blocks) if i != r or len(blocks) == 1]) for r, u in enumerate(bases)]
    best = int(np.argmin(left))
    return bases[best], best


def frobenius(columns_of: DataFrame, key: str, vec: str, d: int, spec: SketchSpec, m2: int = 128, jl: str = "srht") -> float:
    """Frobenius norm of the wide matrix: the same map on every row, squares pooled, the median over copies."""
    names = [f"c{i}" for i in range(d)]
    flat = columns_of.select(key, *[F.get(vec, F.lit(i)).cast("double").alias(f"c{i}") for i in range(d)])
    blocks = _blocks(countsketch_rows(flat, key, names, spec), names, spec)
    return float(np.median([np.linalg.norm(project(b.T, m2, jl, spec.seed * 1000 + r)) for r, b in enumerate(blocks)]))


def exact_lowrank(columns_of: DataFrame, vec: str, d: int, k: int) -> tuple[np.ndarray, np.ndarray]:
    names = [f"c{i}" for i in range(d)]
    g = gram(columns_of.select(*[F.get(vec, F.lit(i)).cast("double").alias(f"c{i}") for i in range(d)]), names)
    values, vectors = np.linalg.eigh(g)
    return g, vectors[:, ::-1][:, :k]


def left_over(g: np.ndarray, basis: np.ndarray) -> float:
    """|A - U U'A|_F**2 from the Gram matrix A A'."""
    return float(np.trace(g) - np.trace(basis.T @ g @ basis))


def projection_checks(g: np.ndarray, s: np.ndarray, k: int) -> dict:
    """How well the sketch s (d x m) of a wide matrix with the Gram matrix g (d x d) keeps projection costs: the distortion of
    squared norms in the span of the first k directions, the error of the product of that span with the rest over |rest|
    (the exact product is zero), the change of the rest's squared norm, and the worst change of the cost over random
    projections of rank k."""
    values, vectors = np.linalg.eigh(g)
    top, w = vectors[:, ::-1][:, :k], np.maximum(values[::-1][:k], 1e-12)
    rest = max(1e-12, float(np.trace(g) - w.sum()))
    inside, scale = top.T @ s, 1 / np.sqrt(w)
    rest_s = s - top @ inside
    span = float(np.abs(np.linalg.eigvalsh(scale[:, None] * (inside @ inside.T - np.diag(w)) * scale)).max())
    cross = float(np.linalg.norm(scale[:, None] * (inside @ rest_s.T)) / np.sqrt(rest))
    draw, worst = np.random.default_rng(1), 0.0
    for _ in range(20):
        q = np.linalg.qr(draw.standard_normal((len(g), k)))[0]
        worst = max(worst, abs(float(np.linalg.norm(s - q @ (q.T @ s)) ** 2) / left_over(g, q) - 1))
    return {"subspace": span, "product": cross, "tail": abs(float(np.linalg.norm(rest_s) ** 2) / rest - 1), "cost": worst}
