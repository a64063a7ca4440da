"""Regimes and costs of a sketch plan, in numbers that can be shown before anything is read."""

from __future__ import annotations

from math import log, log2

from pyspark.sql import DataFrame, SparkSession

from ..functions.hashing import SketchSpec


def regimes(d: int, eps: float, p: float = 2.0, delta: float = 0.01, c: float = 0.1, nnz: int | None = None, features: int = 10, m: int = 64, k: int = 3) -> list[tuple[str, float, float, bool]]:
    """(rule, left, right, holds): where each method's linear time is claimed."""
    rules = [
        ("norm and point queries: eps >= d^(c-1/2)", eps, d ** (c - 0.5)),
        ("fast decoding: eps >= d^-0.2", eps, d**-0.2),
        ("tensors: eps >= d^-0.25", eps, d**-0.25),
        ("p-norm heavy keys: eps >= d^(c-1/p)", eps, d ** (c - 1 / p)),
        ("moments: eps^(1+2/p) > d^(c-1/p)", eps ** (1 + 2 / p), d ** (c - 1 / p)),
        ("least squares: entries >= f^(2+c)/eps", nnz or d, features ** (2 + c) / eps),
        ("least squares, projection charged: entries >= f^3 log/eps", nnz or d, features**3 * log(features / delta) / eps),
        ("reshaping: d >= (m k)^(2c)", d, (m * k) ** (2 / 0.17)),
    ]
    return [(name, float(a), float(b), a >= b) for name, a, b in rules]


def explain_plan(spark: SparkSession, **kw) -> DataFrame:
    return spark.createDataFrame(regimes(**kw), "rule string, lhs double, rhs double, holds boolean")


def describe(spec: SketchSpec, m2: int, rows: int, tasks: int) -> list[tuple[str, str]]:
    """(item, value): dimensions, words, kernel, place of the projection and decoding of a plan, before anything is read."""
    made = choose(rows, tasks, spec, m2, 1 << spec.log2_d)
    items = {"domain": 1 << spec.log2_d, "copies": spec.reps, "buckets": spec.m, "projected_rows": min(m2, spec.m), "dimension": spec.reps * min(m2, spec.m)} | made
    return [(k, str(v)) for k, v in items.items()]


def choose(rows: int, tasks: int, spec: SketchSpec, m2: int, domain: int) -> dict:
    """Kernel, place of the projection and decoding for `rows` input rows in `tasks` tasks.

    The dense kernel avoids hash tables that would spill; projecting before the merge pays when the tasks' rows outweigh
    the transform and it shrinks what is sent; decoding scans the domain only while that is cheaper than inverting."""
    per_task = rows / max(1, tasks)
    server = spec.m * log2(spec.m) <= per_task and m2 < min(spec.m, per_task)
    sent = tasks * spec.reps * (m2 if server else min(spec.m, per_task))
    return {
        "kernel": "sql" if spec.words <= 1 << 17 else "arrow",
        "placement": "server" if server else "coordinator",
        "words_sent": int(sent),
        "decode": "scan" if domain * spec.reps <= 1 << 24 else "invert",
        "two_level_merge": tasks > 10_000,
        "accumulator_bytes": spec.words * 8,
    }
